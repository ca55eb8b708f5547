"""Token counts as rollups that are kept up to date by deltas.

A batch of changes becomes signed contributions: an inserted document adds its counts, a deleted one takes them away,
a revised one does both. Contributions are additive, so a batch is reduced to one row per source, language and
tokenizer version before anything is stored, and totals are sums over committed batches. A batch commits by renaming
its finished folder to its name: a batch that is sent again finds the name taken and changes nothing. Compaction folds
batches into a base that names them, which keeps the number of folders bounded and later repeats harmless.

Defined results: a null text has no tokens and no bytes; null sources and languages are groups of their own. Totals
that fall to no documents and no tokens are left out. Changes of unknown kind are refused.
"""

from __future__ import annotations

import uuid

from skewjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import map_rows
from skewjoin.llm.packing import encoder

KEYS = ("source", "lang", "tokenizer_version")
MEASURES = ("n_docs", "n_tokens", "n_bytes")
_SCHEMA = "source string, lang string, tokenizer_version string, n_docs long, n_tokens long, n_bytes long"


def counted(docs: DataFrame, version: str, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """(doc_id, source, lang, tokenizer_version, n_tokens, n_bytes) of every row."""
    path, pattern = path or _tokenizer_assets.path("byte_bpe_50k.json"), pattern or _tokenizer_assets.PATTERN

    def run(ids: list, texts: list, sources: list, langs: list) -> dict:
        enc = encoder(path, pattern)
        n = [len(enc.encode(t)) // 4 for t in texts]
        size = [len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts]
        return {"doc_id": ids, "source": sources, "lang": langs, "tokenizer_version": [version] * len(ids), "n_tokens": n, "n_bytes": size}

    return map_rows(docs.select("doc_id", "text", "source", "lang"), run, "doc_id long, source string, lang string, tokenizer_version string, n_tokens long, n_bytes long")


def signed(before: DataFrame | None, after: DataFrame | None) -> DataFrame:
    """Contributions of a change: rows of ``before`` (counted) count negatively, those of ``after`` positively.

    Inserts have no before, deletes no after, revisions (of text, source, language or tokenizer) both.
    """
    if before is None and after is None:
        raise ValueError("a change needs rows before or after it")
    parts = [df.select(*KEYS, F.lit(s).cast("long").alias("n_docs"), (F.col("n_tokens") * s).alias("n_tokens"), (F.col("n_bytes") * s).alias("n_bytes")) for df, s in ((before, -1), (after, 1)) if df is not None]
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def reduced(rows: DataFrame) -> DataFrame:
    return rows.groupBy(*KEYS).agg(*(F.sum(m).alias(m) for m in MEASURES))


class Ledger:
    """Committed batches in a folder that all executors share, and their totals."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")
        jvm = spark._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.folder).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _names(self) -> list[str]:
        at = self._path(self.folder)
        return sorted(s.getPath().getName() for s in self._fs.listStatus(at)) if self._fs.exists(at) else []

    def committed(self, batch: str) -> bool:
        """Whether a batch counts already, in a folder of its own or folded into the base."""
        names = self._names()
        return f"batch-{batch}" in names or bool(self._folded(self._base(names), [batch]))

    @staticmethod
    def _base(names: list[str]) -> str | None:
        return max((n for n in names if n.startswith("base-")), default=None)

    def commit(self, batch: str, rows: DataFrame) -> bool:
        """Adds a batch of signed contributions unless its name is taken; whether it did."""
        if "/" in batch or self.committed(batch):
            return False
        part = f"{self.folder}/part-{uuid.uuid4().hex}"
        reduced(rows).write.parquet(part)
        return self._renamed(part, f"{self.folder}/batch-{batch}")

    def _folded(self, base: str | None, batches: list[str]) -> set[str]:
        """Those of ``batches`` that the base has folded; all names it ever folded stay where they are."""
        if not base or not batches:
            return set()
        return {r.batch for r in self.spark.read.parquet(f"{self.folder}/{base}/batches").where(F.col("batch").isin(batches)).distinct().collect()}

    @staticmethod
    def _batches(names: list[str]) -> list[str]:
        return [n.removeprefix("batch-") for n in names if n.startswith("batch-")]

    def _sums(self, names: list[str], folded: set[str]) -> DataFrame:
        """Sums over the base and the batches of one listing."""
        paths = [f"{self.folder}/batch-{b}" for b in self._batches(names) if b not in folded]
        if base := self._base(names):
            paths.append(f"{self.folder}/{base}/totals")
        rows = self.spark.read.schema(_SCHEMA).parquet(*paths) if paths else self.spark.createDataFrame([], _SCHEMA)
        return reduced(rows).where("n_docs != 0 or n_tokens != 0 or n_bytes != 0")

    def totals(self) -> DataFrame:
        """Sums over the base and all batches since."""
        names = self._names()
        return self._sums(names, self._folded(self._base(names), self._batches(names)))

    def compact(self) -> bool:
        """Folds all batches of one listing into a new base, which counts from its rename on; then their folders go.

        Batches that commit meanwhile are in neither the sums nor the names and stay. Of two compactions at once one
        finds the base's name taken, changes nothing and returns False.
        """
        names = self._names()
        base = self._base(names)
        folded = self._folded(base, self._batches(names))
        done = self.spark.createDataFrame([(b,) for b in self._batches(names)], "batch string")
        if base:
            done = done.unionByName(self.spark.read.parquet(f"{self.folder}/{base}/batches")).distinct()
        number = int(base.split("-")[1]) + 1 if base else 0
        part = f"{self.folder}/part-{uuid.uuid4().hex}"
        self._sums(names, folded).write.parquet(f"{part}/totals")
        done.write.parquet(f"{part}/batches")
        if not self._renamed(part, f"{self.folder}/base-{number:010d}"):
            return False
        for n in names:
            if n.startswith(("batch-", "base-")):
                self._fs.delete(self._path(f"{self.folder}/{n}"), True)
        return True

    def _renamed(self, part: str, name: str) -> bool:
        """Whether ``part`` got the name; if another was first, its rename onto a folder may have put it inside."""
        inside = self._path(f"{name}/{part.rsplit('/', 1)[1]}")
        if not self._fs.exists(self._path(name)) and self._fs.rename(self._path(part), self._path(name)) and not self._fs.exists(inside):
            return True
        self._fs.delete(inside, True)
        self._fs.delete(self._path(part), True)
        return False


def rollup(totals: DataFrame) -> DataFrame:
    """Totals with subtotals over version, over language and version, and over everything; ``level`` is how many keys hold."""
    return totals.rollup(*KEYS).agg(*(F.sum(m).alias(m) for m in MEASURES), F.grouping_id().alias("g")).select(*KEYS, *MEASURES, F.expr("3 - bit_count(g)").cast("int").alias("level"))
