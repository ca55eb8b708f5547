"""The registered workloads: each query with the SQL that answers it on the same tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.functions.hotkeys import freeze, hot_keys, sketched_hot_keys
from skewjoin.operators import histogram, local, relational, replicate, request_reply, shuffle, split
from skewjoin.plans import chooser, costs, metrics
from skewjoin.plans.spec import FRAG, RID, SKEY, JoinSpec, with_keys
from skewjoin.sources import derived, fragments
from skewjoin.sources.store import shared_dir, with_rid
from skewjoin.sources.tables import load
from skewjoin.streaming import streams

N = 8
#: Rows of each side that meet at once where a key is hot on both.
TILE = 256
Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}

#: The experiments' skews by the names used in queries.
SKEW = {"zipf0": 0.0, "zipf10": 1.0, "zipf11": 1.1, "zipf12": 1.2, "zipf13": 1.3}


def register(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql:
        _sql[name] = sql


# ---- the derived pair: parts under a key with known selectivity, lineitems under a key with known skew


def zipf_sql(skew: str) -> str:
    slots = ",".join(map(str, derived.zipf_slots(SKEW[skew])))
    return f"(SELECT CAST(list_extract([{slots}], CAST(1 + (l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31) % {derived.SLOTS} AS BIGINT)) AS BIGINT) AS b, l_orderkey, l_linenumber, l_partkey, l_quantity FROM lineitem)"


def part_sql(percent: int) -> str:
    return f"(SELECT CASE WHEN (p_partkey * 37 + 11) % 100 < {percent} THEN p_partkey ELSE -(p_partkey + 1) END AS a, p_partkey, p_name, p_retailprice FROM part)"


def zipf_pair(spark: SparkSession, sf_dir: str, skew: str, percent: int) -> tuple[DataFrame, DataFrame]:
    part = load(spark, sf_dir, "part", ["p_partkey", "p_name", "p_retailprice"])
    items = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_quantity"])
    return derived.part_side(part, percent), derived.zipf_lineitem(items, SKEW[skew])


def frag(n: int = N):
    """The fragment of a lineitem row, the same in any engine."""
    return F.pmod(F.col("l_orderkey") + F.col("l_linenumber"), F.lit(n)).cast("int")


def frag_sql(n: int = N) -> str:
    return f"CAST((l_orderkey + l_linenumber) % {n} AS INTEGER)"


def sampled():
    return F.col("l_orderkey") * 13 + F.col("l_linenumber") * 7 + F.col("l_partkey")


def hot_of(s: DataFrame, min_count: int = 100) -> DataFrame:
    return freeze(hot_keys(s, "b", min_count=min_count, mode="modular", row_number=sampled()))


def hot_sql(skew: str, min_count: int = 100) -> str:
    return f"(SELECT b AS key, count(*) AS sample_count FROM {zipf_sql(skew)} z WHERE (l_orderkey * 13 + l_linenumber * 7 + l_partkey) % 10 = 0 GROUP BY b HAVING count(*) > {min_count})"


PAIR = JoinSpec("a", "b", rid=("p_partkey",))


def pair_sql(skew: str, percent: int, kind: str = "LEFT JOIN") -> str:
    return f"SELECT r.*, s.* FROM {part_sql(percent)} r {kind} {zipf_sql(skew)} s ON r.a = s.b"


def on_pair(strategy: Callable[..., DataFrame], skew: str, percent: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, skew, percent)
        return strategy(r, s, PAIR)

    return run


STRATEGIES: dict[str, Callable[..., DataFrame]] = {
    "rr": lambda r, s, spec: request_reply.request_reply(r, s, spec, frag(), N),
    "rr_union": lambda r, s, spec: request_reply.request_reply(r, s, spec, frag(), N, assemble="union"),
    "rr_spread_hash": lambda r, s, spec: request_reply.request_reply(r, s, spec, frag(), N, hash="spark"),
    "rr_spread_mod": lambda r, s, spec: request_reply.request_reply(r, s, spec, frag(), N, hash="mod"),
    "rr_positional": lambda r, s, spec: request_reply.request_reply_positional(r, s, spec, frag(), N),
    "rr_reply_salts": lambda r, s, spec: request_reply.request_reply(r, s, spec, frag(), N, reply_salts=4),
    "shuffle": shuffle.shuffle_outer,
    "shuffle_hash": lambda r, s, spec: shuffle.shuffle_outer(r, s, spec, "hash"),
    "cogroup": local.cogroup_outer,
    "aqe": shuffle.aqe_outer,
    "salted": shuffle.salted_outer,
    "replicate": replicate.replicate_outer,
    "replicate_rows": lambda r, s, spec: replicate.replicate_outer_rows(r, s, spec, frag(), N),
    "replicate_ids": lambda r, s, spec: replicate.replicate_outer_ids(r, s, spec, frag(), N),
    "replicate_hits": lambda r, s, spec: replicate.replicate_outer_ids(r, s, spec, frag(), N, report="hits"),
    "replicate_reported": replicate.replicate_outer_reported,
    "semijoin": replicate.semijoin_outer,
    "split_replicate": lambda r, s, spec: split.split_outer(r, s, spec, hot_of(s), "replicate"),
    "split_ids": lambda r, s, spec: split.split_outer(r, s, spec, hot_of(s), "ids", frag(), N),
    "split_hot_inner": lambda r, s, spec: split.split_outer(r, s, spec, hot_of(s), "inner"),
    "split_rr": lambda r, s, spec: split.split_request_reply(r, s, spec, hot_of(s), frag(), N),
    "histogram": lambda r, s, spec: histogram.histogram_outer(r, s, spec, N, frag()),
    "auto": lambda r, s, spec: chooser.auto_join(r, s, spec, frag(), N),
}


def pinned_rr(r: DataFrame, s: DataFrame, spec: JoinSpec, n: int = N) -> DataFrame:
    """Pins S as it lies, then joins without moving it."""
    table = fragments.pin(s, n)
    return request_reply.request_reply(r, fragments.open_pinned(s.sparkSession, table), spec, None, n)


STRATEGIES["rr_pinned"] = pinned_rr

#: The four methods of the experiments; request-reply also with S dealt instead of pinned.
METHODS = ("shuffle", "split_replicate", "split_ids", "rr_pinned")
for _name in (*METHODS, "rr"):
    for _skew in SKEW:
        for _percent in (0, 50, 100):
            register(f"{_name}_{_skew}_sel{_percent}", on_pair(STRATEGIES[_name], _skew, _percent), pair_sql(_skew, _percent))
for _name, _strategy in STRATEGIES.items():
    if _name not in (*METHODS, "rr"):
        register(f"{_name}_zipf11_sel50", on_pair(_strategy, "zipf11", 50), pair_sql("zipf11", 50))


def _kind(how: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, "zipf11", 50)
        return request_reply.request_reply(r, s, JoinSpec("a", "b", how, rid=("p_partkey",)), frag(), N)

    return run


for _how, _join in (("inner", "JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):
    register(f"rr_{_how}_zipf11_sel50", _kind(_how), pair_sql("zipf11", 50, _join))
register("rr_semi_zipf11_sel50", _kind("left_semi"), f"SELECT * FROM {part_sql(50)} r WHERE a IN (SELECT b FROM {zipf_sql('zipf11')} s)")
register("rr_anti_zipf11_sel50", _kind("left_anti"), f"SELECT * FROM {part_sql(50)} r WHERE a NOT IN (SELECT b FROM {zipf_sql('zipf11')} s)")
register(
    "split_inner_zipf11_sel50",
    on_pair(lambda r, s, spec: split.split_inner(r, s, spec, hot_of(s)), "zipf11", 50),
    pair_sql("zipf11", 50, "JOIN"),
)


def _tagjoin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rejected design makes a product in every fragment: its pair is the smallest that the tables have."""
    r = load(spark, sf_dir, "nation", ["n_nationkey", "n_name"])
    s = load(spark, sf_dir, "customer", ["c_nationkey", "c_custkey"])
    return request_reply.request_reply_tagjoin(r, s, JoinSpec("n_nationkey", "c_nationkey", rid=("n_nationkey",)), F.pmod("c_custkey", F.lit(N)).cast("int"), N)


register("rr_tagjoin_nation_customer", _tagjoin, "SELECT n_nationkey, n_name, c_nationkey, c_custkey FROM nation LEFT JOIN customer ON n_nationkey = c_nationkey")


# ---- natural pairs


def _natural(r_table: str, r_cols: list[str], s_table: str, s_cols: list[str], spec: JoinSpec, fragment: str, strategy: str = "rr") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = load(spark, sf_dir, r_table, r_cols), load(spark, sf_dir, s_table, s_cols)
        f = F.pmod(F.expr(fragment), F.lit(N)).cast("int")
        if strategy == "rr":
            return request_reply.request_reply(r, s, spec, f, N)
        if strategy == "auto":
            return chooser.auto_join(r, s, spec, f, N)
        if strategy == "pinned":
            return pinned_rr(r, s, spec)
        return STRATEGIES[strategy](r, s, spec)

    return run


def _natural_sql(r_table: str, r_cols: list[str], s_table: str, s_cols: list[str], cond: str, kind: str = "LEFT JOIN") -> str:
    return f"SELECT {', '.join(f'r.{c}' for c in r_cols)}, {', '.join(f's.{c}' for c in s_cols)} FROM {r_table} r {kind} {s_table} s ON {cond}"


_NATURAL = {
    "orders_lineitem": ("orders", ["o_orderkey", "o_totalprice"], "lineitem", ["l_orderkey", "l_linenumber", "l_extendedprice"], "o_orderkey", "l_orderkey", "l_orderkey + l_linenumber"),
    "customer_orders": ("customer", ["c_custkey", "c_name", "c_mktsegment"], "orders", ["o_custkey", "o_orderkey"], "c_custkey", "o_custkey", "o_orderkey"),
    "customer_events": ("customer", ["c_custkey", "c_name"], "events", ["user_id", "event_id", "event_type"], "c_custkey", "user_id", "event_id"),
    "nation_customer": ("nation", ["n_nationkey", "n_name"], "customer", ["c_nationkey", "c_custkey"], "n_nationkey", "c_nationkey", "c_custkey"),
    "supplier_lineitem": ("supplier", ["s_suppkey", "s_name"], "lineitem", ["l_suppkey", "l_orderkey", "l_linenumber"], "s_suppkey", "l_suppkey", "l_orderkey + l_linenumber"),
    "part_lineitem": ("part", ["p_partkey", "p_brand"], "lineitem", ["l_partkey", "l_orderkey", "l_linenumber"], "p_partkey", "l_partkey", "l_orderkey + l_linenumber"),
}
for _name, (_rt, _rc, _st, _sc, _on, _to, _f) in _NATURAL.items():
    _spec = JoinSpec(_on, _to, rid=(_on,))
    register(f"rr_{_name}", _natural(_rt, _rc, _st, _sc, _spec, _f), _natural_sql(_rt, _rc, _st, _sc, f"r.{_on} = s.{_to}"))
    register(f"auto_{_name}", _natural(_rt, _rc, _st, _sc, _spec, _f, "auto"), _natural_sql(_rt, _rc, _st, _sc, f"r.{_on} = s.{_to}"))
register("pinned_orders_lineitem", _natural("orders", ["o_orderkey", "o_totalprice"], "lineitem", ["l_orderkey", "l_linenumber", "l_extendedprice"], JoinSpec("o_orderkey", "l_orderkey", rid=("o_orderkey",)), "l_orderkey", "pinned"), _sql["rr_orders_lineitem"])


def _documents(other: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs = load(spark, sf_dir, "documents", ["doc_id", "lang", "n_chars"])
        if other == "labels":
            s = load(spark, sf_dir, "labels", ["doc_id", "quality", "toxic"]).withColumnRenamed("doc_id", "labelled")
            return request_reply.request_reply(docs, s, JoinSpec("doc_id", "labelled", rid=("doc_id",)), F.pmod("labelled", F.lit(N)).cast("int"), N)
        if other == "conversations":
            s = load(spark, sf_dir, "conversations", ["conv_id", "turn", "role"])
            return request_reply.request_reply(docs, s, JoinSpec("doc_id", "conv_id", rid=("doc_id",)), F.pmod("turn", F.lit(N)).cast("int"), N)
        langs = spark.createDataFrame([(x,) for x in ("en", "de", "fr", "es", "it", "pt")], "language string")
        return request_reply.request_reply(langs, docs, JoinSpec("language", "lang", rid=("language",)), F.pmod("doc_id", F.lit(N)).cast("int"), N)

    return run


register("rr_documents_labels", _documents("labels"), "SELECT d.doc_id, lang, n_chars, l.doc_id AS labelled, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
register("rr_documents_conversations", _documents("conversations"), "SELECT d.doc_id, lang, n_chars, conv_id, turn, role FROM documents d LEFT JOIN conversations c ON d.doc_id = c.conv_id")
register("rr_lang_documents", _documents("lang"), "SELECT language, doc_id, lang, n_chars FROM (VALUES ('en'), ('de'), ('fr'), ('es'), ('it'), ('pt')) t(language) LEFT JOIN documents d ON language = lang")


# ---- null keys, repeated keys of R, composite keys, residual conditions, distinct keys of S


def _nulls(strategy: str, null_safe: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = load(spark, sf_dir, "customer", ["c_custkey", "c_name"]).select(F.expr("case when c_custkey % 7 = 0 then null else c_custkey end").alias("a"), "c_custkey", "c_name")
        s = load(spark, sf_dir, "events", ["user_id", "event_id"]).select(F.expr("case when user_id % 7 = 0 then null else user_id end").alias("b"), "event_id", "user_id")
        f = F.pmod("event_id", F.lit(N)).cast("int")
        spec = JoinSpec("a", "b", rid=("c_custkey",), null_safe=null_safe)
        if strategy == "rr":
            return request_reply.request_reply(r, s, spec, f, N, tile=TILE if null_safe else 0)
        if strategy == "ids":
            return replicate.replicate_outer_ids(r, s, spec, f, N)
        if strategy == "split":
            hot = freeze(hot_keys(s, "b", rate=1.0, min_count=60, mode="modular", row_number=F.col("event_id")))
            return split.split_outer(r, s, spec, hot, "ids", f, N)
        if strategy == "histogram":
            return histogram.histogram_outer(r, s, spec, N, f)
        return STRATEGIES[strategy](r, s, spec)

    return run


_NULL_R = "(SELECT CASE WHEN c_custkey % 7 = 0 THEN NULL ELSE c_custkey END AS a, c_custkey, c_name FROM customer)"
_NULL_S = "(SELECT CASE WHEN user_id % 7 = 0 THEN NULL ELSE user_id END AS b, event_id, user_id FROM events)"
for _strategy_name in ("rr", "ids", "split", "histogram", "shuffle", "cogroup", "salted", "semijoin", "replicate"):
    register(f"{_strategy_name}_null_keys", _nulls(_strategy_name), f"SELECT r.*, s.* FROM {_NULL_R} r LEFT JOIN {_NULL_S} s ON a = b")
register("rr_null_safe", _nulls("rr", True), f"SELECT r.*, s.* FROM {_NULL_R} r LEFT JOIN {_NULL_S} s ON a IS NOT DISTINCT FROM b")


def _dups(strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = load(spark, sf_dir, "events", ["user_id", "event_id"])
        s = load(spark, sf_dir, "orders", ["o_custkey", "o_orderkey"])
        spec = JoinSpec("user_id", "o_custkey", rid=("event_id",))
        f = F.pmod("o_orderkey", F.lit(N)).cast("int")
        if strategy == "rr":
            return request_reply.request_reply(r, s, spec, f, N)
        if strategy == "rr_salted":
            return request_reply.request_reply(r, s, spec, f, N, reply_salts=4)
        if strategy == "histogram":
            return histogram.histogram_outer(r, s, spec, N, f)
        if strategy == "replicate":
            return replicate.replicate_outer(r, s, spec)
        return replicate.replicate_outer_ids(r, s, spec, f, N)

    return run


for _strategy_name in ("rr", "rr_salted", "histogram", "replicate", "ids"):
    register(f"{_strategy_name}_dup_keys", _dups(_strategy_name), "SELECT user_id, event_id, o_custkey, o_orderkey FROM events LEFT JOIN orders ON user_id = o_custkey")


def _composite(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = load(spark, sf_dir, "lineitem", ["l_partkey", "l_suppkey", "l_orderkey", "l_linenumber"])
    r = s.select(F.col("l_partkey").alias("pk"), F.col("l_suppkey").alias("sk")).distinct()
    return request_reply.request_reply(r, s, JoinSpec(("pk", "sk"), ("l_partkey", "l_suppkey"), rid=("pk", "sk")), frag(), N)


register("rr_composite", _composite, "SELECT pk, sk, l_partkey, l_suppkey, l_orderkey, l_linenumber FROM (SELECT DISTINCT l_partkey AS pk, l_suppkey AS sk FROM lineitem) r LEFT JOIN lineitem ON pk = l_partkey AND sk = l_suppkey")


def _residual(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = load(spark, sf_dir, "customer", ["c_custkey", "c_acctbal"])
    s = load(spark, sf_dir, "orders", ["o_custkey", "o_orderkey", "o_totalprice"])
    spec = JoinSpec("c_custkey", "o_custkey", rid=("c_custkey",), residual="o_totalprice > 40 * c_acctbal")
    return request_reply.request_reply(r, s, spec, F.pmod("o_orderkey", F.lit(N)).cast("int"), N)


register("rr_residual", _residual, "SELECT c_custkey, c_acctbal, o_custkey, o_orderkey, o_totalprice FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_totalprice > 40 * c_acctbal")


def _uniform(percent: int, strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"])
        r = s.select(derived.with_selectivity(F.col("o_orderkey"), percent).alias("a"), F.col("o_orderkey").alias("own"))
        spec = JoinSpec("a", "o_orderkey", rid=("own",))
        f = F.pmod("o_orderkey", F.lit(N)).cast("int")
        if strategy == "rr":
            return request_reply.request_reply(r, s, spec, f, N)
        if strategy.startswith("split"):  # no key occurs twice, so none is hot
            hot = freeze(hot_keys(s, "o_orderkey", min_count=1, mode="modular", row_number=F.col("o_orderkey")))
            return split.split_outer(r, s, spec, hot, strategy.removeprefix("split_"), f, N)
        return STRATEGIES[strategy](r, s, spec)

    return run


for _percent in (0, 50, 100):
    for _strategy_name in ("rr", *METHODS):
        register(
            f"{_strategy_name}_distinct_sel{_percent}",
            _uniform(_percent, _strategy_name),
            f"SELECT a, own, o_orderkey, o_totalprice FROM (SELECT CASE WHEN (o_orderkey * 37 + 11) % 100 < {_percent} THEN o_orderkey ELSE -(o_orderkey + 1) END AS a, o_orderkey AS own FROM orders) r LEFT JOIN (SELECT o_orderkey, o_totalprice FROM orders) s ON a = o_orderkey",
        )


# ---- intermediates


def _intermediate(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, "zipf11", 50)
        p = request_reply.plan(r, s, PAIR, frag(), N)
        if name == "requests":
            return p["requests"].toDF("b", "frag")
        if name == "misses":
            return p["misses"].select(*r.columns)
        return p["replies"].select(*r.columns, F.col(FRAG).alias("frag"))

    return run


_REQ = f"(SELECT DISTINCT b, {frag_sql()} AS frag FROM {zipf_sql('zipf11')} z)"
register("requests_by_fragment", _intermediate("requests"), f"SELECT * FROM {_REQ} q")
register("replies_by_fragment", _intermediate("replies"), f"SELECT r.*, frag FROM {part_sql(50)} r JOIN {_REQ} q ON a = b")
register("misses", _intermediate("misses"), _sql["rr_anti_zipf11_sel50"])


def _miss_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, s = zipf_pair(spark, sf_dir, "zipf11", 50)
    rk, sk = with_keys(with_rid(r, ("p_partkey",)), s, PAIR)
    return replicate.local_misses(rk, sk, frag(), N).groupBy(F.col(RID).alias("p_partkey")).agg(F.count("*").alias("reports"))


register("miss_id_counts", _miss_ids, f"SELECT p_partkey, count(*) AS reports FROM {part_sql(50)} r CROSS JOIN range({N}) f(frag) WHERE NOT EXISTS (SELECT 1 FROM {_REQ} q WHERE q.b = r.a AND q.frag = f.frag) GROUP BY p_partkey")
register("replicated_t", on_pair(lambda r, s, spec: replicate.hits(*with_keys(with_rid(r, spec.rid), s, spec), spec).select("p_partkey", *s.columns), "zipf11", 50), f"SELECT p_partkey, s.* FROM {part_sql(50)} r JOIN {zipf_sql('zipf11')} s ON a = b")


def _split_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, s = zipf_pair(spark, sf_dir, "zipf11", 50)
    p = split.parts(r, s, PAIR, hot_of(s))
    every = [p[k].select(F.lit(k).alias("part"), F.col("b" if k[0] == "s" else "a").alias("key")) for k in ("s_loc", "s_redis", "r_dup", "r_redis")]
    out = every[0]
    for e in every[1:]:
        out = out.unionByName(e)
    return out.groupBy("part", "key").agg(F.count("*").alias("n_rows"))


_HOT11 = hot_sql("zipf11")
register(
    "split_parts",
    _split_parts,
    f"SELECT part, key, count(*) AS n_rows FROM (SELECT CASE WHEN b IN (SELECT key FROM {_HOT11} h) THEN 's_loc' ELSE 's_redis' END AS part, b AS key FROM {zipf_sql('zipf11')} s UNION ALL SELECT CASE WHEN a IN (SELECT key FROM {_HOT11} h) THEN 'r_dup' ELSE 'r_redis' END, a FROM {part_sql(50)} r) t GROUP BY part, key",
)


# ---- hot keys, histograms, costs, skew


def _hot(skew: str, min_count: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _, s = zipf_pair(spark, sf_dir, skew, 50)
        return hot_keys(s, "b", min_count=min_count, mode="modular", row_number=sampled())

    return run


for _skew in SKEW:
    register(f"hot_keys_{_skew}", _hot(_skew, 100), f"SELECT * FROM {hot_sql(_skew)} h")
for _least in (5, 20, 1_000_000):
    register(f"hot_keys_zipf11_min{_least}", _hot("zipf11", _least), f"SELECT * FROM {hot_sql('zipf11', _least)} h")
register("hot_keys_random_sample", lambda spark, sf_dir: hot_keys(zipf_pair(spark, sf_dir, "zipf12", 50)[1], "b"))
register("hot_keys_sketch", lambda spark, sf_dir: sketched_hot_keys(zipf_pair(spark, sf_dir, "zipf12", 50)[1], "b", 20))


def _swept(rate: float, min_count: int) -> Query:
    """The result must not move with the sample's rate and the threshold."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, "zipf12", 50)
        hot = freeze(hot_keys(s, "b", rate=rate, min_count=min_count, mode="modular", row_number=sampled()))
        return split.split_outer(r, s, PAIR, hot, "ids", frag(), N)

    return run


for _rate, _least in ((0.01, 5), (0.1, 20), (1.0, 500), (1.0, 10_000_000)):
    register(f"sweep_split_ids_rate{round(_rate * 100)}_min{_least}", _swept(_rate, _least), pair_sql("zipf12", 50))


def _cost(fn: Callable[..., DataFrame], skew: str, percent: int, n: int = N) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, skew, percent)
        return fn(r, s, n)

    return run


def moved_sql(skew: str, percent: int, n: int) -> str:
    return f"""WITH r AS {part_sql(percent)}, s AS {zipf_sql(skew)}, hot AS {hot_sql(skew)},
    k AS (SELECT s.b AS key, count(*) AS f_s, count(DISTINCT {frag_sql(n)}) AS frags FROM s GROUP BY s.b),
    rr AS (SELECT a AS key, count(*) AS f_r FROM r GROUP BY a),
    j AS (SELECT k.key, f_s, frags, coalesce(f_r, 0) AS f_r, k.key IN (SELECT key FROM hot) AS hot FROM k LEFT JOIN rr ON k.key = rr.key),
    t AS (SELECT coalesce(sum(frags), 0) AS u, coalesce(sum(frags * f_r), 0) AS m, coalesce(sum(f_s * f_r), 0) AS o, coalesce(sum(CASE WHEN hot THEN f_s * f_r END), 0) AS o_hot, coalesce(sum(CASE WHEN hot THEN frags * f_r END), 0) AS m_hot, coalesce(sum(CASE WHEN hot THEN f_s END), 0) AS s_loc FROM j),
    z AS (SELECT count(*) AS nr, count(*) FILTER (a IN (SELECT key FROM hot)) AS r_dup FROM r), y AS (SELECT count(*) AS ns FROM s)
    SELECT strategy, CAST(n_rows AS BIGINT) AS n_rows FROM (
      SELECT 'shuffle' AS strategy, nr + ns AS n_rows FROM t, z, y
      UNION ALL SELECT 'replicate', {n} * nr + nr + o FROM t, z, y
      UNION ALL SELECT 'replicate_ids', {n} * nr + {n} * nr - m FROM t, z, y
      UNION ALL SELECT 'split_replicate', nr - r_dup + ns - s_loc + {n} * r_dup + r_dup + o_hot FROM t, z, y
      UNION ALL SELECT 'split_ids', nr - r_dup + ns - s_loc + {n} * r_dup + {n} * r_dup - m_hot FROM t, z, y
      UNION ALL SELECT 'request_reply', nr + u + m FROM t, z, y)"""


def _moved(r: DataFrame, s: DataFrame, n: int) -> DataFrame:
    return costs.rows_moved(r, s, "a", "b", n, frag(n), hot_of(s))


for _skew, _percent, _n in [(k, 50, 8) for k in SKEW] + [("zipf11", 0, 8), ("zipf11", 100, 8), ("zipf11", 50, 4), ("zipf11", 50, 16), ("zipf11", 50, 32)]:
    register(f"cost_rows_moved_{_skew}_sel{_percent}_n{_n}", _cost(_moved, _skew, _percent, _n), moved_sql(_skew, _percent, _n))


def load_sql(skew: str, percent: int, n: int) -> str:
    unit = lambda x: f"CAST((({x} % {n}) + {n}) % {n} AS INTEGER)"
    return f"""WITH r AS {part_sql(percent)}, s AS {zipf_sql(skew)}, q AS (SELECT DISTINCT b, {frag_sql(n)} AS frag FROM s),
    e AS (SELECT 'shuffle' AS stage, {unit('a')} AS unit FROM r UNION ALL SELECT 'shuffle', {unit('b')} FROM s
      UNION ALL SELECT 'probe', {unit('a')} FROM r UNION ALL SELECT 'probe', {unit('b')} FROM q
      UNION ALL SELECT 'replies', frag FROM q JOIN r ON a = b)
    SELECT st.stage, CAST(u.unit AS INTEGER) AS unit, count(e.unit) AS n_rows FROM (VALUES ('shuffle'), ('probe'), ('replies')) st(stage) CROSS JOIN range({n}) u(unit)
    LEFT JOIN e ON e.stage = st.stage AND e.unit = u.unit GROUP BY st.stage, u.unit"""


for _skew in ("zipf0", "zipf11", "zipf13"):
    register(f"cost_load_per_unit_{_skew}", _cost(lambda r, s, n: costs.load_per_unit(r, s, "a", "b", n, frag(n)), _skew, 50), load_sql(_skew, 50, N))
for _n in (4, 8, 16, 32):
    register(
        f"load_imbalance_zipf11_n{_n}",
        _cost(lambda r, s, n: costs.imbalance(costs.load_per_unit(r, s, "a", "b", n, frag(n))), "zipf11", 50, _n),
        f"SELECT stage, max(n_rows) AS most, CAST(sum(n_rows) AS BIGINT) AS total, CAST((max(n_rows) * count(*) * 100) // sum(n_rows) AS BIGINT) AS percent FROM ({load_sql('zipf11', 50, _n)}) l GROUP BY stage",
    )


def scaled(name: str, skew: str = "zipf11", percent: int = 50) -> Callable[[SparkSession, str, int], DataFrame]:
    """A method at any number of fragments: (spark, sf_dir, n) to its join."""

    def run(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
        r, s = zipf_pair(spark, sf_dir, skew, percent)
        made = {
            "shuffle": lambda: shuffle.shuffle_outer(r, s, PAIR),
            "split_replicate": lambda: split.split_outer(r, s, PAIR, hot_of(s), "replicate"),
            "split_ids": lambda: split.split_outer(r, s, PAIR, hot_of(s), "ids", frag(n), n),
            "rr_pinned": lambda: pinned_rr(r, s.repartition(n), PAIR, n),
            "rr": lambda: request_reply.request_reply(r, s, PAIR, frag(n), n),
        }
        return made[name]()

    return run


def _volume_by_workers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, workers, records, per_worker): shuffle records read at 4, 8, 16 and 32 fragments, measured."""
    rows = [(name, n, x["records"], x["records"] / n) for name in METHODS for n in (4, 8, 16, 32) for x in [metrics.at_workers(spark, n, lambda n=n, name=name: metrics.shuffle_read(scaled(name)(spark, sf_dir, n)))]]
    return spark.createDataFrame(rows, "method string, workers int, records long, per_worker double")


register("volume_by_workers_zipf11", _volume_by_workers)
register(
    "request_statistics_zipf11",
    _cost(lambda r, s, n: costs.request_stats(r, s, "a", "b", frag(n)), "zipf11", 50),
    f"WITH r AS {part_sql(50)}, q AS {_REQ}, f AS (SELECT a, count(*) AS f_r FROM r GROUP BY a) SELECT count(*) AS requests, count(f_r) AS hit_requests, CAST(coalesce(sum(f_r), 0) AS BIGINT) AS replies, (SELECT count(*) FROM r WHERE a NOT IN (SELECT b FROM q)) AS misses FROM q LEFT JOIN f ON a = b",
)
register(
    "split_sizes_zipf11",
    _cost(lambda r, s, n: costs.split_sizes(r, s, "a", "b", hot_of(s)), "zipf11", 50),
    f"WITH r AS {part_sql(50)}, s AS {zipf_sql('zipf11')}, hot AS {_HOT11} SELECT (SELECT count(*) FROM s WHERE b IN (SELECT key FROM hot)) AS s_loc, (SELECT count(*) FROM s WHERE b NOT IN (SELECT key FROM hot)) AS s_redis, (SELECT count(*) FROM r WHERE a IN (SELECT key FROM hot)) AS r_dup, (SELECT count(*) FROM r WHERE a NOT IN (SELECT key FROM hot)) AS r_redis",
)


def stats_sql(skew: str) -> str:
    return f"WITH c AS (SELECT b AS key, count(*) AS n FROM {zipf_sql(skew)} z GROUP BY b) SELECT (SELECT count(*) FROM c) AS n_keys, (SELECT CAST(sum(n) AS BIGINT) FROM c) AS n_rows, (SELECT max(n) FROM c) AS top1, (SELECT CAST(sum(n) AS BIGINT) FROM (SELECT n FROM c ORDER BY n DESC LIMIT 10) t) AS top10"


for _skew in SKEW:
    register(f"skew_stats_{_skew}", _cost(lambda r, s, n: costs.skew_stats(s, "b"), _skew, 50), stats_sql(_skew))
    register(
        f"skew_class_{_skew}",
        _cost(lambda r, s, n: costs.skew_class(costs.skew_stats(s, "b")), _skew, 50),
        f"SELECT *, CASE WHEN top1 * 100 < n_rows THEN 'none' WHEN top1 * 100 < 8 * n_rows THEN 'low' WHEN top1 * 100 < 15 * n_rows THEN 'moderate' ELSE 'high' END AS skew_class FROM ({stats_sql(_skew)}) t",
    )
for _percent in (0, 50, 100):
    register(f"selectivity_zipf11_sel{_percent}", _cost(lambda r, s, n: costs.selectivity(r, s, "a", "b"), "zipf11", _percent), f"SELECT count(*) AS n_rows, count(*) FILTER (a IN (SELECT b FROM {zipf_sql('zipf11')} s)) AS matched FROM {part_sql(_percent)} r")
register("top_keys_zipf12", _cost(lambda r, s, n: costs.top_keys(s, "b"), "zipf12", 50), f"SELECT *, CAST(row_number() OVER (ORDER BY n DESC, key) AS INTEGER) AS rank FROM (SELECT b AS key, count(*) AS n FROM {zipf_sql('zipf12')} z GROUP BY b ORDER BY n DESC, key LIMIT 10) t")
register(
    "miss_once_zipf11",
    lambda spark, sf_dir: (lambda r, s: costs.miss_errors(request_reply.request_reply(r, s, PAIR, frag(), N), r, s, "a", "b", "p_partkey"))(*zipf_pair(spark, sf_dir, "zipf11", 50)),
    "SELECT CAST(0 AS BIGINT) AS false_misses, CAST(0 AS BIGINT) AS missing_misses, CAST(0 AS BIGINT) AS repeated_misses",
)
_HIST = f"(SELECT b AS key, {frag_sql()} AS frag, count(*) AS f_s FROM {zipf_sql('zipf11')} z GROUP BY 1, 2)"
_FR = f"(SELECT a AS key, count(*) AS f_r FROM {part_sql(50)} r GROUP BY a)"
register("key_histogram", _cost(lambda r, s, n: histogram.key_histogram(*with_keys(r, s, PAIR), frag(n)), "zipf11", 50), f"SELECT h.key, frag, f_r, f_s, f_r * f_s AS work FROM {_HIST} h JOIN {_FR} f ON h.key = f.key")
register(
    "balance_plan",
    _cost(lambda r, s, n: histogram.balance_plan(histogram.key_histogram(*with_keys(r, s, PAIR), frag(n)), n), "zipf11", 50),
    f"""WITH k AS (SELECT h.key, max(f_r) AS f_r, CAST(sum(f_s) AS BIGINT) AS f_s, CAST(sum(f_r * f_s) AS BIGINT) AS work FROM {_HIST} h JOIN {_FR} f ON h.key = f.key GROUP BY h.key),
    e AS (SELECT *, CAST(sum(work) OVER (ORDER BY key ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto, CAST(sum(work) OVER () AS BIGINT) AS whole FROM k)
    SELECT key, f_r, f_s, work, CAST(least({N - 1}, (upto - work) * {N} // whole) AS INTEGER) AS first_slot, CAST(least({N - 1}, (upto - 1) * {N} // whole) AS INTEGER) AS last_slot FROM e""",
)


# ---- other joins and aggregates


def _range(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = load(spark, sf_dir, "part", ["p_partkey", "p_size"])
    bands = spark.createDataFrame([("small", 1, 10), ("middle", 8, 25), ("large", 26, 50)], "band string, low int, high int")
    return relational.range_join(part, bands, "p_size", "low", "high", 10, "left")


register("range_join_part_size", _range, "SELECT p_partkey, p_size, band, low, high FROM part LEFT JOIN (VALUES ('small', 1, 10), ('middle', 8, 25), ('large', 26, 50)) t(band, low, high) ON p_size BETWEEN low AND high")


def _as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events", ["event_id", "ts", "user_id"])
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    return relational.as_of_join(e, o, "user_id", "o_custkey", "ts", "o_orderdate", "o_orderkey").select("event_id", "o_orderkey")


register("as_of_events_orders", _as_of, "SELECT event_id, o_orderkey FROM (SELECT event_id, o_orderkey, row_number() OVER (PARTITION BY event_id ORDER BY o_orderdate DESC, o_orderkey DESC) AS rn FROM events LEFT JOIN orders ON user_id = o_custkey AND o_orderdate <= ts) t WHERE rn = 1")


def _interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events", ["event_id", "ts", "event_type"])
    a = e.where("event_type = 'purchase'").select(F.col("event_id").alias("id_a"), F.col("ts").alias("ts_a"))
    b = e.where("event_type = 'signup' OR event_type = 'login'").select(F.col("event_id").alias("id_b"), F.col("ts").alias("ts_b"))
    return relational.interval_join(a, b, "ts_a", "ts_b", 60).select("id_a", "id_b")


register("interval_join_events", _interval, "SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.event_type = 'purchase' AND b.event_type IN ('signup', 'login') AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 60000000")


def _theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts, nations = load(spark, sf_dir, "part", ["p_partkey", "p_size"]), load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])
    return relational.theta_join(parts, nations, "p_size < n_nationkey and p_partkey > 10 * n_regionkey", "left")


register("theta_join_part_nation", _theta, "SELECT p_partkey, p_size, n_nationkey, n_regionkey FROM part LEFT JOIN nation ON p_size < n_nationkey AND p_partkey > 10 * n_regionkey")


def _chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = [
        (load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"]), "r_regionkey", "n_regionkey"),
        (load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), "n_nationkey", "c_nationkey"),
        (load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), "c_custkey", "o_custkey"),
    ]
    return relational.outer_chain(load(spark, sf_dir, "region", ["r_regionkey", "r_name"]), steps, shuffle.aqe_outer)


register("outer_chain", _chain, "SELECT r_regionkey, r_name, n_nationkey, n_regionkey, c_custkey, c_nationkey, o_orderkey, o_custkey FROM region LEFT JOIN nation ON r_regionkey = n_regionkey LEFT JOIN customer ON n_nationkey = c_nationkey LEFT JOIN orders ON c_custkey = o_custkey")


def _cube(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        part = load(spark, sf_dir, "part", ["p_partkey", "p_brand"])
        items = load(spark, sf_dir, "lineitem", ["l_partkey", "l_returnflag", "l_quantity"])
        rows = request_reply.request_reply(part, items, JoinSpec("p_partkey", "l_partkey", rid=("p_partkey",)), F.pmod(F.xxhash64("l_partkey", "l_quantity"), F.lit(N)).cast("int"), N)
        return relational.grouped_totals(rows.withColumn("q", F.col("l_quantity").cast("bigint")), ["p_brand", "l_returnflag"], "q", kind)

    return run


for _grouping in ("cube", "rollup"):
    register(f"{_grouping}_part_lineitem", _cube(_grouping), f"SELECT p_brand, l_returnflag, count(*) AS n_rows, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS total FROM part LEFT JOIN lineitem ON p_partkey = l_partkey GROUP BY {_grouping}(p_brand, l_returnflag)")
register("outer_to_inner", lambda spark, sf_dir: request_reply_filtered(spark, sf_dir), "SELECT c_custkey, o_custkey, o_totalprice FROM customer JOIN orders ON c_custkey = o_custkey WHERE o_totalprice > 1000")


def request_reply_filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A filter that rejects nulls above an outer join: the optimiser makes it an inner one."""
    c, o = load(spark, sf_dir, "customer", ["c_custkey"]), load(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"])
    return shuffle.shuffle_outer(c, o, JoinSpec("c_custkey", "o_custkey")).where("o_totalprice > 1000")


# ---- helpers that users of the joins reach for, and streams


def _table(name: str, columns: list[str], make: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: make(load(spark, sf_dir, name, columns))


def _event_windows(e: DataFrame) -> DataFrame:
    line = W.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select(
        "event_id",
        F.row_number().over(line).alias("nth"),
        F.rank().over(W.partitionBy("user_id").orderBy("event_type")).alias("type_rank"),
        F.dense_rank().over(W.partitionBy("user_id").orderBy("event_type")).alias("type_dense"),
        F.ntile(4).over(line).alias("quarter"),
        F.lag("event_id").over(line).alias("before"),
        F.lead("event_id").over(line).alias("after"),
        F.first("event_id").over(line).alias("first_id"),
        F.nth_value("event_id", 2).over(line.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second_id"),
        F.count("*").over(line.rowsBetween(-2, 0)).alias("last_three"),
        F.count("*").over(W.partitionBy("user_id").orderBy(F.expr("unix_micros(cast(ts as timestamp)) div 1000000")).rangeBetween(-86_400, 0)).alias("last_day"),
    )


register(
    "windows_events",
    _table("events", ["event_id", "ts", "user_id", "event_type"], _event_windows),
    """SELECT event_id, CAST(row_number() OVER l AS INTEGER) AS nth, CAST(rank() OVER (PARTITION BY user_id ORDER BY event_type) AS INTEGER) AS type_rank,
    CAST(dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS INTEGER) AS type_dense, CAST(ntile(4) OVER l AS INTEGER) AS quarter, lag(event_id) OVER l AS before, lead(event_id) OVER l AS after,
    first_value(event_id) OVER l AS first_id, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_id,
    count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last_three,
    count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS last_day FROM events WINDOW l AS (PARTITION BY user_id ORDER BY ts, event_id)""",
)
register(
    "json_and_dates",
    _table("events", ["event_id", "ts", "props"], lambda e: e.select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), F.year("ts").alias("y"), F.dayofmonth("ts").alias("d"), F.date_format(F.date_trunc("month", "ts"), "yyyy-MM-dd").alias("month"))),
    "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(year(ts) AS INTEGER) AS y, CAST(day(ts) AS INTEGER) AS d, strftime(date_trunc('month', ts), '%Y-%m-%d') AS month FROM events",
)
register(
    "strings_and_arrays",
    _table("part", ["p_partkey", "p_name", "p_type"], lambda p: p.select("p_partkey", F.upper("p_name").alias("name"), F.size(F.split("p_type", " ")).alias("words"), F.substring("p_type", 1, 3).alias("start"), F.array_join(F.reverse(F.split("p_name", " ")), "-").alias("turned"))),
    "SELECT p_partkey, upper(p_name) AS name, CAST(len(string_split(p_type, ' ')) AS INTEGER) AS words, substr(p_type, 1, 3) AS start, array_to_string(list_reverse(string_split(p_name, ' ')), '-') AS turned FROM part",
)
register(
    "pivot_flags",
    _table("lineitem", ["l_partkey", "l_returnflag"], lambda x: x.groupBy("l_partkey").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_partkey")).na.fill(0)),
    'SELECT l_partkey, count(*) FILTER (l_returnflag = \'A\') AS "A", count(*) FILTER (l_returnflag = \'N\') AS "N", count(*) FILTER (l_returnflag = \'R\') AS "R" FROM lineitem GROUP BY l_partkey',
)
_SETS = {
    "union_all": (lambda a, b: a.unionByName(b), "UNION ALL"),
    "intersect": (lambda a, b: a.intersect(b), "INTERSECT"),
    "except": (lambda a, b: a.subtract(b), "EXCEPT"),
    "except_all": (lambda a, b: a.exceptAll(b), "EXCEPT ALL"),
    "intersect_all": (lambda a, b: a.intersectAll(b), "INTERSECT ALL"),
}
for _name, (_op, _word) in _SETS.items():
    register(
        f"keys_{_name}",
        lambda spark, sf_dir, op=_op: op(load(spark, sf_dir, "orders", ["o_custkey"]).toDF("k"), load(spark, sf_dir, "events", ["user_id"]).toDF("k")),
        f"SELECT o_custkey AS k FROM orders {_word} SELECT user_id FROM events",
    )
register(
    "predicates",
    _table("lineitem", ["l_orderkey", "l_linenumber", "l_quantity", "l_returnflag", "l_shipdate"], lambda x: relational.where(x, "l_quantity between 10 and 20", "l_returnflag in ('A', 'R')", F.col("l_shipdate") >= "1994-01-01").select("l_orderkey", "l_linenumber", "l_quantity", "l_returnflag")),
    "SELECT l_orderkey, l_linenumber, l_quantity, l_returnflag FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate >= TIMESTAMP '1994-01-01'",
)
register(
    "null_safe_join",
    lambda spark, sf_dir: shuffle.aqe_outer(load(spark, sf_dir, "nation", ["n_nationkey"]).selectExpr("nullif(n_nationkey % 5, 0) as a", "n_nationkey"), load(spark, sf_dir, "region", ["r_regionkey", "r_name"]).selectExpr("nullif(r_regionkey, 0) as b", "r_name"), JoinSpec("a", "b", null_safe=True)),
    "SELECT a, n_nationkey, b, r_name FROM (SELECT nullif(n_nationkey % 5, 0) AS a, n_nationkey FROM nation) LEFT JOIN (SELECT nullif(r_regionkey, 0) AS b, r_name FROM region) ON a IS NOT DISTINCT FROM b",
)


register(
    "dates_and_intervals",
    _table(
        "orders",
        ["o_orderkey", "o_orderdate"],
        lambda o: o.select("o_orderkey", F.date_diff(F.lit("1999-01-01").cast("date"), F.col("o_orderdate").cast("date")).cast("long").alias("days"), F.date_format(F.add_months(F.col("o_orderdate").cast("date"), 2), "yyyy-MM-dd").alias("later"), F.date_format((F.col("o_orderdate").cast("date") + F.make_interval(days=F.lit(10))).cast("date"), "yyyy-MM-dd").alias("soon")),
    ),
    "SELECT o_orderkey, CAST(DATE '1999-01-01' - CAST(o_orderdate AS DATE) AS BIGINT) AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH, '%Y-%m-%d') AS later, strftime(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY, '%Y-%m-%d') AS soon FROM orders",
)
register(
    "maps_json_and_patterns",
    _table(
        "part",
        ["p_partkey", "p_brand", "p_size"],
        lambda p: p.withColumn("m", F.map_from_arrays(F.array(F.lit("brand"), F.lit("size")), F.array("p_brand", F.col("p_size").cast("string"))))
        .withColumn("j", F.to_json("m"))
        .select("p_partkey", F.element_at("m", "size").cast("bigint").alias("size"), F.from_json("j", "brand string, size string")["brand"].alias("brand"), F.size(F.map_keys("m")).cast("bigint").alias("entries"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.regexp_replace("p_brand", "[^0-9]+", "#").alias("masked")),
    ),
    "SELECT p_partkey, CAST(p_size AS BIGINT) AS size, p_brand AS brand, CAST(2 AS BIGINT) AS entries, regexp_extract(p_brand, '[0-9]+') AS digits, regexp_replace(p_brand, '[^0-9]+', '#', 'g') AS masked FROM part",
)
register(
    "spread_of_quantities",
    _table("lineitem", ["l_returnflag", "l_quantity"], lambda x: x.groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median"), F.round(F.stddev_samp("l_quantity"), 6).alias("spread"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"), F.round(F.avg("l_quantity"), 6).alias("mean"))),
    "SELECT l_returnflag, CAST(quantile_cont(l_quantity, 0.5) AS DOUBLE) AS median, round(stddev_samp(l_quantity), 6) AS spread, min(l_quantity) AS least, max(l_quantity) AS most, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY l_returnflag",
)


def _sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per skew, what sketches of fixed size say against exact counts: distinct keys, and rows of the most frequent key
    by a count-min sketch. ``true`` if each is within its promised error."""
    out = None
    for name in SKEW:
        _, s = zipf_pair(spark, sf_dir, name, 50)
        exact = costs.skew_stats(s, "b")
        top = costs.top_keys(s, "b", 1).select("key", "n")
        about = s.agg(F.approx_count_distinct("b", 0.02).alias("about"), F.count_min_sketch("b", F.lit(0.001), F.lit(0.99), F.lit(42)).alias("sketch"))
        estimate = about.join(top).join(exact)
        row = estimate.select(F.lit(name).alias("skew"), (F.abs(F.col("about") - F.col("n_keys")) <= 0.1 * F.col("n_keys")).alias("distinct_near"), (F.octet_length("sketch") < 1_000_000).alias("sketch_small"), "n_keys", F.col("n").alias("top"))
        out = row if out is None else out.unionByName(row)
    return out


register("sketches_by_skew", _sketches, " UNION ALL ".join(f"SELECT '{k}' AS skew, true AS distinct_near, true AS sketch_small, n_keys, top1 AS top FROM ({stats_sql(k)}) t" for k in SKEW))


def _sql_functions(text: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        from skewjoin.functions import sql

        sql.register(spark, sf_dir)
        return spark.sql(text)

    return run


register("udtf_zipf_ranks", _sql_functions("SELECT key, round(share, 9) AS share FROM zipf_ranks(50, 1.1D)"), "SELECT CAST(k AS BIGINT) AS key, round(power(k + 1, -1.1) / sum(power(k + 1, -1.1)) OVER (), 9) AS share FROM range(50) t(k)")
register("udaf_imbalance", _sql_functions("SELECT round(imbalance(CAST(n AS DOUBLE)), 6) AS ratio FROM (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey)"), "SELECT round(max(n) / avg(n), 6) AS ratio FROM (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) t")


def _request_bitmaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The requests of every fragment as a bitmap of its distinct keys: (frag, n_keys), counted from the bitmaps."""
    _, s = zipf_pair(spark, sf_dir, "zipf11", 50)
    return request_reply.request_bitmaps(s.select(F.col("b").alias(SKEY), frag().alias(FRAG))).groupBy(F.col(FRAG).alias("frag")).agg(F.sum(F.bitmap_count("keys")).alias("n_keys"))


register("request_bitmaps_zipf11", _request_bitmaps, f"SELECT {frag_sql()} AS frag, count(DISTINCT b) AS n_keys FROM {zipf_sql('zipf11')} z GROUP BY 1")


def _streamed(kind: str) -> Query:
    """Events as a stream of two files, joined or counted batch by batch; the batches' results are read back."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        events = load(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
        root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
        for k in (0, 1):
            events.where(f"event_id % 2 = {k}").write.mode("append").parquet(f"{root}/in")
        stream = streams.source(spark, f"{root}/in", events.schema, 1)
        if kind == "request_reply":
            orders = load(spark, sf_dir, "orders", ["o_custkey", "o_orderkey"])
            each = streams.request_reply_batches(orders, JoinSpec("user_id", "o_custkey", rid=("event_id",)), F.pmod("o_orderkey", F.lit(N)).cast("int"), N, lambda df, n: df.select("event_id", "user_id", "o_orderkey").write.mode("overwrite").parquet(f"{root}/out/batch={n}"))
        elif kind == "windows":
            return _drained(streams.window_counts(streams.watermarked(stream, "ts", "100000 days"), "ts", ["event_type"], "tumbling", "1 hour"), "complete", root)
        elif kind == "dedup":
            return _drained(streams.dedup(streams.watermarked(stream, "ts", "100000 days").select("event_id", "ts"), ["event_id"]).select("event_id"), "append", root)
        else:
            customers = load(spark, sf_dir, "customer", ["c_custkey", "c_name"])
            joined = streams.enrich(stream, customers, JoinSpec("user_id", "c_custkey")).select("event_id", "user_id", "c_name")
            stream, each = joined, lambda df, n: df.write.mode("overwrite").parquet(f"{root}/out/batch={n}")
        query = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{root}/log").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.parquet(f"{root}/out").drop("batch")

    return run


def _drained(stream: DataFrame, mode: str, root: str) -> DataFrame:
    """All that a stream gives until its input is used up; in complete mode the last state of it."""
    spark = stream.sparkSession
    each = lambda df, n: df.write.mode("overwrite").parquet(f"{root}/out/batch={n:04d}")
    stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", f"{root}/log").trigger(availableNow=True).start().awaitTermination()
    out = spark.read.option("basePath", f"{root}/out").parquet(f"{root}/out")
    if mode == "complete":
        out = out.join(F.broadcast(out.agg(F.max("batch").alias("batch"))), "batch", "left_semi")
    return out.drop("batch")


register("stream_request_reply", _streamed("request_reply"), "SELECT event_id, user_id, o_orderkey FROM events LEFT JOIN orders ON user_id = o_custkey")
register("stream_windows", _streamed("windows"), 'SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS "end", event_type, count(*) AS n_rows FROM events GROUP BY ALL')
register("stream_dedup", _streamed("dedup"), "SELECT DISTINCT event_id FROM events")
register("stream_enrich", _streamed("enrich"), "SELECT event_id, user_id, c_name FROM events LEFT JOIN customer ON user_id = c_custkey")


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)
