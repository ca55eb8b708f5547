"""The request-and-reply join: S stays, its fragments ask for the distinct keys they hold.

R is spread by key and meets the requests; a row that nobody asked for is unmatched, and every other row is sent to
the fragments that asked. A hot key costs one request and one reply a fragment, however many rows it has, and S is
never moved by key. ``plan`` names the intermediates.

Assembly ``fused``: unmatched rows travel with the replies under some fragment's label; they hold a key that no row of
S has, so a left join from the replies extends them with nulls, once. ``union``: they are put beside the result
instead, which keeps the two parts apart but spreads R twice.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.operators.local import HINTS
from skewjoin.plans.spec import ASKED, FRAG, RID, RKEY, SKEY, JoinSpec, null_extended, outputs, with_keys
from skewjoin.sources.fragments import allow_subset_copartition, label_of
from skewjoin.sources.store import frozen, with_rid

REPLY_FRAG = "__reply_frag"


def spread(rows: DataFrame, key: str, n: int, hash: str = "spark", unit: str = "__unit") -> DataFrame:
    """Rows by key over n units, the unit's label in ``unit``: by Spark's hash, or for integer keys by key modulo n, as the
    cost tables count. Rows without a key are in unit 0."""
    number = F.pmod(F.xxhash64(key) if hash == "spark" else F.coalesce(F.col(key), F.lit(0)), F.lit(n))
    return rows.withColumn(unit, label_of(number, n)).repartition(n, unit)


def requests(sk: DataFrame, key: str = SKEY, frag: str = FRAG) -> DataFrame:
    """(key, frag): the distinct keys of every fragment. Reads two columns; exchange-free on a pinned table."""
    return sk.where(F.col(key).isNotNull()).select(F.col(key).alias(ASKED), frag).distinct()


def request_bitmaps(sk: DataFrame, key: str = SKEY, frag: str = FRAG) -> DataFrame:
    """(frag, bucket, keys): the distinct non-negative integer keys of every fragment as bitmaps of 32,768 keys each: one
    bit a request, so dense keys cost an eighth of a byte instead of a row. Partial bitmaps are joined after the shuffle."""
    rows = sk.where(F.col(key) >= 0).select(frag, (F.bitmap_bucket_number(F.col(key) + 1)).alias("bucket"), F.bitmap_bit_position(F.col(key) + 1).alias("bit"))
    return rows.groupBy(frag, "bucket").agg(F.bitmap_construct_agg("bit").alias("keys"))


def probe(rk: DataFrame, asked: DataFrame, n: int | None = None, hash: str | None = None) -> DataFrame:
    """R with the fragments that asked for each row's key; one row a fragment, or one with a null fragment.

    With ``hash`` both sides go to ``n`` named units first (see ``spread``); otherwise Spark spreads them by key.
    """
    cond = F.col(RKEY) == F.col(ASKED)
    if hash:
        rk, asked = spread(rk, RKEY, n, hash), spread(asked, ASKED, n, hash, "__asked_unit")
        return rk.join(asked.hint("merge"), (F.col("__unit") == F.col("__asked_unit")) & cond, "left").drop(ASKED, "__unit", "__asked_unit")
    return rk.join(asked, cond, "left").drop(ASKED)


def misses(probed: DataFrame) -> DataFrame:
    return probed.where(F.col(FRAG).isNull())


def replies(probed: DataFrame) -> DataFrame:
    return probed.where(F.col(FRAG).isNotNull())


def labelled(frag: Column, n: int, pinned: bool) -> Column:
    """The label under which a fragment's rows lie: a pinned table holds labels, elsewhere fragments are numbers."""
    return frag if pinned else label_of(F.pmod(frag, F.lit(n)), n)


def spread_label(n: int) -> Column:
    """Some fragment's label for rows that nobody asked for, even by the hash of their key."""
    return label_of(F.pmod(F.xxhash64(RKEY), F.lit(n)), n)


def settle(routed: DataFrame, sk: DataFrame, how: str, local_join: str, residual: str | None = None, n: int = 8, pinned: bool = True) -> DataFrame:
    """Replies meet S at the fragment: equality of (fragment, key).

    S is dealt by its label alone unless it is pinned, and labels go one to one to partitions: a fragment is a task,
    and the pieces of a hot key never fall on one another.
    """
    s = sk.withColumn("__s_frag", labelled(F.col(FRAG), n, pinned)).drop(FRAG) if not pinned else sk.withColumnRenamed(FRAG, "__s_frag")
    if not pinned:
        s = s.repartition(n, "__s_frag")
    cond = (F.col(REPLY_FRAG) == F.col("__s_frag")) & (F.col(RKEY) == F.col(SKEY))
    if residual:
        cond = cond & F.expr(residual)
    hint = HINTS[local_join]
    return (routed.hint(hint) if hint else routed).join(s, cond, how)


def plan(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column | None = None, n: int = 8, hash: str | None = None) -> dict[str, DataFrame]:
    """The named intermediates. ``fragment``: a number 0..n-1 over S; none if S is pinned and holds its label."""
    rk, sk = with_keys(r, s.drop(FRAG) if fragment is not None else s.select("*"), spec) if fragment is not None else _pinned_keys(r, s, spec)
    if fragment is not None:
        sk = sk.withColumn(FRAG, F.coalesce(fragment.cast("int"), F.lit(0)))
    asked = requests(sk)
    probed = probe(rk, asked, n, hash)
    return {"r": rk, "s": sk, "requests": asked, "probe": probed, "misses": misses(probed), "replies": replies(probed)}


def _pinned_keys(r: DataFrame, s: DataFrame, spec: JoinSpec) -> tuple[DataFrame, DataFrame]:
    rk, sk = with_keys(r, s.drop(FRAG), spec)
    from skewjoin.plans.spec import key_of

    return rk, s.withColumn(SKEY, key_of(spec.right_on, spec.null_safe))


def request_reply(
    r: DataFrame,
    s: DataFrame,
    spec: JoinSpec,
    fragment: Column | None = None,
    n: int = 8,
    assemble: str = "fused",
    local_join: str = "hash",
    reply_salts: int = 1,
    hash: str | None = None,
    tile: int = 0,
) -> DataFrame:
    """All kinds of join by requests and replies.

    Without ``fragment`` S is a pinned table (see ``sources.fragments``) and is not moved at all: the method as it is meant.
    With it, S is dealt once, evenly, by the fragment alone. Either way the replies are put where S is by an explicit
    repartition, without which Spark may choose to move S by key instead, and the session's co-partitioning rule is set
    so that the planner sees it. ``reply_salts`` splits the replies of keys that are hot in R as well over the given
    number of groups; ``hash`` names the units that R is spread over (see ``probe``). With ``tile`` the rows of a key
    meet in tiles of at most that many rows of each side (see ``_tiled``).
    """
    allow_subset_copartition(s.sparkSession)
    if tile and (spec.how not in ("left", "inner") or spec.residual or assemble != "fused" or local_join != "hash" or reply_salts > 1):
        raise ValueError("tiles are for left and inner joins by key alone, without another assembly, local join or salts")
    pinned = fragment is None
    out = outputs(r, s.drop(FRAG) if pinned else s, spec)
    base_s = s.drop(FRAG) if pinned else s
    if spec.residual and spec.how in ("left", "left_semi", "left_anti"):
        return _with_residual(r, s, spec, fragment, n, local_join)
    p = plan(r, s, spec, fragment, n, hash)
    if spec.how == "left_anti":
        return p["misses"].select(*out)
    if spec.how == "left_semi":
        keys = p["requests"].select(ASKED).distinct()
        return p["r"].join(keys, F.col(RKEY) == F.col(ASKED), "left_semi").select(*out)
    if reply_salts > 1:
        return _salted(p, r, base_s, spec, n, pinned, reply_salts, local_join)
    if tile:
        return _tiled(p, r, base_s, spec, n, pinned, tile).select(*out)
    if assemble == "union" or spec.how in ("inner", "right"):
        routed = _routed(p["replies"].withColumn(REPLY_FRAG, labelled(F.col(FRAG), n, pinned)).drop(FRAG), n)
        how = "right" if spec.how in ("right", "full") else "inner"
        done = settle(routed, p["s"], how, local_join if how == "inner" else "merge", spec.residual, n, pinned).select(*out)
        if spec.how in ("inner", "right"):
            return done
        return done.unionByName(null_extended(p["misses"], r, base_s))
    routed = _routed(p["probe"].withColumn(REPLY_FRAG, F.coalesce(labelled(F.col(FRAG), n, pinned), spread_label(n))).drop(FRAG), n)
    return settle(routed, p["s"], "left" if spec.how == "left" else "full", local_join if spec.how == "left" else "merge", spec.residual, n, pinned).select(*out)


def _routed(rows: DataFrame, n: int) -> DataFrame:
    return rows.repartition(n, REPLY_FRAG)


def _salted(p: dict[str, DataFrame], r: DataFrame, s: DataFrame, spec: JoinSpec, n: int, pinned: bool, salts: int, local_join: str) -> DataFrame:
    """Replies of one (fragment, key) dealt over salts, S's rows copied to each: for keys that are hot in R."""
    if spec.how not in ("left", "inner"):
        raise ValueError("salted replies are for left and inner joins")
    simple = [f.name for f in r.schema.fields if f.dataType.typeName() != "map"]
    rep = p["replies"].withColumn("__salt", F.pmod(F.xxhash64(*simple), F.lit(salts)).cast("int")).withColumn(REPLY_FRAG, F.col(FRAG)).drop(FRAG)
    copies = p["s"].where(F.col(SKEY).isNotNull()).withColumnRenamed(FRAG, "__s_frag").withColumn("__salt_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    cond = (F.col(REPLY_FRAG) == F.col("__s_frag")) & (F.col(RKEY) == F.col(SKEY)) & (F.col("__salt") == F.col("__salt_s"))
    if spec.residual:
        cond = cond & F.expr(spec.residual)
    done = rep.join(copies.hint("merge"), cond).select(*outputs(r, s, spec))
    return done if spec.how == "inner" else done.unionByName(null_extended(p["misses"], r, s))


def _tiled(p: dict[str, DataFrame], r: DataFrame, s: DataFrame, spec: JoinSpec, n: int, pinned: bool, tile: int) -> DataFrame:
    """Replies and S of one (fragment, key) in packs of at most ``tile`` rows, joined pack with pack and taken apart
    afterwards: for keys that are hot on both sides.

    The rows are those of the plain product, in another order: a row of R stays for ``tile`` rows, and the rows of S
    come again after so many. A file keeps the first as runs and the second as repeats within a page; in the order of
    the product one side's values come again only after all others, and are written each time.

    The lambda changes nothing, but Spark compiles no operator that holds one: packs are then taken apart one by one.
    Compiled together with the join, all rows that a pack of R makes would be held in memory before the first went on.
    """
    rows = p["probe"] if spec.how == "left" else p["replies"]
    routed = _routed(rows.withColumn(REPLY_FRAG, F.coalesce(labelled(F.col(FRAG), n, pinned), spread_label(n))).drop(FRAG), n)
    sk = p["s"].where(F.col(SKEY).isNotNull())
    dealt = sk.withColumnRenamed(FRAG, "__s_frag") if pinned else sk.withColumn("__s_frag", labelled(F.col(FRAG), n, False)).drop(FRAG).repartition(n, "__s_frag")
    left, right = _packs(routed, REPLY_FRAG, RKEY, r.columns, "__r_pack", tile), _packs(dealt, "__s_frag", SKEY, s.columns, "__s_pack", tile)
    met = left.hint("merge").join(right, (F.col(REPLY_FRAG) == F.col("__s_frag")) & (F.col(RKEY) == F.col(SKEY)), spec.how)
    return met.select(F.inline(F.transform("__r_pack", lambda row: row)), "__s_pack").select(*r.columns, F.inline_outer("__s_pack"))


def _packs(rows: DataFrame, frag: str, key: str, columns: list[str], name: str, tile: int) -> DataFrame:
    """(frag, key, name): the rows of each (frag, key) in arrays of at most ``tile``; where they are, if they lie by frag."""
    number = F.row_number().over(W.partitionBy(frag, key).orderBy(key)) - 1
    packed = rows.withColumn("__pack", F.floor(number / tile)).groupBy(frag, key, "__pack")
    return packed.agg(F.collect_list(F.struct(*columns)).alias(name)).drop("__pack")


def _with_residual(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column | None, n: int, local_join: str) -> DataFrame:
    """A residual may fail in one fragment and hold in another: what is unmatched is settled by row id over all."""
    rr = with_rid(r, spec.rid)
    base_s = s.drop(FRAG) if fragment is None else s
    inner = JoinSpec(spec.left_on, spec.right_on, "inner", spec.null_safe, spec.rid, spec.residual)
    rows = request_reply(rr, s, inner, fragment, n, local_join=local_join)
    met = rows.select(F.col(RID).alias("__met")).distinct()
    cond = F.col(RID).eqNullSafe(F.col("__met"))
    if spec.how == "left_semi":
        return rr.join(met, cond, "left_semi").select(*r.columns)
    missed = rr.join(met, cond, "left_anti")
    if spec.how == "left_anti":
        return missed.select(*r.columns)
    return rows.select(*outputs(r, base_s, spec)).unionByName(null_extended(missed, r, base_s))


def request_reply_positional(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int = 8) -> DataFrame:
    """Replies without keys: each fragment sends one sorted array of keys to each unit, gets an equally long array of
    values back and puts the two together by position; a counter per row of R tells how often it was asked for.

    Arrays hold the distinct keys of a (fragment, unit) pair: for comparison at moderate sizes. Left joins.
    """
    if spec.how != "left":
        raise ValueError("positional replies are for left joins")
    allow_subset_copartition(s.sparkSession)
    p = plan(r, s, spec, fragment, n)
    unit = F.pmod(F.xxhash64(ASKED), F.lit(n)).cast("int")
    arrays = frozen(p["requests"].groupBy(FRAG, unit.alias("unit")).agg(F.array_sort(F.collect_list(ASKED)).alias("keys")), "requests")
    asked = arrays.select(FRAG, "unit", F.posexplode("keys").alias("pos", ASKED))
    values = p["r"].where(F.col(RKEY).isNotNull()).groupBy(RKEY).agg(F.collect_list(F.struct(*r.columns)).alias("vals"))
    met = asked.join(values, F.col(ASKED) == F.col(RKEY), "left")
    none = F.array().cast(values.schema["vals"].dataType)
    answers = met.groupBy(FRAG, "unit").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("vals", none).alias("vals")))), lambda x: x["vals"]).alias("answers"))
    again = arrays.join(answers, [FRAG, "unit"]).select(F.col(FRAG).alias(REPLY_FRAG), F.inline(F.arrays_zip("keys", "answers"))).select(REPLY_FRAG, F.col("keys").alias(RKEY), F.explode("answers").alias("v"))
    again = _routed(again.withColumn(REPLY_FRAG, labelled(F.col(REPLY_FRAG), n, False)), n)
    done = settle(again.select(REPLY_FRAG, RKEY, "v.*"), p["s"], "inner", "default", n=n, pinned=False).select(*outputs(r, s, spec))
    counter = p["requests"].groupBy(ASKED).agg(F.count("*").alias("times"))
    missed = p["r"].join(counter, F.col(RKEY) == F.col(ASKED), "left").where(F.coalesce("times", F.lit(0)) == 0)
    return done.unionByName(null_extended(missed, r, s))


def request_reply_tagjoin(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int = 8) -> DataFrame:
    """Replies and S joined on the fragment alone and filtered by key afterwards: a product in each fragment.

    Kept to be measured on small tables. The table between join and filter is written, or Catalyst would fold the
    filter into the join and make it the other method. Left joins.
    """
    if spec.how != "left":
        raise ValueError("tag joins are for left joins")
    p = plan(r, s, spec, fragment, n)
    rep = p["replies"].withColumnRenamed(FRAG, REPLY_FRAG)
    crossed = rep.join(p["s"].withColumnRenamed(FRAG, "__s_frag"), F.col(REPLY_FRAG) == F.col("__s_frag"))
    crossed = frozen(crossed.select(*r.columns, *s.columns, F.col(RKEY), F.col(SKEY)), "tagged")
    done = crossed.where(F.col(RKEY) == F.col(SKEY)).select(*outputs(r, s, spec))
    return done.unionByName(null_extended(p["misses"], r, s))
