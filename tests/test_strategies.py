"""Every strategy equals the ordinary join; intermediates, plans, costs and edge cases."""

import re

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from skewjoin import workloads
from skewjoin.functions import sql as face
from skewjoin.functions.hotkeys import freeze, hot_keys
from skewjoin.operators import histogram, local, relational, replicate, request_reply, shuffle, split
from skewjoin.plans import chooser, costs, metrics
from skewjoin.plans.spec import FRAG, JoinSpec, plain
from skewjoin.sources import derived, fragments, tables
from skewjoin.streaming import streams

R = "a long, rid long, x string"
S = "b long, i long, y string"
SPEC = JoinSpec("a", "b", rid=("rid",))
def fragment():
    """The fragment of a row of S."""
    return F.pmod(F.col("i"), F.lit(3)).cast("int")


def hot_few(s):
    return freeze(hot_keys(s, "b", rate=1.0, min_count=2))


ALL = {
    "shuffle": shuffle.shuffle_outer,
    "shuffle_hash": lambda r, s, p: shuffle.shuffle_outer(r, s, p, "hash"),
    "cogroup": local.cogroup_outer,
    "salted": shuffle.salted_outer,
    "replicate": replicate.replicate_outer,
    "rows": lambda r, s, p: replicate.replicate_outer_rows(r, s, p, fragment(), 3),
    "ids": lambda r, s, p: replicate.replicate_outer_ids(r, s, p, fragment(), 3),
    "hits": lambda r, s, p: replicate.replicate_outer_ids(r, s, p, fragment(), 3, "hits"),
    "reported": replicate.replicate_outer_reported,
    "semijoin": replicate.semijoin_outer,
    "histogram": lambda r, s, p: histogram.histogram_outer(r, s, p, 3, fragment()),
    "split_replicate": lambda r, s, p: split.split_outer(r, s, p, hot_few(s), "replicate"),
    "split_ids": lambda r, s, p: split.split_outer(r, s, p, hot_few(s), "ids", fragment(), 3),
    "split_inner": lambda r, s, p: split.split_outer(r, s, p, hot_few(s), "inner"),
    "split_rr": lambda r, s, p: split.split_request_reply(r, s, p, hot_few(s), fragment(), 3),
    "rr": lambda r, s, p: request_reply.request_reply(r, s, p, fragment(), 3),
    "rr_spread_hash": lambda r, s, p: request_reply.request_reply(r, s, p, fragment(), 3, hash="spark"),
    "rr_spread_mod": lambda r, s, p: request_reply.request_reply(r, s, p, fragment(), 3, hash="mod"),
    "rr_union": lambda r, s, p: request_reply.request_reply(r, s, p, fragment(), 3, assemble="union"),
    "rr_salts": lambda r, s, p: request_reply.request_reply(r, s, p, fragment(), 3, reply_salts=2),
    "rr_positional": lambda r, s, p: request_reply.request_reply_positional(r, s, p, fragment(), 3),
    "rr_tagjoin": lambda r, s, p: request_reply.request_reply_tagjoin(r, s, p, fragment(), 3),
    "auto": lambda r, s, p: chooser.auto_join(r, s, p, fragment(), 3),
}

FIXTURES = {
    "matched in one fragment only": ([(1, 0, "a")], [(1, 1, "b")]),
    "matched nowhere": ([(1, 0, "a")], []),
    "many to many": ([(1, 0, "a"), (1, 1, "c"), (2, 2, "d")], [(1, k, "x") for k in range(20)] + [(1, 100, "y"), (3, 1, "z")]),
    "null keys": ([(None, 0, "n"), (2, 1, "m")], [(None, 0, "z"), (3, 1, "q")]),
    "empty left": ([], [(1, 0, "x")]),
    "both empty": ([], []),
    "zero and negative": ([(0, 0, "z"), (-1, 1, "w"), (-7, 2, "v")], [(0, 0, "k"), (-7, 5, "k")]),
}


def frames(spark, r, s):
    return spark.createDataFrame(r, R), spark.createDataFrame(s, S)


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize("name", ALL)
def test_strategies_equal_the_plain_join(spark, name):
    for r, s in FIXTURES.values():
        a, b = frames(spark, r, s)
        assert rows(ALL[name](a, b, SPEC)) == rows(plain(a, b, SPEC)), (name, r, s)


@pytest.mark.parametrize("how", ["inner", "right", "full", "left_semi", "left_anti"])
def test_kinds(spark, how):
    spec = JoinSpec("a", "b", how, rid=("rid",))
    for r, s in FIXTURES.values():
        a, b = frames(spark, r, s)
        assert rows(request_reply.request_reply(a, b, spec, fragment(), 3)) == rows(plain(a, b, spec)), (how, r, s)


KEYS = st.one_of(st.none(), st.integers(-3, 6))


@settings(max_examples=6, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(left=st.lists(KEYS, max_size=12), right=st.lists(st.tuples(KEYS, st.integers(0, 20)), max_size=30))
def test_random_tables(spark, left, right):
    a, b = frames(spark, [(k, i, "r") for i, k in enumerate(left)], [(k, i, "s") for k, i in right])
    want = rows(plain(a, b, SPEC))
    for name in ("rr", "ids", "split_ids", "histogram", "rr_positional"):
        assert rows(ALL[name](a, b, SPEC)) == want, name


@pytest.mark.parametrize("how", ["left", "left_semi", "left_anti"])
def test_residual_is_settled_over_all_fragments(spark, how):
    a, b = frames(spark, [(1, 0, "5"), (2, 1, "9"), (3, 2, "1")], [(1, 0, "9"), (1, 1, "1"), (2, 1, "1"), (3, 0, "9")])
    spec = JoinSpec("a", "b", how, rid=("rid",), residual="y > x")
    assert rows(request_reply.request_reply(a, b, spec, fragment(), 3)) == rows(plain(a, b, spec))


def test_null_safe_and_composite_keys(spark):
    a, b = frames(spark, [(None, 0, "p"), (1, 1, "p"), (1, 2, "q")], [(None, 0, "p"), (1, 4, "q"), (None, 5, None)])
    for spec in (JoinSpec("a", "b", null_safe=True, rid=("rid",)), JoinSpec(("a", "x"), ("b", "y"), rid=("rid",)), JoinSpec("x", "y")):
        assert rows(request_reply.request_reply(a, b, spec, fragment(), 3)) == rows(plain(a, b, spec))


@pytest.mark.parametrize("how", ["left", "inner"])
def test_tiles_equal_the_plain_join(spark, how):
    hot = ([(k, i, "r") for i, k in enumerate([1] * 5 + [None] * 4 + [2])], [(k, i, "s") for i, k in enumerate([1] * 11 + [None] * 8 + [3])])
    for null_safe, tile, (r, s) in [(True, 2, hot), (False, 3, hot), (True, 256, hot), (True, 1, FIXTURES["null keys"]), (False, 2, FIXTURES["matched nowhere"])]:
        a, b = frames(spark, r, s)
        spec = JoinSpec("a", "b", how, null_safe, rid=("rid",))
        assert rows(request_reply.request_reply(a, b, spec, fragment(), 3, tile=tile)) == rows(plain(a, b, spec)), (null_safe, tile, r, s)


def test_tiles_of_a_pinned_table_and_refusals(spark):
    a, b = frames(spark, [(1, 0, "p"), (1, 1, "p"), (None, 2, "q")], [(1, k, "s") for k in range(7)] + [(None, 9, "n")])
    table = fragments.pin(b, 3)
    try:
        assert rows(request_reply.request_reply(a, fragments.open_pinned(spark, table), SPEC, n=3, tile=2)) == rows(plain(a, b, SPEC))
    finally:
        fragments.unpin(spark, table)
    for extra in ({"assemble": "union"}, {"local_join": "merge"}, {"reply_salts": 2}):
        with pytest.raises(ValueError):
            request_reply.request_reply(a, b, SPEC, fragment(), 3, tile=2, **extra)
    with pytest.raises(ValueError):
        request_reply.request_reply(a, b, JoinSpec("a", "b", "full"), fragment(), 3, tile=2)


def test_null_safe_rows_are_written_small(spark, tmp_path):
    spark.range(0, 7 * 24_000, 7).selectExpr("id as c_custkey", "'c' as c_name").write.parquet(str(tmp_path / "customer.parquet"))
    spark.range(256).selectExpr("7 * id as user_id", "id as event_id").write.parquet(str(tmp_path / "events.parquet"))
    workloads.queries()["rr_null_safe"](spark, str(tmp_path)).write.parquet(str(tmp_path / "out"))
    out = spark.read.parquet(str(tmp_path / "out"))
    once = F.sum(F.xxhash64("c_custkey", "event_id", "user_id").cast("decimal(38,0)"))
    r, s = tables.load(spark, str(tmp_path), "customer"), tables.load(spark, str(tmp_path), "events")
    assert out.where("a is null and b is null").agg(F.count("*"), once).first() == r.crossJoin(s).agg(F.count("*"), once).first()
    assert sum(f.stat().st_size for f in (tmp_path / "out").glob("*.parquet")) < 24_000 * 256


def test_packs_are_taken_apart_one_by_one(spark):
    a, b = frames(spark, [(1, 0, "p")], [(1, 1, "s")])
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        steps = request_reply.request_reply(a, b, SPEC, fragment(), 3, tile=2)._jdf.queryExecution().executedPlan().toString().splitlines()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    outer, inner = (x for x in steps if "Generate inline" in x)
    assert "__s_pack" in outer and "*(" in outer and "__r_pack" in inner and "*(" not in inner
    assert sum("Exchange" in x and "__s_frag" in x for x in steps) == 1 and not any("Exchange" in x and "__s_key" in x for x in steps)


def test_names_on_both_sides_are_refused(spark):
    a, b = frames(spark, [], [])
    with pytest.raises(ValueError):
        plain(a, b.withColumnRenamed("y", "x"), SPEC)
    with pytest.raises(ValueError):
        JoinSpec("a", "b", "outer")


def test_replication_is_refused_beyond_its_bound(spark):
    with pytest.raises(ValueError):
        replicate.checked(spark.range(11), most=10)
    wide = spark.range(4).select(F.repeat(F.lit("x"), 1000).alias("t"), F.array(F.lit(1)).alias("a"), "id")
    assert replicate.checked(wide, most_bytes=5000).count() == 4
    with pytest.raises(ValueError):
        replicate.checked(wide, most_bytes=4000)
    a, b = frames(spark, [(1, k, "x") for k in range(30)], [(1, k, "y") for k in range(30)])
    with pytest.MonkeyPatch.context() as patch, pytest.raises(ValueError):
        patch.setattr(replicate.checked, "__defaults__", (10, 10**9))
        split.split_outer(a, b, SPEC, hot_few(b), "inner")


def test_replication_in_portions_has_no_bound(spark):
    """More rows of R than may be copied at once, keys repeated and null among them, with row ids given or made."""
    a, b = frames(spark, [(k % 9 or None, k, "x") for k in range(40)], [(k % 7, k, "y") for k in range(30)])
    ways = ("replicate", "rows", "ids", "hits", "reported", "semijoin", "split_replicate", "split_ids")
    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(replicate.checked, "__defaults__", (30, 10**9))
        patch.setattr(replicate, "PORTION_ROWS", 15, raising=False)
        for name in ways:
            for spec in (SPEC, JoinSpec("a", "b")) if name in ("replicate", "ids") else (SPEC,):
                assert rows(ALL[name](a, b, spec)) == rows(plain(a, b, spec)), name


def test_requests_are_asked_once(spark):
    a, b = frames(spark, *FIXTURES["many to many"])
    p = request_reply.plan(a, b, SPEC, fragment(), 3)
    assert rows(p["requests"]) == [(1, 0), (1, 1), (1, 2), (3, 1)]
    assert p["replies"].count() == 6 and p["misses"].count() == 1


@pytest.mark.parametrize("n", [1, 2, 3, 8, 31])
def test_labels_fill_every_bucket(spark, n):
    labels = fragments.fragment_labels(n)
    got = spark.createDataFrame([(x,) for x in labels], "label int").select(F.pmod(F.hash("label"), F.lit(n)).alias("bucket"))
    assert sorted(r.bucket for r in got.collect()) == list(range(n))


@pytest.mark.parametrize("partitions", ["4", "8", "16"])
def test_pinned_table_is_not_moved(spark, partitions):
    before = spark.conf.get("spark.sql.shuffle.partitions"), spark.conf.get(fragments.COPARTITION, "true"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        fragments.allow_subset_copartition(spark)
        s = tables.load(spark, "/root/testdata/sf0.001", "lineitem", ["l_orderkey", "l_linenumber"]).repartition(8)
        r = tables.load(spark, "/root/testdata/sf0.001", "orders", ["o_orderkey", "o_custkey"])
        table = fragments.pin(s, 8)
        spec = JoinSpec("o_orderkey", "l_orderkey", rid=("o_orderkey",))
        for how in ("left", "inner", "full"):
            spec = JoinSpec("o_orderkey", "l_orderkey", how, rid=("o_orderkey",))
            df = request_reply.request_reply(r, fragments.open_pinned(spark, table), spec, None, 8)
            assert not metrics.has_exchange_above_scan(df, table), how
            assert rows(df) == rows(plain(r, s, spec))
        fragments.unpin(spark, table)
    finally:
        for k, v in zip(("spark.sql.shuffle.partitions", fragments.COPARTITION, "spark.sql.autoBroadcastJoinThreshold"), before):
            spark.conf.set(k, v)


def test_request_scan_reads_only_the_key(spark):
    s = tables.load(spark, "/root/testdata/sf0.001", "lineitem")
    p = request_reply.plan(tables.load(spark, "/root/testdata/sf0.001", "orders"), s, JoinSpec("o_orderkey", "l_orderkey"), F.pmod("l_linenumber", F.lit(4)).cast("int"), 4)
    text = p["requests"]._jdf.queryExecution().executedPlan().toString()
    assert set(re.findall(r"ReadSchema: struct<([^>]*)>", text)[0].split(",")) == {"l_orderkey:bigint", "l_linenumber:int"}


def test_outer_join_becomes_inner_under_a_filter(spark):
    assert metrics.outer_eliminated(workloads.request_reply_filtered(spark, "/root/testdata/sf0.001"))


def test_hot_leg_streams_s(spark):
    r, s = workloads.zipf_pair(spark, "/root/testdata/sf0.001", "zipf11", 50)
    p = split.parts(r, s, workloads.PAIR, workloads.hot_of(s, 20))
    text = split.hot_inner(p, JoinSpec("a", "b", "inner"))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in text and "SortMergeJoin" not in text


def moved(spark, skew, percent, n=8):
    return {r.strategy: r.n_rows for r in workloads.queries()[f"cost_rows_moved_{skew}_sel{percent}_n{n}"](spark, "/root/testdata/sf0.01").collect()}


def test_rows_moved_move_as_reported(spark):
    by_skew = [moved(spark, k, 50) for k in ("zipf10", "zipf11", "zipf13")]
    for m in by_skew:
        assert m["request_reply"] < m["split_ids"] < m["shuffle"]
    assert [m["request_reply"] for m in by_skew] == sorted((m["request_reply"] for m in by_skew), reverse=True)
    assert by_skew[1] == {"shuffle": 62000, "replicate": 53953, "replicate_ids": 28590, "split_replicate": 55913, "split_ids": 37494, "request_reply": 12265}
    none, full = moved(spark, "zipf11", 0), moved(spark, "zipf11", 100)
    assert none["request_reply"] < by_skew[1]["request_reply"] < full["request_reply"]
    growth = [moved(spark, "zipf11", 50, n)["request_reply"] for n in (4, 8, 16, 32)]
    assert growth == sorted(growth) and growth[3] / growth[2] < growth[2] / growth[1] < growth[1] / growth[0] < 2


def test_request_reply_balances_what_a_shuffle_does_not(spark):
    r, s = workloads.zipf_pair(spark, "/root/testdata/sf0.01", "zipf11", 50)
    got = {x.stage: x.percent for x in costs.imbalance(costs.load_per_unit(r, s, "a", "b", 8, workloads.frag())).collect()}
    assert got["shuffle"] > 190 and got["probe"] < 110 and got["replies"] < 105


@pytest.fixture
def no_broadcast(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_executed_balance_and_bytes(spark, no_broadcast):
    """What was run, not what was counted: fragments are tasks of one size, and a pinned S makes the least traffic."""
    sf = "/root/testdata/sf0.01"
    r, s = workloads.zipf_pair(spark, sf, "zipf11", 50)
    table = fragments.pin(s.repartition(8), 8)
    pinned = lambda: request_reply.request_reply(r, spark.table(table), workloads.PAIR, None, 8)
    dealt = lambda: workloads.queries()["rr_zipf11_sel50"](spark, sf)
    assert metrics.load_profile(dealt())["ratio"] <= 1.2
    assert metrics.at_workers(spark, 8, lambda: metrics.load_profile(pinned())["ratio"]) <= 1.2
    shuffled = metrics.at_workers(spark, 8, lambda: metrics.load_profile(workloads.queries()["shuffle_zipf11_sel50"](spark, sf))["ratio"])
    assert shuffled > 1.5
    least, ids = metrics.shuffle_read(pinned())["bytes"], metrics.shuffle_read(workloads.queries()["split_ids_zipf11_sel50"](spark, sf))["bytes"]
    assert least < ids
    fragments.unpin(spark, table)


def test_histogram_never_exchanges_s_by_key(spark, no_broadcast):
    r, s = workloads.zipf_pair(spark, "/root/testdata/sf0.001", "zipf11", 50)
    for most in (10**6, 0):
        df = histogram.histogram_outer(r, s, workloads.PAIR, 8, workloads.frag(), most)
        for line in metrics.explain_exchanges(df):
            assert "hashpartitioning(__s_key" not in line and "hashpartitioning(b#" not in line, line
        assert rows(df) == rows(plain(r, s, workloads.PAIR))


def test_partitioner_cases(spark, no_broadcast):
    """Neither side, one, or both partitioned by the key already: two exchanges, one, none."""
    r = tables.load(spark, "/root/testdata/sf0.001", "orders", ["o_orderkey", "o_custkey"])
    s = tables.load(spark, "/root/testdata/sf0.001", "lineitem", ["l_orderkey", "l_linenumber"])
    r.write.mode("overwrite").bucketBy(4, "o_orderkey").saveAsTable("bucketed_r")
    s.write.mode("overwrite").bucketBy(4, "l_orderkey").saveAsTable("bucketed_s")
    spec = JoinSpec("o_orderkey", "l_orderkey")
    pairs = ((r, s), (r, spark.table("bucketed_s")), (spark.table("bucketed_r"), spark.table("bucketed_s")))
    assert [len(metrics.explain_exchanges(shuffle.shuffle_outer(*p, spec))) for p in pairs] == [2, 1, 0]
    for t in ("bucketed_r", "bucketed_s"):
        spark.sql(f"drop table {t}")


def test_id_reports_are_not_multiplied_by_fragments(spark, no_broadcast):
    r, s = workloads.zipf_pair(spark, "/root/testdata/sf0.01", "zipf11", 50)
    few = metrics.shuffle_read(replicate.replicate_outer_ids(r, s, workloads.PAIR, workloads.frag(4), 4))["records"]
    many = metrics.shuffle_read(replicate.replicate_outer_ids(r, s, workloads.PAIR, workloads.frag(64), 64))["records"]
    assert many - few < 64 * r.count() / 2


def test_scale_out(spark):
    got = metrics.scale_out(spark, lambda n: workloads.scaled("rr")(spark, "/root/testdata/sf0.001", n), (2, 4))
    assert [x["workers"] for x in got] == [2, 4] and got[0]["speed_up"] == 1.0 and got[1]["bytes_per_worker"] < got[0]["bytes_per_worker"]
    assert spark.conf.get("spark.sql.shuffle.partitions") == "4"


def test_zipf_table_matches_the_reported_sets():
    for s, keys, top1, top10 in ((1.0, 50_241_454, 5, 14), (1.1, 21_281_889, 11, 29), (1.2, 8_089_031, 18, 45), (1.3, 3_090_359, 25, 58)):
        n, shares = derived.theoretical_counts(2**30, s)
        assert abs(n - keys) <= keys * 1e-6 and round(100 * shares[0]) in (top1, top1 + 1) and round(100 * shares[9]) == top10


def test_chooser():
    m = {"n_r": 10**9, "n_s": 10**11, "top_share": 0.2, "request_share": 0.05}
    assert chooser.choose(m, 1000, True) == "request_reply"
    assert chooser.choose(m, 1000, False) == "split_ids"
    assert chooser.choose(m | {"top_share": 0.001}, 1000, True) == "shuffle"
    assert chooser.choose(m | {"n_s": 1000}, 8, False) == "broadcast"
    assert chooser.choose(m | {"n_r": 1000}, 8, False) == "replicate_ids"


def test_sampled_and_sketched_hot_keys_are_near_the_truth(spark):
    """A key's sampled count lies within six deviations of a tenth of its rows; a sketch finds the keys that stand out."""
    sf = "/root/testdata/sf0.01"
    _, s = workloads.zipf_pair(spark, sf, "zipf12", 50)
    exact = {r.b: r["count"] for r in s.groupBy("b").count().collect()}
    sampled = {r.key: r.sample_count for r in workloads.queries()["hot_keys_random_sample"](spark, sf).collect()}
    assert all(abs(k - exact[b] / 10) <= 6 * (exact[b] * 0.09) ** 0.5 for b, k in sampled.items())
    assert {b for b, k in exact.items() if k / 10 - 6 * (k * 0.09) ** 0.5 > 100} <= set(sampled)
    sketched = {r.key: r.sample_count for r in workloads.queries()["hot_keys_sketch"](spark, sf).collect()}
    top = sorted(exact, key=lambda b: (-exact[b], b))[:20]
    assert set(top[:10]) <= set(sketched) and all(abs(sketched[b] - exact[b]) <= 0.02 * sum(exact.values()) for b in top[:10])


def test_metrics_count_shuffles(spark):
    r, s = workloads.zipf_pair(spark, "/root/testdata/sf0.001", "zipf13", 50)
    df = shuffle.shuffle_outer(r, s, workloads.PAIR)
    got = metrics.shuffle_read(df)
    assert got["records"] >= s.count() and got["bytes"] > 0
    assert metrics.load_profile(df)["ratio"] >= 1
    assert metrics.count_sink(df) == df.count()
    assert len(metrics.timed(lambda: r, 2)[1]) == 2


def test_sql_face(spark):
    face.register(spark, "/root/testdata/sf0.001")
    spark.sql("select c_custkey, c_name from customer").createOrReplaceTempView("some_customers")
    spark.sql("select user_id, event_id from events").createOrReplaceTempView("some_events")
    want = None
    for name in face.NAMES:
        got = face.outer_join(spark, "some_customers", "some_events", ("c_custkey", "user_id"), strategy=name, min_count=3).count()
        want = want or got
        assert got == want, name
    assert spark.sql("select count(*) as n, sum(share) as s from zipf_ranks(10, 1.1D)").first().n == 10
    assert spark.sql("select imbalance(cast(v as double)) as x from values (1), (3) t(v)").first().x == 1.5


def test_reading_and_writing(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (2, "b")], "k long, v string")
    for fmt in ("csv", "json", "orc", "parquet"):
        tables.write(df, str(tmp_path / fmt), fmt=fmt)
        assert rows(tables.read(spark, str(tmp_path / fmt), fmt, df.schema)) == rows(df)
    tables.write(df, str(tmp_path / "parts"), partition_by=("k",))
    tables.write(df, str(tmp_path / "parts"), "append", ("k",))
    assert spark.read.parquet(str(tmp_path / "parts")).count() == 4
    tables.write_parts(df.where("k = 1"), df.where("k = 2"), str(tmp_path / "outer"))
    assert spark.read.parquet(str(tmp_path / "outer" / "missed")).count() == 1
    assert tables.keyed(df, "k", "v").columns == ["key", "v"]


def test_as_of_ties_and_nulls(spark):
    a = spark.createDataFrame([(1, 10, "p"), (1, 5, "q"), (None, 9, "r"), (2, 1, "s")], "k long, t long, x string")
    b = spark.createDataFrame([(1, 10, 1), (1, 10, 2), (1, 6, 3), (None, 1, 4)], "k2 long, t2 long, i long")
    got = {r.x: r.i for r in relational.as_of_join(a, b, "k", "k2", "t", "t2", "i").collect()}
    assert got == {"p": 2, "q": None, "r": None, "s": None}


def test_streams(spark, tmp_path):
    events = tables.load(spark, "/root/testdata/sf0.001", "events", ["event_id", "ts", "user_id", "event_type"])
    events.where("event_id % 2 = 0").write.parquet(str(tmp_path / "in"))
    events.where("event_id % 2 = 1").write.mode("append").parquet(str(tmp_path / "in"))
    stream = lambda: streams.source(spark, str(tmp_path / "in"), events.schema, 1)
    customers = tables.load(spark, "/root/testdata/sf0.001", "customer", ["c_custkey", "c_name"])

    def run(df, name, mode="append"):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
        q.processAllAvailable()
        q.stop()
        return spark.table(name)

    spec = JoinSpec("user_id", "c_custkey", rid=("event_id",))
    assert rows(run(streams.enrich(stream(), customers, spec), "enriched")) == rows(plain(events, customers, spec))
    for kind, slide in (("tumbling", None), ("sliding", "30 minutes"), ("session", None)):
        counted = streams.window_counts(streams.watermarked(stream(), "ts", "1 hour"), "ts", ["event_type"], kind, "1 hour", slide)
        assert run(counted, f"windows_{kind}", "append").count() >= 0
    assert run(streams.running_counts(stream(), "user_id"), "running", "complete").agg(F.sum("n_rows").alias("n")).first().n == events.count()
    assert run(streams.dedup(streams.watermarked(stream(), "ts", "1000 days"), ["event_id"]), "deduped").count() == events.count()
    got = []
    orders = tables.load(spark, "/root/testdata/sf0.001", "orders", ["o_custkey", "o_orderkey"])
    each = streams.request_reply_batches(orders, JoinSpec("user_id", "o_custkey", rid=("event_id",)), F.pmod("o_orderkey", F.lit(4)).cast("int"), 4, lambda df, n: got.extend(map(tuple, df.collect())))
    q = stream().writeStream.foreachBatch(each).start()
    q.processAllAvailable()
    q.stop()
    assert sorted(got, key=str) == rows(plain(events, orders, JoinSpec("user_id", "o_custkey")))
    left = streams.watermarked(stream().select(F.col("user_id").alias("u"), F.col("ts").alias("t")), "t", "10 minutes")
    right = streams.watermarked(stream().select("user_id", "ts"), "ts", "10 minutes")
    joined = streams.outer(left, right, JoinSpec("u", "user_id"), "t", "ts", "5 minutes")
    assert run(joined, "two_streams").columns == ["u", "t", "user_id", "ts"]


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names)


def test_fragment_column_survives(spark):
    a, b = frames(spark, *FIXTURES["many to many"])
    p = request_reply.plan(a, b, SPEC, fragment(), 3)
    assert FRAG in p["replies"].columns
