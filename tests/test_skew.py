"""Every variant gives the rows of the plain join, and the plan that it promises."""

import pytest
from pyspark.sql import functions as F

from topojoin.keys import key_pairs, kind_of
from topojoin.operators import detect, partitioner, witness
from topojoin.operators.costs import CostModel
from topojoin.operators.skew import describe, is_applicable, output_layout, skew_join
from topojoin.plans import metrics

ONE = CostModel(1, 1, 1)
HOWS = ("inner", "left", "right", "full", "left_semi", "left_anti", "right_semi", "right_anti")


@pytest.fixture(scope="module")
def pair(spark):
    """Keys hot left, hot right, hot on both, tied, unmatched, null; a repeated row."""
    t = [(i, 1) for i in range(8)] + [(i, 2) for i in range(2)] + [(i, 3) for i in range(7)] + [(i, 4) for i in range(5)]
    t += [(0, 3)] * 2 + [(9, None), (10, 77), (1, 5), (1, 5)]
    s = [(1, i) for i in range(2)] + [(2, i) for i in range(9)] + [(3, i) for i in range(6)] + [(4, i) for i in range(5)]
    s += [(None, 4), (88, 1), (5, 3)]
    return spark.createDataFrame(t, "a int, b int").cache(), spark.createDataFrame(s, "b int, c int").cache()


def plain(t, s, how):
    if how.startswith("right_"):
        return s.join(t, "b", how.replace("right", "left"))
    return t.join(s, "b", how)


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("variant", ("b", "f", "h", "grid", "auto", "none"))
@pytest.mark.parametrize("how", HOWS)
def test_equals_the_plain_join(pair, how, variant):
    got = skew_join(*pair, "b", how, variant, costs=ONE, n=6, threshold=3)
    want = plain(*pair, how)
    assert got.columns == want.columns
    assert rows(got) == rows(want)


@pytest.mark.parametrize("options", [
    {"rotate": False}, {"placement": "salt"}, {"witness": "verified"}, {"dop_rule": "full"}, {"dop_rule": "break_even"}, {"shard": "counter"},
    {"algorithm": "hash"}, {"n": 1}, {"n": 31}, {"mode": "sketch"}, {"reuse": "checkpoint"}, {"rule": "both"},
])
def test_options_do_not_change_the_result(pair, options):
    got = skew_join(*pair, "b", "full", "f", costs=ONE, threshold=3, **({"n": 6} | options))
    assert rows(got) == rows(plain(*pair, "full"))


def test_empty_inputs_and_no_hot_keys(spark, pair):
    t, s = pair
    for how in ("inner", "left", "full"):
        assert rows(skew_join(t, s.limit(0), "b", how, "f", costs=ONE, n=4, threshold=3)) == rows(t.join(s.limit(0), "b", how))
        assert rows(skew_join(t, s, "b", how, "f", costs=ONE, n=4, threshold=10**6)) == rows(t.join(s, "b", how))


def test_legality_matrix():
    assert [is_applicable("b", "left", x) for x in "LR"] == [True, False]
    assert [is_applicable("b", "right", x) for x in "LR"] == [False, True]
    assert [is_applicable("b", "full", x) for x in "LR"] == [False, False]
    assert all(is_applicable(v, h, x) for v in "fh" for h in ("inner", "left", "right", "full") for x in "LR")
    assert witness.needed("left", "R") and not witness.needed("left", "L") and witness.needed("full", "L") and not witness.needed("inner", "R")
    assert describe("f")["joins"] == 1 and describe("b")["joins"] == 3 and output_layout("b", True) == "key" and output_layout("f", True) == "none"
    with pytest.raises(ValueError):
        kind_of("sideways")
    assert key_pairs("k") == [("k", "k")] and key_pairs([("a", "b")]) == [("a", "b")]


def test_illegal_broadcast(pair):
    with pytest.raises(ValueError):
        skew_join(*pair, "b", "full", "b", costs=ONE, n=4, threshold=3, on_illegal="error")
    assert rows(skew_join(*pair, "b", "full", "b", costs=ONE, n=4, threshold=3, on_illegal="pairwise")) == rows(plain(*pair, "full"))


def test_witness_rows_are_needed(spark):
    """A hot key with fewer rows than shards: without witnesses its preserved partner comes out several times."""
    t = spark.createDataFrame([(1, 7)], "a int, b int")
    s = spark.createDataFrame([(7, i) for i in range(4)], "b int, c int")
    hot = spark.createDataFrame([(7,)], "b int")
    run = lambda mode: skew_join(t, s, "b", "left", "f", hot, ONE, 6, dop_rule="full", witness=mode).count()
    assert run("always") == run("verified") == 4
    assert run("never") > 4


def test_stale_hot_keys_are_dropped(spark, pair):
    t, s = pair
    hot = spark.createDataFrame([(77,), (88,), (1,), (999,)], "b int")
    for how in HOWS[:4]:
        assert rows(skew_join(t, s, "b", how, "f", hot, ONE, 6, dop_rule="full")) == rows(t.join(s, "b", how))
    listed = spark.createDataFrame([(77, "L"), (77, "R"), (88, "L")], "b int, source string")
    assert sorted(map(tuple, detect.verify_present(listed, t, s, "b").collect())) == [(77, "L")]


def test_residual(pair):
    t, s = pair
    cond = lambda l, r: l("a") < r("c")
    want = t.join(s, "b").where("a < c")
    for v in ("b", "f", "h"):
        assert rows(skew_join(t, s, "b", "inner", v, costs=ONE, n=6, threshold=3, residual=cond)) == rows(want)
    match = (t.b == s.b) & (t.a < s.c)
    for how in ("left", "right", "full"):
        want = t.join(s, match, how).select(F.coalesce(t.b, s.b).alias("b"), "a", "c")
        for v in ("b", "f", "h", "grid"):
            assert rows(skew_join(t, s, "b", how, v, costs=ONE, n=6, threshold=3, residual=cond)) == rows(want)


def test_key_types(spark):
    a = spark.createDataFrame([(1, 0.0), (1, -0.0), (2, float("nan")), (3, None)], "x int, k double")
    b = spark.createDataFrame([(0.0, "z"), (float("nan"), "n"), (None, "0")], "k double, y string")
    got = skew_join(a, b, "k", "left", "f", costs=ONE, n=3, threshold=0)
    assert sorted((r.x, r.y) for r in got.collect()) == sorted((r.x, r.y) for r in a.join(b, "k", "left").collect())
    c = spark.range(20).select((F.col("id") % 2).cast("int").alias("k"), F.map_from_arrays(F.array(F.lit("m")), F.array("id")).alias("payload"))
    d = spark.range(4).select((F.col("id") % 2).alias("k"), F.array("id").alias("list"))
    assert skew_join(c, d, "k", "full", "f", costs=ONE, n=5, threshold=3).count() == 40
    with pytest.raises(TypeError):
        skew_join(c, c, "payload", "inner", "f")


def test_reserved_names_do_not_clash(spark):
    a = spark.createDataFrame([(i % 2, i, i) for i in range(12)], "_p int, _w int, k0 int")
    b = spark.createDataFrame([(0, 1), (1, 2)], "_p int, l0 int")
    got = skew_join(a, b, "_p", "full", "f", costs=ONE, n=4, threshold=3)
    assert got.columns == ["_p", "_w", "k0", "l0"] and got.count() == 12


def test_partitioner_places_and_balances(spark):
    df = spark.range(1000).select((F.col("id") % 2 * 0).cast("int").alias("k0"), "id")
    hot = spark.createDataFrame([(0, "L", 5)], "k0 int, source string, dop int")
    own = partitioner.assign(df, hot, "L", ["k0"], 8).repartitionById(8, F.col("_p"))
    at = own.select("_p", F.spark_partition_id().alias("q")).groupBy("_p", "q").count().collect()
    assert len(at) == 5 and all(r._p == r.q for r in at)
    assert max(r["count"] for r in at) < 1.35 * 1000 / 5
    other = partitioner.assign(df.limit(10), hot, "R", ["k0"], 8)
    assert other.count() == 50 and other.select("_p").distinct().count() == 5
    cold = partitioner.assign(df.select(F.lit(3).alias("k0"), "id"), hot, "L", ["k0"], 8)
    assert cold.where(F.col("_p") != F.pmod(F.hash("k0"), F.lit(8))).count() == 0


def test_each_match_meets_once(pair):
    """Keys are split into classes that cover each input exactly once."""
    t, s = pair
    hot = detect.hot_keys(t, s, "b", ONE, 6, threshold=3)
    listed = {r.b: r.source for r in hot.collect()}
    assert listed == {1: "L", 2: "R", 3: "L", 4: "L"}
    assert hot.count() == hot.select("b").distinct().count()


def test_plans(spark, pair):
    t, s = pair
    before = spark.conf.get("spark.sql.adaptive.enabled"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        f = metrics.operators(skew_join(t, s, "b", "inner", "f", costs=ONE, n=6, threshold=3))
        assert f["SortMergeJoin"] == 1 and f["Exchange"] == 2
        b = metrics.operators(skew_join(t, s, "b", "inner", "b", costs=ONE, n=6, threshold=3, spread="never"))
        assert b["SortMergeJoin"] == 1 and b["Exchange"] == 2 and b["BroadcastHashJoin"] >= 2 and "Generate" not in b
        h = metrics.operators(skew_join(t, s, "b", "inner", "h", costs=ONE, n=6, threshold=3))
        assert h["SortMergeJoin"] == 2 and h["Exchange"] == 4
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", before[0])
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before[1])


def test_full_repartition_balances_what_pairwise_does_not(spark, sf):
    from topojoin.plans import workloads
    from topojoin.session import profile

    with profile(spark, "baseline", **{"spark.sql.shuffle.partitions": "8"}):
        options = {"costs": CostModel(1, 50, 25), "n": 8}
        fair = metrics.imbalance(workloads.w3(spark, sf, "f", **options))
        skewed = metrics.imbalance(workloads.w3(spark, sf, "original"))
    assert fair < 1.6 < 3 < skewed


def test_detectors_agree(spark, sf):
    from topojoin.plans import workloads

    lines = workloads.hot_lines(spark, sf)
    truth = detect.exact(lines, ["hot_part"], 400)
    for found in (detect.sketch(lines, ["hot_part"], 400), detect.from_stats(lines.groupBy("hot_part").agg(F.count("*").alias("m")), ["hot_part"], 400)):
        assert metrics.detection_quality(found, truth, ["hot_part"]) == {"recall": 1.0, "precision": 1.0}
    assert metrics.detection_quality(detect.sampled(lines, ["hot_part"], 400, 0.5), truth, ["hot_part"])["recall"] > 0.5
    counts = metrics.replicated(lines, workloads.parts_of(spark, sf), workloads.PART, "full", costs=ONE, n=8, threshold=400)
    assert counts["replicated_rows"] == 7 and counts["witness_rows"] == 8


def test_sketch_finds_more_keys_than_it_lists(spark):
    df = spark.range(9000).selectExpr("id % 1500 AS k")
    assert detect.sketch(df, ["k"], 5).count() == detect.exact(df, ["k"], 5).count() == 1500
    assert detect.sketch(df, ["k"], 6).count() == 0
