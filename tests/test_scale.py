"""What must hold when lists, fragments and groups are large: bounds, plans, and the same results on both sides of them."""

import datetime
import random
import time

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from topojoin import session
from topojoin.operators import costs, detect, exchange, skew
from topojoin.operators.costs import CostModel
from topojoin.operators.skew import skew_join
from topojoin.plans import metrics, pcg, topology, workloads as w
from topojoin.plans.keyindex import KeyIndex
from topojoin.sources import layout

ONE = CostModel(1, 1, 1)


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.fixture(scope="module")
def pair(spark):
    left = spark.range(3000).select((F.col("id") % 60).alias("k"), F.col("id").alias("v"))
    right = spark.range(300).select((F.col("id") % 100).alias("k"), F.concat(F.lit("r"), "id").alias("name"))
    return left, right


def test_rules_as_columns_equal_the_rules(spark):
    model = CostModel(1, 37, 20)
    grid = [(m, n) for m in (1, 5, 36, 37, 74, 148, 149, 150, 500, 4999, 100_000) for n in (0, 1, 7, 500)]
    df = spark.createDataFrame(grid, "m long, n long")
    for rule in ("paper", "full", "break_even", "latency_optimal"):
        got = {(r.m, r.n): r.k for r in df.select("m", "n", costs.dop_column(model, F.col("m"), F.col("n"), 50, rule).alias("k")).collect()}
        assert got == {(m, n): model.dop(m, 50, rule, n) for m, n in grid}, rule
    for rule in ("m_only", "both"):
        got = {(r.m, r.n): r.hot for r in df.select("m", "n", costs.hot_column(model, F.col("m"), F.col("n"), rule).alias("hot")).collect()}
        assert got == {(m, n): model.is_hot(m, n, 2, rule) for m, n in grid}, rule


@pytest.mark.parametrize("options", [{}, {"dop_rule": "latency_optimal"}, {"dop_rule": "break_even"}, {"rule": "both"}])
def test_lists_beyond_the_bound_give_the_same_keys_without_a_broadcast(spark, pair, monkeypatch, options):
    few = rows(detect.hot_keys(*pair, "k", ONE, 8, threshold=5, **options))
    want = rows(pair[0].join(pair[1], "k", "full"))
    monkeypatch.setattr(detect, "PINNED", 10)
    assert len(few) > 10 and rows(detect.hot_keys(*pair, "k", ONE, 8, threshold=5, **options)) == few
    with session.profile(spark, "baseline"):
        for variant in ("b", "f", "h"):
            out = skew_join(*pair, "k", "full", variant, costs=ONE, n=6, threshold=5, **options)
            assert "BroadcastHashJoin" not in metrics.operators(out) and rows(out) == want


def test_detection_reads_each_side_once(spark, pair, tmp_path):
    path = str(tmp_path / "left")
    pair[0].write.parquet(path)
    left = spark.read.parquet(path)
    ran = metrics.run(detect.frequencies(skew.Sides.of(left, pair[1], "k")))
    assert ran.stages <= 2 and metrics.operators(detect.frequencies(skew.Sides.of(left, pair[1], "k"))).get("Exchange") == 1


def test_a_counted_list_is_not_counted_again(spark, pair):
    hot = detect.hot_keys(*pair, "k", ONE, 6, threshold=5)
    again = detect.hot_from_counts(*(x.groupBy("k").agg(F.count("*").alias("m")) for x in pair), "k", ONE, 6, threshold=5)
    assert rows(hot.select("k", "source", "dop", "m", "n")) == rows(again)
    assert rows(skew_join(*pair, "k", "left", "f", hot, ONE, 6, counted=True)) == rows(pair[0].join(pair[1], "k", "left"))


def test_partners_are_broadcast_by_their_bytes(spark, monkeypatch):
    left = spark.range(300).select(F.lit(1).alias("k"), "id")
    wide = spark.range(5).select(F.lit(1).alias("k"), F.repeat(F.col("id").cast("string"), 100_000).alias("pad"))
    joins = lambda: metrics.operators(skew_join(left, wide, "k", "inner", "b", costs=ONE, n=4, threshold=3)).get("Generate", 0)
    assert joins() == 0
    monkeypatch.setattr(session, "BROADCAST_BYTES", 100_000)
    monkeypatch.setattr(skew, "fits_broadcast", lambda df: session.fits_broadcast(df, 100_000))
    assert joins() > 0  # through the partitioner instead
    with pytest.raises(topology.TooLarge):
        topology.execute("broadcast_right", left, wide, "k", most=100_000)


def test_variant_b_shares_the_work_where_the_hot_side_lies_together(spark):
    left = spark.range(4000).select(F.when(F.col("id") < 3600, 7).otherwise(F.col("id")).alias("k"), "id").coalesce(1)
    right = spark.range(4000).select(F.col("id").alias("k"), (F.col("id") * 2).alias("x"))
    with session.profile(spark, "baseline", **{"spark.sql.shuffle.partitions": "8"}):
        options = {"costs": ONE, "n": 8, "threshold": 100, "algorithm": "merge"}
        held = skew_join(left, right, "k", "inner", "b", spread="never", **options)
        spread = skew_join(left, right, "k", "inner", "b", **options)
        assert rows(held) == rows(spread) and metrics.imbalance(spread) < 2 < 4 < metrics.imbalance(held)
        assert metrics.balance(skew_join(left, right, "k", "inner", "f", **options))["in"] < 1.6 < metrics.balance(skew_join(left, right, "k", "inner", "none"))["in"]


def test_auto_takes_every_variant(spark, pair, monkeypatch, tmp_path):
    from topojoin.plans import advisor

    seen = []
    choose = advisor.choose_variant
    monkeypatch.setattr(advisor, "choose_variant", lambda *a, **k: seen.append(choose(*a, **k)) or seen[-1])
    heavy = spark.range(1000).select(F.when(F.col("id") < 900, 1).otherwise(F.col("id")).alias("k"), "id")
    mild = spark.range(1000).select(F.when(F.col("id") < 100, 1).otherwise(F.col("id")).alias("k"), "id")
    other = spark.range(5).select(F.col("id").alias("k"))
    for left, how in ((heavy, "inner"), (heavy, "full"), (mild, "full")):
        assert rows(skew_join(left, other, "k", how, "auto", costs=ONE, n=4, threshold=50)) == rows(left.join(other, "k", how))
    assert [c.variant for c in seen] == ["b", "f", "h"]
    layout.write_hash(mild, ["k"], 4, "auto_left")
    try:
        laid = spark.table("auto_left")
        assert session.layout_keys(laid) == ["k"]
        assert rows(skew_join(laid, other, "k", "inner", "auto", costs=ONE, n=4, threshold=50)) == rows(mild.join(other, "k"))
        assert seen[-1].variant == "h"  # the hot side lies by the key: a broadcast would spread nothing
    finally:
        spark.sql("DROP TABLE auto_left")


# -- partial-cross joins --------------------------------------------------------------------------

def brute_pairs(a, b):
    same = lambda x, y: all(p is not None and (p == q or (p != p and q != q)) for p, q in zip(x, y))
    return sorted((i, j) for i, x in enumerate(a) for j, y in enumerate(b) if same(x, y) and None not in y)


def test_key_index_against_brute_force():
    r, day = random.Random(4), datetime.date(2020, 1, 1)
    pools = [[1, 2, 3, None], ["x", "y", None, ""], [0.5, float("nan"), None], [day, day + datetime.timedelta(1), None], [2**60, 2**60 + 1, None]]
    for width in (1, 2, 3):
        for pool in (pools[:width], pools[-width:]):
            a, b = ([tuple(r.choice(p) for p in pool) for _ in range(60)] for _ in range(2))
            cols = lambda x: [pa.chunked_array([pa.array([t[i] for t in x])]) for i in range(width)]
            index = KeyIndex(cols(b))
            for most in (1 << 20, 7, 1):
                got = [(int(i), int(j)) for ti, si in index.pairs(index.groups(cols(a)), most) for i, j in zip(ti, si)]
                assert sorted(got) == brute_pairs(a, b)
                assert max((len(ti) for ti, _ in index.pairs(index.groups(cols(a)), most)), default=0) <= most
    empty = KeyIndex([pa.array([], pa.int64())])
    assert empty.groups([pa.array([1, None])]).tolist() == [-1, -1]


def test_the_table_of_a_node_is_built_once(spark, monkeypatch):
    t = layout.write_range(spark.range(5000).select((F.col("id") % 50).alias("k"), F.col("id").alias("v")), ["k"], 1)
    s = layout.write_range(spark.range(50).select(F.col("id").alias("k"), (F.col("id") + 1).alias("w")), ["k"], 1)
    built = []
    real = KeyIndex.__init__
    monkeypatch.setattr(KeyIndex, "__init__", lambda self, c: (built.append(1), real(self, c))[1])
    from pyspark.sql.pandas.types import to_arrow_schema

    schema, t_cols, s_cols = pcg.output_schema(t, s, ["k"], "inner")
    args = [to_arrow_schema(x) for x in (t.schema, s.schema)]
    job = pcg._Job([("k", "k")], "inner", "hash", True, *args, t_cols, s_cols, to_arrow_schema(schema), None, None, 500)
    paths = [f.path for f in t.fragments], [f.path for f in s.fragments]
    assert sum(b.num_rows for b in job.node(*paths)) == 5000 and len(built) == 1  # ten batches


def test_merge_walks_both_sides_and_holds_a_window(spark):
    t = layout.write_range(spark.range(20_000).select((F.col("id") % 4000).alias("k"), F.col("id").alias("v")), ["k", "v"], 3)
    s = layout.write_range(spark.range(9000).select((F.col("id") % 4500).alias("k"), (F.col("id") * 3).alias("w")), ["k"], 2)
    for how in ("inner", "left", "left_semi", "left_anti", "right", "full"):
        by = {"right": "right", "full": "component"}.get(how, "left")
        want = rows(t.df.join(s.df, "k", how).select("k", "v", *(["w"] if "_" not in how else [])))
        assert rows(pcg.join(t, s, ["k"], how, by, "merge", batch_rows=300)) == want
    held = []
    window = pcg._Stream.window
    files = lambda: iter(pa.table({"k": list(range(i, i + 100))}).to_batches()[0] for i in range(0, 5000, 100))
    stream = pcg._Stream(files, "k", pa.table({"k": pa.array([], pa.int64())}))
    for lo in range(0, 4900, 50):
        got = window(stream, lo, lo + 60).column("k").to_pylist()
        assert got == list(range(lo, lo + 61))
        held.append(len(stream.held))
    assert max(held) <= 3
    assert window(stream, 10, 20).num_rows == 11  # a step back starts anew


def test_heavy_nodes_are_streamed_or_refused(spark, monkeypatch):
    t = layout.write_range(spark.range(1000).select((F.col("id") % 100).alias("k"), F.col("id").alias("v")), ["k"], 2)
    s = layout.write_range(spark.range(300).select((F.col("id") % 100).alias("k"), F.col("id").alias("w")), ["k"], 2)
    monkeypatch.setattr(pcg, "NODE_BYTES", 10)
    assert pcg.join(t, s, ["k"], "left").count() == 3000
    for by, how in (("right", "right"), ("component", "full")):
        with pytest.raises(ValueError, match="inner side"):
            pcg.join(t, s, ["k"], how, by)


def test_hash_buckets_merged_and_split_in_place(spark):
    a = spark.range(900).select((F.col("id") % 90).cast("string").alias("k"), F.col("id").alias("v")).union(spark.createDataFrame([(None, -1)], "k string, v long"))
    b = spark.range(120).select(F.col("id").cast("string").alias("k"), (F.col("id") * 2).alias("w")).union(spark.createDataFrame([(None, -2)], "k string, w long"))
    t, s = layout.write_buckets(a, ["k"], 6), layout.write_buckets(b, ["k"], 6)
    for k, nodes in ((0.5, 3), (1, 6), (3, 18)):
        for how in ("inner", "left", "right", "full", "left_anti", "right_semi"):
            got = pcg.join_hashed(t, s, ["k"], how, k)
            want = b.join(a, "k", "left_semi") if how == "right_semi" else a.join(b, "k", how)
            assert rows(got.select(*want.columns)) == rows(want)
        assert "Exchange" not in metrics.operators(got) or metrics.operators(got)["Exchange"] == 1  # of the list of files
        assert got.rdd.getNumPartitions() == nodes
    with pytest.raises(ValueError):
        pcg.join_hashed(t, layout.write_buckets(b, ["k"], 5), ["k"])


def test_graph_of_many_fragments(spark):
    """Twenty thousand fragments a side: by a sweep on the driver, and by a join of the manifests."""
    n = 20_000
    t = [(i, f"t{i}", (i * 10,), (i * 10 + 12,)) for i in range(n)]
    s = [(i, f"s{i}", (i * 10 + 5,), (i * 10 + 11,)) for i in range(n)]
    tm, sm = (spark.createDataFrame(x, "part_id int, path string, lo struct<k:int>, hi struct<k:int>") for x in (t, s))
    began = time.perf_counter()
    found = pcg.graph_table(tm, sm, ["k"], ["k"])
    assert found.count() == found.distinct().count() == 2 * n - 1
    assert time.perf_counter() - began < 60
    lay = [layout.Layout(None, ("k",), ("k",), [layout.Fragment(i, p, 1, 1, lo, hi) for i, p, lo, hi in x]) for x in (t, s)]
    began = time.perf_counter()
    assert len(pcg.prune(*lay, ["k"])) == 2 * n - 1
    assert time.perf_counter() - began < 20
    assert {(r.t_part, r.s_part) for r in found.where("t_part < 200").collect()} == {(a, b) for a, b in pcg.prune(*lay, ["k"]) if a < 200}


@pytest.mark.parametrize("seed", range(3))
def test_search_of_borders(spark, seed):
    r = random.Random(seed)
    values = [(r.choice([None, *range(9)]), r.choice([None, "a", "b", "é"])) for _ in range(200)]
    borders = sorted({(r.choice([None, *range(9)]), r.choice([None, "a", "b"])) for _ in range(seed * 9 + 1)}, key=layout.order_key)
    df = spark.createDataFrame(values, "a int, b string")
    out = layout.located(df, F.struct("a", "b"), borders, [df.schema["a"].dataType, df.schema["b"].dataType], "n")
    for row in out.collect():
        assert row.n == sum(layout.order_key(b) <= layout.order_key((row.a, row.b)) for b in borders)


def test_predicates_and_constraints_prune(spark):
    f = layout.Fragment
    t = layout.Layout(None, ("a", "b"), ("a", "b"), [f(0, "", 1, 1, (1, 1), (1, 5)), f(1, "", 1, 1, (1, 6), (1, 9)), f(2, "", 1, 1, (1, 9), (3, 2))])
    s = layout.Layout(None, ("a",), ("a",), [f(0, "", 1, 1, (0,), (9,))])
    on = ["a", "b"]
    assert pcg.prune(t, s, on, t_predicate=[("b", "<", 6)]) == [(0, 0), (2, 0)]  # the second column, where the first has one value
    assert pcg.prune(t, s, on, never={(0, 0)}) == [(1, 0), (2, 0)]
    rows_ = spark.range(200).select((F.col("id") % 20).alias("k"), F.col("id").alias("v"))
    a = layout.write_range(rows_, ["k"], 4, constraints={"never": [[0, 0], [0, 1], [0, 2], [0, 3]]})
    b = layout.write_range(rows_.withColumnRenamed("v", "w"), ["k"], 4)
    assert layout.read(spark, a.fragments[0].path.rsplit("/", 1)[0]).constraints == a.constraints
    lost = {r.k for r in spark.read.parquet(a.fragments[0].path).select("k").distinct().collect()}
    assert {r.k for r in pcg.join(a, b, ["k"]).select("k").distinct().collect()} == set(range(20)) - lost
    assert rows(pcg.join(b, b.__class__(a.df.withColumnRenamed("v", "x"), b.range_cols, b.sort_cols, []), ["k"], "left").select("k", "w")) == rows(b.df)


def test_full_cross_with_groups(spark):
    t = layout.write_range(spark.range(300).select((F.col("id") % 30).alias("k"), F.col("id").alias("v")), ["k"], 3)
    s = layout.write_range(spark.range(60).select((F.col("id") % 40).alias("k"), F.col("id").alias("w")), ["k"], 5)
    want = rows(t.df.join(s.df, "k"))
    for k in (1, 2, 5):
        got = pcg.join(t, s, ["k"], algorithm="index", full_cross=True, k=k)
        assert rows(got) == want and got.rdd.getNumPartitions() == 3 * k if k != 2 else rows(got) == want
    with pytest.raises(ValueError):
        pcg.join(t, s, ["k"], "left", full_cross=True, k=2)


# -- measures -----------------------------------------------------------------------------------------

def test_cpu_of_python_workers_counts(spark):
    t = layout.write_range(spark.range(400_000).select((F.col("id") % 999).alias("k"), F.col("id").alias("v")), ["k"], 2)
    s = layout.write_range(spark.range(999).select(F.col("id").alias("k"), F.col("id").alias("w")), ["k"], 2)
    ran = metrics.run(pcg.join(t, s, ["k"]))
    assert ran.python_cpu_s > 0.01 and ran.cpu_s > ran.python_cpu_s and ran.input_bytes >= t.bytes + s.bytes


def test_a_run_beyond_its_time_is_cut_off_and_said_so(spark):
    slow = spark.range(8, numPartitions=8).mapInPandas(lambda it: (time.sleep(4) or b for b in it), "id long")
    cut = metrics.run(slow, timeout=1.0)
    assert not cut.completed
    assert 1.0 <= cut.latency_s < 30
    table = {r["plan"]: r for r in metrics.compare({"original": cut, "f": metrics.Run(cut.latency_s / 4)})}
    assert table["f"]["bound"] == "at least" and table["f"]["speedup"] == 4 and table["original"]["speedup"] == 1


def test_calibration(spark):
    model = costs.calibrate(spark, 20_000)
    assert model.cj == 1.0 and model.cr > 0 and model.cx > 0 and np.isfinite([model.cr, model.cx]).all()


def test_six_jobs(spark, sf):
    out = w.run_jobs(spark, sf, 120)
    assert len(out) == 6 and all(r["completed"] and r["speedup"] > 0 and r["bound"] == "exact" for r in out)


def test_topologies_of_cross_and_natural_joins(spark):
    a, b = spark.range(4).withColumnRenamed("id", "x"), spark.range(3).withColumnRenamed("id", "y")
    for kind in ("serial", "broadcast_left", "broadcast_right", "full_cross"):
        assert topology.execute(kind, a, b, how="cross").count() == 12
    with pytest.raises(ValueError):
        topology.execute("symmetric", a, b, how="cross")
    with pytest.raises(ValueError):
        skew_join(a, b, None, "inner")
    c = spark.createDataFrame([(1, "p"), (9, "q")], "x long, z string")
    assert rows(skew_join(a, c, None, "natural_left", "f", costs=ONE, n=3, threshold=0)) == rows(a.join(c, "x", "left"))
    assert skew_join(a, c, "x", "inner", "none", algorithm="nested_loop").count() == 1


def test_scratch_needs_a_shared_folder_on_a_cluster(spark, monkeypatch):
    class Session:
        class conf:
            @staticmethod
            def get(key, default=None):
                return None

        class sparkContext:
            master = "spark://somewhere"

    with pytest.raises(RuntimeError, match="checkpoint"):
        session.scratch(Session, "x")


def test_partial_repartition_stays_in_its_partition(spark):
    df = spark.range(1000).select((F.col("id") % 10).alias("k"), "id")
    parts = lambda d: d.select(F.spark_partition_id()).distinct().count()
    assert parts(exchange.partial_repartition(exchange.partition(df, "custom", n=4, custom=F.col("id")), 2)) == 8
