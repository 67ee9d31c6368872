"""Layouts, pruned graphs, and which graph may compute which join."""

import random

import pytest
from pyspark.sql import functions as F

from topojoin.plans import advisor, metrics, pcg, topology
from topojoin.sources import layout
from topojoin.sources.layout import Fragment, Layout


class Frame:
    def __init__(self, columns):
        self.columns = columns


def hand_made(bounds, cols):
    return Layout(Frame(list(cols)), tuple(cols), tuple(cols), [Fragment(i, f"f{i}", 10, 100, lo, hi) for i, (lo, hi) in enumerate(bounds)])


def test_five_by_seven():
    t = hand_made([((0,), (9,)), ((10,), (19,)), ((20,), (29,)), ((30,), (39,)), ((40,), (49,))], ["a"])
    s = hand_made([((0, 0), (6, 3)), ((6, 4), (12, 0)), ((12, 5), (19, 9)), ((20, 0), (24, 9)), ((25, 0), (33, 1)), ((33, 2), (39, 0)), ((41, 0), (48, 7))], ["a", "b"])
    graph = pcg.prune(t, s, ["a", "b"])
    assert graph == [(0, 0), (0, 1), (1, 1), (1, 2), (2, 3), (2, 4), (3, 4), (3, 5), (4, 6)]
    assert topology.aligned_prefix(t, s, ["a", "b"]) == 1
    assert len(pcg.group(graph, t, s, "left")) == 5 and len(pcg.group(graph, t, s, "right")) == 7
    assert [n.t for n in pcg.group(graph, t, s, "component")] == [(0, 1), (2, 3), (4,)]
    assert len(pcg.group(graph, t, s, "left", target_bytes=600)) < 5
    assert pcg.prune(t, s, ["a", "b"], never={(4, 6)})[-1] == (3, 5)
    assert len(pcg.prune(t, s, [("x", "y")])) == 35  # no common prefix: nothing to prune


def test_ties_on_a_border_keep_every_pair():
    t = hand_made([((1, 5), (2, 5)), ((2, 5), (2, 5)), ((2, 5), (3, 0))], ["a", "b"])
    s = hand_made([((2, 5), (2, 5))], ["a", "b"])
    assert pcg.prune(t, s, ["a", "b"]) == [(0, 0), (1, 0), (2, 0)]


def test_predicate_prunes_fragments():
    t = hand_made([((0,), (9,)), ((10,), (19,))], ["a"])
    s = hand_made([((0,), (19,))], ["a"])
    assert pcg.prune(t, s, ["a"], t_predicate=[("a", "<", 10)]) == [(0, 0)]
    assert pcg.prune(t, s, ["a"], t_predicate=[("a", ">=", 10)]) == [(1, 0)]
    assert pcg.prune(t, s, ["a"], t_predicate=[("a", "==", 12), ("a", "<=", 50), ("a", ">", 3)]) == [(1, 0)]


@pytest.mark.parametrize("seed", range(40))
def test_no_match_is_pruned(seed):
    """Random layouts: the sweep equals the test of all pairs, and no pair with a common key is lost."""
    r = random.Random(seed)

    def table(n, parts):
        rows = sorted((r.randrange(12), r.randrange(6)) for _ in range(n))
        cut = sorted(r.sample(range(1, n), min(parts - 1, n - 1)))
        return [rows[a:b] for a, b in zip([0, *cut], [*cut, n])]

    tp, sp = table(r.randrange(2, 40), r.randrange(1, 7)), table(r.randrange(2, 40), r.randrange(1, 7))
    t = hand_made([(p[0], p[-1]) for p in tp], ["a", "b"])
    s = hand_made([(p[0], p[-1]) for p in sp], ["a", "b"])
    graph = set(pcg.prune(t, s, ["a", "b"]))
    assert graph == {(i, j) for i, x in enumerate(tp) for j, y in enumerate(sp) if x[0] <= y[-1] and y[0] <= x[-1]}
    assert {(i, j) for i, x in enumerate(tp) for j, y in enumerate(sp) if set(x) & set(y)} <= graph


def test_legality():
    assert topology.is_legal("pair", "inner") and not topology.is_legal("pair", "left")
    assert topology.is_legal("left", "left_anti") and not topology.is_legal("left", "full") and not topology.is_legal("left", "right")
    assert topology.is_legal("component", "full") and topology.is_legal("right", "right_semi")
    assert topology.is_legal("serial", "cross") and not topology.is_legal("symmetric", "cross")
    assert not topology.is_legal("broadcast_right", "right") and not topology.is_legal("broadcast_left", "left")


@pytest.fixture(scope="module")
def stored(spark, sf):
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_orderkey % 5 <> 0").select(
        (F.col("l_orderkey") / 100).cast("int").alias("ob"), F.col("l_orderkey").alias("ok"), "l_linenumber", "l_quantity"
    )
    orders = spark.read.parquet(f"{sf}/orders.parquet").where("o_orderkey % 7 <> 0").select(
        (F.col("o_orderkey") / 100).cast("int").alias("ob"), F.col("o_orderkey").alias("ok"), "o_custkey"
    )
    return lines, orders, layout.write_range(lines, ["ob", "ok", "l_linenumber"], 5), layout.write_range(orders, ["ob", "ok"], 7)


CASES = [("inner", "pair"), ("inner", "left"), ("left", "left"), ("right", "right"), ("full", "component"), ("left_semi", "left"), ("left_anti", "left"), ("right_semi", "right"), ("right_anti", "right")]


@pytest.mark.parametrize("how,by", CASES)
@pytest.mark.parametrize("algorithm,engine", [("hash", "fragments"), ("merge", "fragments"), ("index", "fragments"), ("hash", "catalyst")])
def test_partial_cross_equals_the_plain_join(stored, how, by, algorithm, engine):
    lines, orders, t, s = stored
    if how.startswith("right_"):
        want = orders.join(lines, ["ob", "ok"], how.replace("right", "left"))
    else:
        want = lines.join(orders, ["ob", "ok"], how)
    got = pcg.join(t, s, ["ob", "ok"], how, by, algorithm, engine, batch_rows=500)
    cols = sorted(want.columns)
    assert sorted(map(str, got.select(cols).collect())) == sorted(map(str, want.select(cols).collect()))


def test_partial_cross_moves_no_data(stored):
    _, _, t, s = stored
    got = pcg.join(t, s, ["ob", "ok"])
    ops = metrics.operators(got)
    assert ops.get("Exchange") == 1 and "SortMergeJoin" not in ops  # the one exchange deals the list of nodes
    nodes = pcg.group(pcg.prune(t, s, ["ob", "ok"]), t, s, "left")
    assert 1 <= pcg.graph_stats(t, s, nodes)["read_amplification"] < 2
    assert pcg.node_table(t, s, nodes).count() == sum(len(n.t) + len(n.s) for n in nodes)
    with pytest.raises(ValueError):
        pcg.join(t, s, ["ob", "ok"], "full", "left")


def test_alignment_and_reread(spark, stored):
    lines, orders, t, s = stored
    aligned = layout.align(t, s, ["ob", "ok"])
    assert aligned.df.count() == lines.count() and {f.part_id for f in aligned.fragments} <= set(range(7))
    kept = {f.path for f in t.fragments} & {f.path for f in aligned.fragments}
    assert len(kept) < len(t.fragments)
    graph = pcg.prune(aligned, s, ["ob", "ok"])
    assert all(abs(aligned.fragments[i].part_id - j) <= 1 for i, j in graph)
    got = pcg.join(aligned, s, ["ob", "ok"], "full", "component")
    assert got.count() == lines.join(orders, ["ob", "ok"], "full").count()
    again = layout.read(spark, s.fragments[0].path.rsplit("/", 1)[0])
    assert again.fragments == s.fragments and again.range_cols == ("ob", "ok")


def test_options_and_choice(stored):
    _, _, t, s = stored
    kinds = {o.kind for o in topology.options(t, s, ["ob", "ok"])}
    assert {"symmetric", "full_cross", "partial_cross"} <= kinds
    assert "full_cross" not in {o.kind for o in topology.options(t, s, ["ob", "ok"], "full")}
    choice = advisor.choose_topology(t, s, ["ob", "ok"])
    assert choice.variant == "partial_cross" and choice.costs["partial_cross"] < choice.costs["symmetric"] < choice.costs["full_cross"]


@pytest.mark.parametrize("kind,k", [("serial", 1), ("symmetric", 1), ("symmetric", 0.5), ("symmetric", 3), ("broadcast_right", 1), ("broadcast_left", 1), ("full_cross", 1)])
def test_topologies_agree(stored, kind, k):
    lines, orders, _, _ = stored
    got = topology.execute(kind, lines, orders, ["ob", "ok"], "inner", k)
    assert got.count() == lines.join(orders, ["ob", "ok"]).count()


def test_bucketed_tables_join_without_exchange(spark, stored):
    lines, orders, _, _ = stored
    before = spark.conf.get("spark.sql.adaptive.enabled"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        a, b = layout.write_hash(lines, ["ok"], 4, "bucketed_lines"), layout.write_hash(orders, ["ok"], 4, "bucketed_orders")
        assert "Exchange" not in metrics.operators(a.join(b.drop("ob"), "ok"))
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", before[0])
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before[1])
        spark.sql("DROP TABLE IF EXISTS bucketed_lines")
        spark.sql("DROP TABLE IF EXISTS bucketed_orders")
