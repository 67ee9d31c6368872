"""The experiments' workloads on the given tables, one function each; ``plan`` names the variant or baseline.

Plans: ``original`` (pairwise sort-merge, no skew care), ``aqe`` (no hint; to be run
under the profile ``adaptive``, where the engine splits skewed partitions itself), ``broadcast`` (the whole small side), ``b``, ``f``,
``h``, ``grid``, ``auto``, and for the layouts ``pcg``, ``symmetric``, ``full_cross``,
``serial``, ``broadcast_left``, ``broadcast_right``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions import derived
from ..operators import detect
from ..operators.skew import skew_join
from ..session import materialise, partitions, table
from ..sources import layout
from . import pcg, topology

LOW, HIGH = "1995-05-01", 2
SKEW_PLANS = ("b", "f", "h", "grid", "auto")


def _join(left, right, on, how: str, plan: str, **options) -> DataFrame:
    if plan == "original":
        return skew_join(left, right, on, how, "none", algorithm="merge")
    if plan == "aqe":
        return skew_join(left, right, on, how, "none", algorithm="none")
    if plan == "broadcast":
        return topology.execute("broadcast_right", left, right, on, how)
    if plan in ("serial", "full_cross", "symmetric", "broadcast_left", "broadcast_right"):
        return topology.execute(plan, left, right, on, how)
    return skew_join(left, right, on, how, plan, **options)


def w0(spark: SparkSession, sf_dir: str, n: int = 4, unit: str = "word") -> DataFrame:
    """Counts of n-grams over all texts."""
    return derived.ngrams(table(spark, sf_dir, "documents"), "text", n, unit).groupBy("gram").agg(F.count("*").alias("n"))


def ranged_lines(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """T over (supplier, quarter, order, line) and its summary S per (supplier, quarter)."""
    lines = table(spark, sf_dir, "lineitem").select(
        F.col("l_suppkey").alias("a"), derived.ship_quarter().cast("int").alias("b"), F.col("l_orderkey").alias("c"),
        F.col("l_linenumber").alias("d"), "l_shipdate", "l_quantity", "l_extendedprice",
    )
    small = lines.groupBy("a", "b").agg(
        F.count("*").alias("n_lines"), F.min("l_extendedprice").alias("least"), F.max("l_extendedprice").alias("most"),
        F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).alias("total"),
    )
    return lines, small


def _selected(lines: DataFrame, selectivity: str) -> DataFrame:
    return lines.where(F.col("l_shipdate") < F.lit(LOW).cast("timestamp")) if selectivity == "low" else lines.where(F.col("l_quantity") > HIGH)


def w1(spark: SparkSession, sf_dir: str, plan: str = "pcg", selectivity: str = "low", parts: tuple[int, int] = (16, 6), layouts=None, k: int | None = None) -> DataFrame:
    """T ranged on four columns joined to S ranged on the first two; a predicate keeps under a twentieth or over nine tenths of T.

    ``pcg`` is the partial-cross graph with a sort-merge join, as the symmetric graph has one.
    """
    if plan in ("pcg", "index", "hash", "full_cross_layout"):
        t, s = layouts or w1_layouts(spark, sf_dir, parts)
        import datetime

        if selectivity == "low":
            pred = [("l_shipdate", "<", datetime.datetime.fromisoformat(LOW).replace(tzinfo=datetime.timezone.utc))]
        else:
            pred = [("l_quantity", ">", float(HIGH))]
        algorithm = {"index": "index", "hash": "hash", "full_cross_layout": "hash"}.get(plan, "merge")
        by = "pair" if plan == "full_cross_layout" else "left"
        return pcg.join(t, s, ["a", "b"], "inner", by, algorithm, t_predicate=pred, full_cross=plan == "full_cross_layout", k=k)
    lines, small = ranged_lines(spark, sf_dir)
    return _join(_selected(lines, selectivity), small, ["a", "b"], "inner", plan)


def w1_layouts(spark: SparkSession, sf_dir: str, parts: tuple[int, int] = (16, 6)):
    lines, small = ranged_lines(spark, sf_dir)
    return layout.write_range(lines, ["a", "b", "c", "d"], parts[0]), layout.write_range(small, ["a", "b"], parts[1])


def w2(spark: SparkSession, sf_dir: str, plan: str = "pcg", **options) -> DataFrame:
    return w1(spark, sf_dir, plan, "high", **options)


def order_lines(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    lines = table(spark, sf_dir, "lineitem").select(
        derived.order_block().alias("a"), F.col("l_orderkey").alias("b"), F.col("l_linenumber").alias("c"), F.col("l_partkey").alias("d"), "l_quantity"
    )
    orders = table(spark, sf_dir, "orders").select(derived.order_block("o_orderkey").alias("a"), F.col("o_orderkey").alias("b"), "o_custkey", "o_orderpriority")
    return lines, orders


def w1b(spark: SparkSession, sf_dir: str, how: str = "inner", by: str = "left", algorithm: str = "hash", engine: str = "fragments") -> DataFrame:
    """The second mapping: lines by order block and order, joined to orders."""
    lines, orders = order_lines(spark, sf_dir)
    t, s = layout.write_range(lines, ["a", "b", "c", "d"], 5), layout.write_range(orders, ["a", "b"], 7)
    return pcg.join(t, s, ["a", "b"], how, by, algorithm, engine)


def w1c(spark: SparkSession, sf_dir: str) -> DataFrame:
    """T aligned to the ranges of S, then joined pairwise, fragment by fragment."""
    lines, orders = order_lines(spark, sf_dir)
    t, s = layout.write_range(lines, ["a", "b", "c", "d"], 5), layout.write_range(orders, ["a", "b"], 12)
    return pcg.join(layout.align(t, s, ["a", "b"]), s, ["a", "b"], "inner", "component")


def hot_lines(spark: SparkSession, sf_dir: str, percent: int | None = None) -> DataFrame:
    key = derived.hot_part() if percent is None else derived.hot_share(percent)
    return table(spark, sf_dir, "lineitem").select(key.alias("hot_part"), "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


def parts_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_size")


PART = [("hot_part", "p_partkey")]


def w3(spark: SparkSession, sf_dir: str, plan: str = "f", how: str = "inner", **options) -> DataFrame:
    """Severe skew: half of the lines on one part."""
    return _join(hot_lines(spark, sf_dir), parts_of(spark, sf_dir), PART, how, plan, **options)


def w4(spark: SparkSession, sf_dir: str, plan: str = "f", threshold: float = 600) -> DataFrame:
    """Mild skew: two left outer joins. One histogram of the lines serves the detection of both."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey")
    suppliers = table(spark, sf_dir, "supplier").select("s_suppkey", "s_name", "s_nationkey")
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    first, second = [("l_suppkey", "s_suppkey")], [("s_nationkey", "n_nationkey")]
    options = [{}, {}]
    if plan in SKEW_PLANS:
        per = lambda df, key, m=None: df.groupBy(key).agg((F.count("*") if m is None else F.sum(m)).alias("m"))
        of_lines = materialise(per(lines, "l_suppkey"), "histogram")
        carried = per(of_lines.join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"), "left"), "s_nationkey", "m")
        n = partitions(spark)
        options = [
            {"hot": detect.hot_from_counts(a, b, on, n=n, threshold=threshold), "counted": True, "threshold": threshold}
            for a, b, on in ((of_lines, per(suppliers, "s_suppkey"), first), (carried, per(nations, "n_nationkey"), second))
        ]
    one = _join(lines, suppliers, first, "left", plan, **options[0])
    return _join(one, nations, second, "left", plan, **options[1])


def w5_full(spark: SparkSession, sf_dir: str, plan: str = "f", **options) -> DataFrame:
    """Full outer join with unmatched rows on both sides: events of a celebrity and of users unknown to the customers, customers without events."""
    return _join(celebrity_events(spark, sf_dir), table(spark, sf_dir, "customer").select("c_custkey", "c_name"), [("user_key", "c_custkey")], "full", plan, **options)


def celebrity_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with one user of most rows, and some users that no customer is."""
    return table(spark, sf_dir, "events").select("event_id", derived.celebrity_user().alias("user_key"), "event_type")


def w5_words(spark: SparkSession, sf_dir: str, plan: str = "h", threshold: float = 40, **options) -> DataFrame:
    """Words of documents joined to words of the benchmark: frequent on both sides, the product is the cost."""
    docs = derived.words(table(spark, sf_dir, "documents")).select("word", "doc_id")
    items = derived.words(table(spark, sf_dir, "benchmark")).select("word", "item_id")
    options |= {"threshold": threshold} if plan in SKEW_PLANS else {}
    joined = _join(docs, items, "word", "inner", plan, **options)
    return joined.groupBy("word").agg(F.count("*").alias("n"), F.min("doc_id").alias("first_doc"), F.max("item_id").alias("last_item"))


def w5_inner_side(spark: SparkSession, sf_dir: str, plan: str = "h", **options) -> DataFrame:
    """Left outer join whose null-supplying side is hot."""
    return _join(parts_of(spark, sf_dir), hot_lines(spark, sf_dir), [("p_partkey", "hot_part")], "left", plan, **options)


def w8(spark: SparkSession, sf_dir: str, plan: str = "f", nulls: bool = False, threshold: float = 500) -> DataFrame:
    """Events of one celebrity user, or with many null users, joined to customers."""
    key = derived.null_user() if nulls else derived.hot_user()
    events = table(spark, sf_dir, "events").select("event_id", key.alias("user_key"), "event_type")
    people = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_mktsegment")
    options = {"threshold": threshold} if plan in SKEW_PLANS else {}
    return _join(events, people, [("user_key", "c_custkey")], "left" if nulls else "inner", plan, **options)


def w9(spark: SparkSession, sf_dir: str, percent: int = 50, plan: str = "f", **options) -> DataFrame:
    """Severe skew with a given share of hot rows."""
    return _join(hot_lines(spark, sf_dir, percent), parts_of(spark, sf_dir), PART, "inner", plan, **options)


def hashed_orders(spark: SparkSession, sf_dir: str, how: str, k: float) -> DataFrame:
    """Lines and orders in the same hash buckets, joined pairwise where they lie, buckets merged (k < 1) or split (k > 1)."""
    lines, orders = order_lines(spark, sf_dir)
    t, s = layout.write_buckets(lines.drop("a"), ["b"], 8), layout.write_buckets(orders.drop("a"), ["b"], 8)
    return pcg.join_hashed(t, s, ["b"], how, k)


#: The running example: T(a, b) and S(b, c), a key hot in T, one hot in S, one in both, a tie, unmatched and null keys, a repeated row.
RUNNING_T = [(1, 10), (2, 10), (3, 10), (4, 10), (5, 20), (6, 30), (7, 30), (7, 30), (8, 40), (9, 77), (0, None)]
RUNNING_S = [(10, 1), (20, 2), (20, 3), (20, 4), (20, 5), (30, 6), (30, 7), (40, 8), (88, 9), (None, 0)]


def w6(spark: SparkSession, variant: str, how: str) -> DataFrame:
    from ..operators.costs import CostModel

    t, s = spark.createDataFrame(RUNNING_T, "a int, b int"), spark.createDataFrame(RUNNING_S, "b int, c int")
    return skew_join(t, s, "b", how, variant, costs=CostModel(1, 1, 1), n=4, threshold=1)


#: Bounds of the fragments of three graphs, (first key, last key), of T and of S: one with a T fragment without partner and fragments in
#: several tasks (5 x 6), one with four groups of fragments that meet pairwise or all with one (5 x 5), one with a border of T inside S (5 x 7).
GRAPHS = {
    "asymmetric": ([(0, 9), (10, 19), (20, 29), (28, 45), (90, 99)], [(0, 9), (10, 19), (20, 24), (25, 31), (32, 38), (39, 50)]),
    "groups": ([(0, 9), (20, 24), (25, 29), (40, 49), (60, 69)], [(0, 9), (20, 29), (40, 44), (45, 49), (60, 69)]),
    "prefix": ([(0, 9), (10, 19), (20, 29), (30, 39), (40, 49)], [(0, 4), (5, 9), (10, 14), (15, 22), (23, 29), (30, 39), (40, 49)]),
}


def w7_manifests(name: str) -> tuple:
    """The two manifests of a graph, as layouts without rows."""
    frags = lambda bounds, x: [layout.Fragment(i, f"{x}{i}", 10, 100, (lo,), (hi,)) for i, (lo, hi) in enumerate(bounds)]
    t, s = GRAPHS[name]
    return layout.Layout(None, ("k",), ("k",), frags(t, "t")), layout.Layout(None, ("k",), ("k",), frags(s, "s"))


def six_jobs(spark: SparkSession, sf_dir: str) -> dict:
    """The six production jobs: an original and a skew-aware plan each. One inner, three left outer (one with its inner side hot), a full outer, a product."""
    return {
        "1 inner, B": {"original": lambda: w3(spark, sf_dir, "original"), "b": lambda: w3(spark, sf_dir, "b")},
        "2 left outer, H": {"original": lambda: w8(spark, sf_dir, "original", True), "h": lambda: w8(spark, sf_dir, "h", True, 5)},
        "3 left outer, F": {"original": lambda: w5_inner_side(spark, sf_dir, "original"), "f": lambda: w5_inner_side(spark, sf_dir, "f")},
        "4 full outer, F": {"original": lambda: w5_full(spark, sf_dir, "original"), "f": lambda: w5_full(spark, sf_dir, "f")},
        "5 inner product, H": {"original": lambda: w5_words(spark, sf_dir, "original"), "h": lambda: w5_words(spark, sf_dir, "h")},
        "6 two left outer, F": {"original": lambda: w4(spark, sf_dir, "original"), "f": lambda: w4(spark, sf_dir, "f")},
    }


def run_jobs(spark: SparkSession, sf_dir: str, timeout: float) -> list[dict]:
    """Speed-up of every job over its original, detection included, under a time limit; a job cut off bounds its ratio."""
    import time

    from . import metrics

    def ran(make) -> metrics.Run:
        began = time.perf_counter()
        plan = make()  # finds the hot keys
        spent = time.perf_counter() - began
        run = metrics.run(plan, timeout)
        run.latency_s += spent
        return run

    return [
        {"job": job} | row for job, plans in six_jobs(spark, sf_dir).items()
        for row in metrics.compare({name: ran(make) for name, make in plans.items()}) if row["plan"] != "original"
    ]
