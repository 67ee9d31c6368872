"""All queries over the given tables, and the SQL that each must equal."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions import derived as d
from ..operators import costs, detect, exchange, reduce, udo
from ..operators.skew import skew_join
from ..session import profile, scratch, table
from . import topology, workloads as w

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(name: str, sql: str):
    def keep(fn):
        QUERIES[name], ORACLE[name] = fn, sql
        return fn

    return keep


# The derived tables, as SQL.
_LINES = f"(SELECT {d.HOT_PART} AS hot_part, l_orderkey, l_linenumber, l_partkey, l_quantity FROM lineitem)"
_PARTS = "(SELECT p_partkey, p_brand, p_size FROM part)"
_T = f"(SELECT l_suppkey AS a, CAST({d.SHIP_QUARTER} AS INTEGER) AS b, l_orderkey AS c, l_linenumber AS d, l_shipdate, l_quantity, l_extendedprice FROM lineitem)"
_S = f"(SELECT a, b, count(*) AS n_lines, min(l_extendedprice) AS least, max(l_extendedprice) AS most, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DECIMAL(28,2)) AS total FROM {_T} GROUP BY a, b)"
_TO = "(SELECT l_orderkey // 1000 AS a, l_orderkey AS b, l_linenumber AS c, l_partkey AS d, l_quantity FROM lineitem)"
_SO = "(SELECT o_orderkey // 1000 AS a, o_orderkey AS b, o_custkey, o_orderpriority FROM orders)"


def _sides(how: str, t: str = _LINES, s: str = _PARTS, cond: str = "l.hot_part = p.p_partkey", cols: str = "*") -> str:
    kind = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}.get(how)
    if kind:
        return f"SELECT {cols} FROM {t} l {kind} {s} p ON {cond}"
    word = {"left_semi": "EXISTS", "left_anti": "NOT EXISTS"}.get(how)
    if word:
        return f"SELECT l.* FROM {t} l WHERE {word} (SELECT 1 FROM {s} p WHERE {cond})"
    word = {"right_semi": "EXISTS", "right_anti": "NOT EXISTS"}[how]
    return f"SELECT p.* FROM {s} p WHERE {word} (SELECT 1 FROM {t} l WHERE {cond})"


#: One key on most rows, keys without a partner on both sides: events of a celebrity and of strangers, customers without events.
_EVENTS, _PEOPLE = f"(SELECT event_id, {d.CELEBRITY_USER} AS user_key, event_type FROM events)", "(SELECT c_custkey, c_name FROM customer)"
_SAME = "l.user_key = p.c_custkey"
EVENT = [("user_key", "c_custkey")]


def _people(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer").select("c_custkey", "c_name")


# -- n-grams and detection ------------------------------------------------------------

@query("ngram4_counts", """
WITH w AS (SELECT string_split(text, ' ') AS p FROM documents)
SELECT gram, count(*) AS n FROM (
  SELECT unnest(list_transform(range(1, len(p) - 2), lambda i: array_to_string(p[i:i+3], ' '))) AS gram FROM w WHERE len(p) >= 4
) GROUP BY gram""")  # fmt: skip
def ngram4(spark, sf):
    return w.w0(spark, sf)


@query("hotkeys_exact", f"SELECT hot_part, count(*) AS m FROM {_LINES} WHERE hot_part IS NOT NULL GROUP BY hot_part HAVING count(*) > 1000")
def hot_exact(spark, sf):
    return detect.exact(w.hot_lines(spark, sf), ["hot_part"], 1000)


@query("hotkeys_relative", f"SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 0.02 * (SELECT count(*) FROM lineitem)")
def hot_relative(spark, sf):
    return detect.exact(w.hot_lines(spark, sf), ["hot_part"], fraction=0.02)


@query("hotkeys_sketch", f"SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 1000")
def hot_sketch(spark, sf):
    return detect.sketch(w.hot_lines(spark, sf), ["hot_part"], 1000)


@query("hotkeys_from_stats", f"SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 1000")
def hot_stats(spark, sf):
    histogram = w.hot_lines(spark, sf).groupBy("hot_part").agg(F.count("*").alias("m"))
    return detect.from_stats(histogram, ["hot_part"], 1000)


@query("hotkeys_sampled", f"SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 1000")
def hot_sampled(spark, sf):
    """Candidates of a sample at half the threshold, counted: a hot key that the sample misses is missing here."""
    lines = w.hot_lines(spark, sf)
    return detect.counted_candidates(detect.sampled(lines, ["hot_part"], 500, fraction=0.2), lines, ["hot_part"], 1000)


@query("hotkeys_catalog", f"SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 1000")
def hot_catalog(spark, sf):
    """Candidates from the histogram of a catalog table, counted."""
    lines, name = w.hot_lines(spark, sf), f"lines_{uuid.uuid4().hex}"
    lines.select("hot_part").write.option("path", scratch(spark, name)).saveAsTable(name)
    try:
        with profile(spark, "adaptive", **{"spark.sql.statistics.histogram.enabled": "true"}):
            spark.sql(f"ANALYZE TABLE {name} COMPUTE STATISTICS FOR COLUMNS hot_part")
        found = detect.from_catalog(spark, name, "hot_part", 500)
    finally:
        spark.sql(f"DROP TABLE {name}")
    return detect.counted_candidates(found, lines, ["hot_part"], 1000)


_WORDS = "(SELECT unnest(string_split(text, ' ')) AS word, doc_id FROM documents)"
_ITEMS = "(SELECT unnest(string_split(text, ' ')) AS word, item_id FROM benchmark)"


@query("hotkeys_both_sides", f"""
WITH l AS (SELECT word, count(*) AS ml FROM {_WORDS} GROUP BY word), r AS (SELECT word, count(*) AS mr FROM {_ITEMS} GROUP BY word),
b AS (SELECT word, coalesce(ml, 0) AS ml, coalesce(mr, 0) AS mr FROM l FULL JOIN r USING (word))
SELECT word, CASE WHEN ml >= mr THEN 'L' ELSE 'R' END AS source, CAST(least(greatest(ml, mr) // 20, 8) AS INTEGER) AS dop,
  greatest(ml, mr) AS m, least(ml, mr) AS n
FROM b WHERE (ml > 40 OR mr > 40) AND greatest(ml, mr) // 20 >= 2""")
def hot_both(spark, sf):
    docs = d.words(table(spark, sf, "documents")).select("word", "doc_id")
    items = d.words(table(spark, sf, "benchmark")).select("word", "item_id")
    return detect.hot_keys(docs, items, "word", costs.CostModel(1, 20, 10), 8, threshold=40)


@query("key_classes", f"""
WITH l AS (SELECT word, count(*) AS m FROM {_WORDS} GROUP BY word HAVING count(*) > 100), r AS (SELECT word, count(*) AS m FROM {_ITEMS} GROUP BY word HAVING count(*) > 10)
SELECT word, coalesce(l.m, 0) AS ml, coalesce(r.m, 0) AS mr, CASE WHEN coalesce(l.m, 0) >= coalesce(r.m, 0) THEN 'L' ELSE 'R' END AS source FROM l FULL JOIN r USING (word)""")
def key_classes(spark, sf):
    docs = d.words(table(spark, sf, "documents")).select("word")
    items = d.words(table(spark, sf, "benchmark")).select("word")
    return detect.classify(detect.exact(docs, ["word"], 100), detect.exact(items, ["word"], 10), ["word"])


# -- skew joins: every variant, join type and hot side ---------------------------------

def _skew(name: str, how: str, variant: str, side: str, **options):
    options = {"threshold": 500} | options
    if side == "left":
        sql = _sides(how, _EVENTS, _PEOPLE, _SAME)
        run = lambda spark, sf: skew_join(w.celebrity_events(spark, sf), _people(spark, sf), EVENT, how, variant, **options)
    else:
        mirrored = {"left": "right", "right": "left", "left_semi": "right_semi", "left_anti": "right_anti", "right_semi": "left_semi", "right_anti": "left_anti"}.get(how, how)
        cols = "c_custkey, c_name, event_id, user_key, event_type" if mirrored in ("inner", "left", "right", "full") else "*"
        sql = _sides(mirrored, _EVENTS, _PEOPLE, _SAME, cols)
        run = lambda spark, sf: skew_join(_people(spark, sf), w.celebrity_events(spark, sf), [("c_custkey", "user_key")], how, variant, **options)
    query(name, sql)(run)


for _v in ("b", "f", "h", "grid"):
    query(f"skew_inner_{_v}", _sides("inner"))(lambda spark, sf, v=_v: w.w3(spark, sf, v))
for _v in ("b", "f", "h"):
    _skew(f"skew_left_{_v}_hot_left", "left", _v, "left")
    _skew(f"skew_right_{_v}_hot_right", "right", _v, "right")
for _v in ("f", "h"):
    _skew(f"skew_left_{_v}_hot_right", "left", _v, "right")
    _skew(f"skew_right_{_v}_hot_left", "right", _v, "left")
    _skew(f"skew_full_{_v}", "full", _v, "left")
_skew("skew_full_grid", "full", "grid", "left")
_skew("skew_full_b_fallback", "full", "b", "left")
_skew("skew_left_b_fallback_hot_right", "left", "b", "right")
_skew("skew_semi", "left_semi", "f", "left")
_skew("skew_anti", "left_anti", "h", "left")
_skew("skew_semi_hot_right", "left_semi", "f", "right")
_skew("skew_right_semi", "right_semi", "b", "right")
_skew("skew_right_anti", "right_anti", "f", "right")
_skew("skew_full_witness_verified", "full", "f", "left", witness="verified")
_skew("skew_full_witness_threshold", "full", "f", "left", witness="threshold", n=4, costs=costs.CostModel(1, 50, 25))
_skew("skew_inner_counter", "inner", "f", "left", shard="counter")
_skew("skew_inner_salt", "inner", "f", "left", placement="salt")
_skew("skew_inner_unrotated", "inner", "f", "left", rotate=False)
_skew("skew_inner_full_dop", "inner", "f", "left", dop_rule="full")
_skew("skew_inner_break_even", "inner", "f", "left", dop_rule="break_even")
_skew("skew_inner_latency_optimal", "inner", "f", "left", dop_rule="latency_optimal")
_skew("skew_inner_both_thresholds", "inner", "f", "left", rule="both")
_skew("skew_inner_hash_algorithm", "inner", "f", "left", algorithm="hash")
_skew("skew_inner_auto", "inner", "auto", "left")
_skew("skew_full_auto", "full", "auto", "left")
_skew("skew_inner_sampled", "inner", "f", "left", mode="sampled")
_skew("skew_inner_sketch", "inner", "h", "left", mode="sketch")
_skew("skew_inner_checkpointed", "inner", "b", "left", reuse="checkpoint")


@query("skew_user_list", _sides("left", _EVENTS, _PEOPLE, _SAME))
def user_list(spark, sf):
    """A given list with a key that is hot, one that is not, and a stale one."""
    hot = spark.createDataFrame([(7,), (8,), (999_999_999,)], "user_key bigint")
    return skew_join(w.celebrity_events(spark, sf), _people(spark, sf), EVENT, "left", "b", hot)


@query("skew_residual", _sides("inner", cond="l.hot_part = p.p_partkey AND l.l_quantity > p.p_size"))
def residual(spark, sf):
    return skew_join(w.hot_lines(spark, sf), w.parts_of(spark, sf), w.PART, "inner", "f", residual=lambda l, r: l("l_quantity") > r("p_size"))


for _how in ("left", "full"):
    query(f"skew_residual_{_how}", _sides(_how, cond="l.hot_part = p.p_partkey AND l.l_quantity > p.p_size"))(
        lambda spark, sf, h=_how: skew_join(w.hot_lines(spark, sf), w.parts_of(spark, sf), w.PART, h, "f", residual=lambda l, r: l("l_quantity") > r("p_size"))
    )


@query("skew_inner_side_h", _sides("left", _PARTS, _LINES, "l.p_partkey = p.hot_part"))
def inner_side(spark, sf):
    return w.w5_inner_side(spark, sf)


_TWO = """SELECT l_orderkey, l_linenumber, l_suppkey, s_suppkey, s_name, s_nationkey, n_nationkey, n_name
FROM lineitem LEFT JOIN supplier ON l_suppkey = s_suppkey LEFT JOIN nation ON s_nationkey = n_nationkey"""
for _v in ("b", "f", "h"):
    query(f"skew_two_loj_{_v}", _TWO)(lambda spark, sf, v=_v: w.w4(spark, sf, v))
query("original_two_loj", _TWO)(lambda spark, sf: w.w4(spark, sf, "original"))
_PRODUCT = f"SELECT word, count(*) AS n, min(doc_id) AS first_doc, max(item_id) AS last_item FROM {_WORDS} JOIN {_ITEMS} USING (word) GROUP BY word"
for _v in ("b", "f", "h", "grid"):
    query(f"skew_words_{_v}", _PRODUCT)(lambda spark, sf, v=_v: w.w5_words(spark, sf, v))
query("original_words", _PRODUCT)(lambda spark, sf: w.w5_words(spark, sf, "original"))
query("original_inner", _sides("inner"))(lambda spark, sf: w.w3(spark, sf, "original"))
query("aqe_inner", _sides("inner"))(lambda spark, sf: w.w3(spark, sf, "aqe"))
query("broadcast_inner", _sides("inner"))(lambda spark, sf: w.w3(spark, sf, "broadcast"))
for _h in (0, 30, 90):
    query(f"skew_share_{_h}", f"""SELECT * FROM (SELECT CASE WHEN (l_orderkey*7+l_linenumber)%100<{_h} THEN 0 ELSE l_partkey END AS hot_part,
 l_orderkey, l_linenumber, l_partkey, l_quantity FROM lineitem) l JOIN {_PARTS} p ON l.hot_part = p.p_partkey""")(lambda spark, sf, h=_h: w.w9(spark, sf, h))
query("skew_events_user", f"SELECT event_id, user_key, event_type, c_custkey, c_name, c_mktsegment FROM (SELECT event_id, {d.HOT_USER} AS user_key, event_type FROM events) JOIN customer ON user_key = c_custkey")(
    lambda spark, sf: w.w8(spark, sf)
)
query("skew_null_keys", f"SELECT event_id, user_key, event_type, c_custkey, c_name, c_mktsegment FROM (SELECT event_id, {d.NULL_USER} AS user_key, event_type FROM events) LEFT JOIN customer ON user_key = c_custkey")(
    lambda spark, sf: w.w8(spark, sf, nulls=True, threshold=5)
)


@query("skew_composite_key", f"""SELECT t.a, t.b, c, d, l_shipdate, l_quantity, l_extendedprice, n_lines, least, most, total
FROM (SELECT CASE WHEN (c*7+d)%10<5 THEN 1 ELSE a END AS a, CASE WHEN (c*7+d)%10<5 THEN 7970 ELSE b END AS b, c, d, l_shipdate, l_quantity, l_extendedprice FROM {_T}) t
LEFT JOIN {_S} s ON t.a = s.a AND t.b = s.b""")
def composite(spark, sf):
    lines, small = w.ranged_lines(spark, sf)
    hot = F.expr("(c*7+d)%10<5")
    lines = lines.withColumns({"a": F.when(hot, F.lit(1).cast("long")).otherwise(F.col("a")), "b": F.when(hot, 7970).otherwise(F.col("b"))})
    return skew_join(lines, small, ["a", "b"], "left", "f")


# -- topologies and layouts --------------------------------------------------------------

_COLS1 = "t.a, t.b, c, d, l_shipdate, l_quantity, l_extendedprice, n_lines, least, most, total"
_LOW = f"SELECT {_COLS1} FROM {_T} t JOIN {_S} s ON t.a = s.a AND t.b = s.b WHERE l_shipdate < TIMESTAMP '1995-05-01'"
_HIGH = f"SELECT {_COLS1} FROM {_T} t JOIN {_S} s ON t.a = s.a AND t.b = s.b WHERE l_quantity > 2"
query("pcg_low_sel", _LOW)(lambda spark, sf: w.w1(spark, sf))
query("pcg_high_sel", _HIGH)(lambda spark, sf: w.w2(spark, sf))
query("pcg_hash_algorithm", _HIGH)(lambda spark, sf: w.w2(spark, sf, "hash"))
query("index_loop_join", _LOW)(lambda spark, sf: w.w1(spark, sf, "index"))
query("sym_low_sel", _LOW)(lambda spark, sf: w.w1(spark, sf, "symmetric"))
query("sym_high_sel", _HIGH)(lambda spark, sf: w.w2(spark, sf, "symmetric"))
query("full_cross_layout", _LOW)(lambda spark, sf: w.w1(spark, sf, "full_cross_layout", parts=(6, 3)))
_ORD = "t.b, c, d, l_quantity, o_custkey, o_orderpriority"
for _how, _by in (("inner", "pair"), ("left", "left"), ("right", "right"), ("full", "component"), ("left_semi", "left"), ("left_anti", "left"), ("right_semi", "right"), ("right_anti", "right")):
    if "_" in _how:
        _sql = _sides(_how, _TO, _SO, "l.a = p.a AND l.b = p.b")
    else:
        _sql = f"SELECT coalesce(t.a, s.a) AS a, coalesce(t.b, s.b) AS b, c, d, l_quantity, o_custkey, o_orderpriority FROM {_TO} t {_how.upper()} JOIN {_SO} s ON t.a = s.a AND t.b = s.b"
    query(f"pcg_orders_{_how}", _sql)(lambda spark, sf, h=_how, b=_by: w.w1b(spark, sf, h, b))
_INNER_ORD = f"SELECT t.a, t.b, c, d, l_quantity, o_custkey, o_orderpriority FROM {_TO} t JOIN {_SO} s ON t.a = s.a AND t.b = s.b"
query("pcg_catalyst", _INNER_ORD)(lambda spark, sf: w.w1b(spark, sf, "inner", "left", engine="catalyst"))
query("layout_align_join", _INNER_ORD)(lambda spark, sf: w.w1c(spark, sf))


def _topology(name: str, kind: str, how: str = "inner", k: float = 1):
    word = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}[how]
    sql = f"SELECT coalesce(t.a, s.a) AS a, coalesce(t.b, s.b) AS b, c, d, l_quantity, o_custkey, o_orderpriority FROM {_TO} t {word} {_SO} s ON t.a = s.a AND t.b = s.b"
    query(name, sql)(lambda spark, sf: topology.execute(kind, *w.order_lines(spark, sf), ["a", "b"], how, k))


_topology("serial_join", "serial")
_topology("bcast_right", "broadcast_right", "left")
_topology("bcast_left", "broadcast_left", "right")
_topology("sym_pairwise", "symmetric", "full")
_topology("sym_partial_merge", "symmetric", "full", 0.5)
_topology("sym_partial_repartition", "symmetric", "full", 4)


for _k, _name in ((0.5, "hashed_partial_merge"), (3, "hashed_partial_repartition")):
    for _how in ("inner", "full"):
        query(f"{_name}_{_how}", f"SELECT coalesce(t.b, s.b) AS b, c, d, l_quantity, o_custkey, o_orderpriority FROM {_TO} t {_how.upper()} JOIN {_SO} s ON t.b = s.b")(
            lambda spark, sf, h=_how, k=_k: w.hashed_orders(spark, sf, h, k)
        )
query("full_cross_layout_groups", _LOW)(lambda spark, sf: w.w1(spark, sf, "full_cross_layout", parts=(6, 5), k=2))


@query("full_cross_groups", f"SELECT coalesce(t.a, s.a) AS a, t.b, c, d, l_quantity, o_custkey, o_orderpriority FROM {_TO} t JOIN {_SO} s ON t.a = s.a AND t.b = s.b")
def full_cross_groups(spark, sf):
    return topology.execute("full_cross", *w.order_lines(spark, sf), ["a", "b"], "inner", 3, n=4)


@query("pcg_graph_by_manifests", _INNER_ORD)
def graph_by_manifests(spark, sf):
    lines, orders = w.order_lines(spark, sf)
    t, s = w.layout.write_range(lines, ["a", "b", "c", "d"], 5), w.layout.write_range(orders, ["a", "b"], 7)
    return w.pcg.join(t, s, ["a", "b"], "inner", "left", "merge", graph="table")


@query("pcg_no_prefix", _INNER_ORD)
def no_prefix(spark, sf):
    """Range columns that the join does not equate prune nothing: every pair is a node."""
    lines, orders = w.order_lines(spark, sf)
    t, s = w.layout.write_range(lines, ["c", "d"], 3), w.layout.write_range(orders, ["o_custkey"], 2)
    return w.pcg.join(t, s, ["a", "b"], "inner", "left")


@query("cross_join", "SELECT n_nationkey, n_name, r_regionkey, r_name FROM nation CROSS JOIN region")
def cross_join(spark, sf):
    return topology.execute("full_cross", table(spark, sf, "nation").select("n_nationkey", "n_name"), table(spark, sf, "region").select("r_regionkey", "r_name"), how="cross")


@query("natural_join", "SELECT vec_id AS doc_id, label, text FROM embeddings JOIN documents ON vec_id = doc_id")
def natural_join(spark, sf):
    vectors = table(spark, sf, "embeddings").select(F.col("vec_id").alias("doc_id"), "label")
    return skew_join(vectors, table(spark, sf, "documents").select("doc_id", "text"), None, "natural", "f", threshold=500)


@query("full_cross", f"SELECT s_suppkey, s_name, s_nationkey, n_nationkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def full_cross(spark, sf):
    return topology.execute("full_cross", table(spark, sf, "supplier").select("s_suppkey", "s_name", "s_nationkey"), table(spark, sf, "nation").select("n_nationkey", "n_name"), [("s_nationkey", "n_nationkey")])


# -- reducers, exchanges, user-defined operators ------------------------------------------

_REDUCED = "SELECT l.* FROM (SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem) l WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT')"


def _reduced_inputs(spark, sf):
    urgent = table(spark, sf, "orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey"), urgent


@query("semi_join_reduction", _REDUCED)
def semi(spark, sf):
    return reduce.semi_join(*_reduced_inputs(spark, sf), [("l_orderkey", "o_orderkey")])


@query("bloom_reduced_join", _REDUCED)
def bloom(spark, sf):
    lines, orders = _reduced_inputs(spark, sf)
    return reduce.bloom(lines, orders, [("l_orderkey", "o_orderkey")]).join(orders, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")


@query("exchange_replicate", "SELECT n_nationkey, n_name, CAST(i AS INTEGER) AS copy FROM nation, range(3) t(i)")
def replicate(spark, sf):
    return exchange.replicate(table(spark, sf, "nation").select("n_nationkey", "n_name"), 3, "copy")


@query("udo_skew_partitioner", _sides("inner", _EVENTS, _PEOPLE, _SAME))
def combiner(spark, sf):
    """Both sides through the partitioner as a user-defined combiner, then one join on key and task."""
    events, people = w.celebrity_events(spark, sf), _people(spark, sf)
    hot = detect.hot_keys(events, people, EVENT, n=4, threshold=500, dop_rule="full")
    l = udo.skew_partitioner(events, hot, ["user_key"], "L", 4)
    r = udo.skew_partitioner(people.withColumnRenamed("c_custkey", "user_key"), hot, ["user_key"], "R", 4)
    return l.join(r, ["user_key", "_p"]).select("event_id", "user_key", "event_type", F.col("user_key").alias("c_custkey"), "c_name")


@query("udo_extract_output", "SELECT region AS name, CAST(length(region) AS BIGINT) AS size FROM (SELECT r_name AS region FROM region)")
def extract_output(spark, sf):
    """Rows written by the outputter as raw lines, read back by the extractor."""
    import pyarrow as pa
    import pyarrow.compute as pc

    def fn(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.utf8_length(b.column(0)).cast(pa.int64())], names=["name", "size"])

    path = scratch(spark, "lines")
    udo.output(table(spark, sf, "region").select("r_name"), path, "text")
    return udo.extract(spark, path, fn, "name string, size bigint")


@query("udo_process", "SELECT doc_id, CAST(len(string_split(text, ' ')) AS BIGINT) AS n_words FROM documents WHERE text IS NOT NULL")
def process(spark, sf):
    import pyarrow as pa
    import pyarrow.compute as pc

    def fn(batches):
        for b in batches:
            b = b.filter(pc.is_valid(b.column(1)))
            yield pa.RecordBatch.from_arrays([b.column(0), pc.add(pc.count_substring(b.column(1), " "), 1).cast(pa.int64())], names=["doc_id", "n_words"])

    return udo.process(table(spark, sf, "documents").select("doc_id", "text"), fn, "doc_id bigint, n_words bigint")


@query("udo_reduce", "SELECT conv_id, count(*) AS turns, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY conv_id")
def reduce_turns(spark, sf):
    def fn(g):
        g = g.sort_values("turn")
        return g.groupby("conv_id").agg(turns=("turn", "size"), roles=("role", lambda r: ">".join(r))).reset_index()

    return udo.reduce(table(spark, sf, "conversations").select("conv_id", "turn", "role"), ["conv_id"], fn, "conv_id bigint, turns bigint, roles string")


@query("udo_combine", "SELECT o_custkey AS k, count(*) AS orders, (SELECT count(*) FROM events WHERE user_id = o_custkey) AS events FROM orders GROUP BY o_custkey")
def combine(spark, sf):
    import pandas as pd

    def fn(a, b):
        return pd.DataFrame({"k": [a.k.iloc[0]], "orders": [len(a)], "events": [len(b)]}) if len(a) else pd.DataFrame({"k": [], "orders": [], "events": []})

    orders = table(spark, sf, "orders").select(F.col("o_custkey").alias("k"))
    events = table(spark, sf, "events").select(F.col("user_id").alias("k"))
    return udo.combine(orders, events, ["k"], fn, "k bigint, orders bigint, events bigint")


@query("stream_hot_windows", """SELECT time_bucket(INTERVAL '1 day', ts) AS day, user_id, count(*) AS m FROM (
SELECT ts, CASE WHEN event_id%10<6 THEN 7 ELSE user_id END AS user_id FROM events) GROUP BY ALL HAVING count(*) > 3""")
def windows(spark, sf):
    from ..streaming import enrich

    events = table(spark, sf, "events").select("ts", d.hot_user().alias("user_id"))
    return enrich.hot_keys(events, ["user_id"], window="1 day", threshold=3).select(F.col("window.start").alias("day"), "user_id", "m")


@query("stream_enrich_batch", f"SELECT event_id, user_key, c_custkey, c_name FROM (SELECT event_id, {d.HOT_USER} AS user_key FROM events) LEFT JOIN customer ON user_key = c_custkey")
def enrich_batch(spark, sf):
    from ..streaming import enrich

    events = table(spark, sf, "events").select("event_id", d.hot_user().alias("user_key"))
    hot = detect.exact(events, ["user_key"], 500).select("user_key")
    return enrich.enrich(events, table(spark, sf, "customer").select("c_custkey", "c_name"), [("user_key", "c_custkey")], hot, "left", 8)


from . import checks  # noqa: E402, F401  the tables that state rules and measures; they register themselves here
