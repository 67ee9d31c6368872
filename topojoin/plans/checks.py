"""Rules, costs and measures as small tables, each with the SQL that states it independently."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..operators import costs, detect, exchange
from ..operators.skew import PROPERTIES, is_applicable
from ..session import table
from . import advisor, metrics, pcg, topology, workloads as w
from .catalog import _EVENTS, _LINES, _PARTS, EVENT, _people, query

GRID_M, GRID_N, GRID_K = (1, 3, 999, 1000, 2001, 50_000), (1, 40, 1000), (2, 5, 64)
MODEL = costs.CostModel()
CJ, CR, CX = MODEL.cj, MODEL.cr, MODEL.cx
_GRID = "range_m(m) AS (VALUES {}), range_n(n) AS (VALUES {}), range_k(k) AS (VALUES {})".format(
    *(", ".join(f"({x})" for x in v) for v in (GRID_M, GRID_N, GRID_K))
)
JOINS = ("inner", "left", "right", "full", "left_semi", "left_anti", "right_semi", "right_anti", "cross")
VARIANT_JOINS = ("inner", "left", "right", "full")


def _values(rows, names: str) -> str:
    lit = lambda v: "NULL" if v is None else f"'{v}'" if isinstance(v, str) else str(v).upper() if isinstance(v, bool) else str(v)
    return f"(VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS v({names})"


# -- cost model -----------------------------------------------------------------------------

@query("cost_benefit", f"""WITH {_GRID} SELECT CAST(m AS BIGINT) AS m, CAST(n AS BIGINT) AS n, CAST(k AS BIGINT) AS k,
  m * n * {CJ} > greatest(m * {CX}, n * k * {CR}) + m * n * {CJ} / k AS beneficial,
  m > k * k / (k - 1.0) * {CR} / {CJ} AS over_m, n > k / (k - 1.0) * {CX} / {CJ} AS over_n,
  CASE WHEN m * {CX} <= n * k * {CR} THEN m > k * k / (k - 1.0) * {CR} / {CJ} ELSE n > k / (k - 1.0) * {CX} / {CJ} END AS over_both
FROM range_m, range_n, range_k""")
def benefit(spark, sf):
    rows = [
        (m, n, k, MODEL.beneficial(m, n, k), m > MODEL.min_m(k), n > MODEL.min_n(k), MODEL.is_hot(m, n, k, "both")) for m in GRID_M for n in GRID_N for k in GRID_K
    ]
    return spark.createDataFrame(rows, "m long, n long, k long, beneficial boolean, over_m boolean, over_n boolean, over_both boolean")


_DOP = f"""SELECT hot_part, m, CAST(greatest(1, least(m // 500, 64)) AS INTEGER) AS paper, 64 AS whole,
  coalesce((SELECT CAST(max(k) AS INTEGER) FROM range(2, 65) r(k) WHERE k * k / (k - 1.0) < m / 500.0), 0) AS break_even,
  (SELECT CAST(min(k) AS INTEGER) FROM range(1, 65) r(k) WHERE greatest(m * {CX}, 1 * k * {CR}) + m * {CJ} / k <=
    (SELECT min(greatest(m * {CX}, 1 * j * {CR}) + m * {CJ} / j) FROM range(1, 65) q(j))) AS least_latency,
  m > 4 * 500 AS worth_it FROM (SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY hot_part HAVING count(*) > 1000)"""


@query("cost_dop_table", _DOP)
def dop_table(spark, sf):
    """The rules of parallelism over the real frequencies, one partner row each; the best latency by trying every k."""
    hot = detect.exact(w.hot_lines(spark, sf), ["hot_part"], 1000)
    m, one = F.col("m"), F.lit(1)
    model = MODEL
    tries = F.transform(F.sequence(F.lit(1), F.lit(64)), lambda k: F.struct((F.greatest(m * CX, k * CR) + m * CJ / k).alias("cost"), k.alias("k")))
    return hot.select(
        "hot_part", "m", costs.dop_column(model, m, one, 64).alias("paper"), costs.dop_column(model, m, one, 64, "full").alias("whole"),
        costs.dop_column(model, m, one, 64, "break_even").alias("break_even"), F.array_min(tries)["k"].alias("least_latency"),
        costs.hot_column(model, m, one).alias("worth_it"),
    )


@query("cost_topologies", """WITH c AS (SELECT * FROM (VALUES (1000000, 60000, 16, 6, 0.05, 1090000, 90000), (1000000, 900000, 4, 4, 1.0, 2500000, 1500000)) v(t, s, tp, sp, sel, node, inn))
SELECT algorithm, CAST(t AS BIGINT) AS t, kind, round(CASE kind
  WHEN 'symmetric' THEN 2 * sel * (t + s) + 1.2 * (t + s) + CASE algorithm WHEN 'merge' THEN 0.5 * sel * (t + s) ELSE 0.3 * s END
  WHEN 'partial_cross' THEN 1.2 * node + CASE algorithm WHEN 'merge' THEN 0 ELSE 0.3 * inn END
  WHEN 'broadcast_right' THEN t + s * tp + 0.2 * (t + s) + CASE algorithm WHEN 'merge' THEN 0.5 * (t + s * tp) ELSE 0.3 * s * tp END
  WHEN 'broadcast_left' THEN s + t * sp + 0.2 * (t + s) + CASE algorithm WHEN 'merge' THEN 0.5 * (s + t * sp) ELSE 0.3 * t * sp END
  WHEN 'full_cross' THEN t * sp + s * tp + 0.2 * (t + s) + CASE algorithm WHEN 'merge' THEN 0.5 * (t * sp + s * tp) ELSE 0.3 * s * tp END
  ELSE t * sel + s * least(1.0, 2 * sel) + t END)::BIGINT AS cost
FROM c, (VALUES ('merge'), ('hash')) a(algorithm), (VALUES ('symmetric'), ('partial_cross'), ('broadcast_right'), ('broadcast_left'), ('full_cross'), ('index')) k(kind)""")
def topology_costs(spark, sf):
    cases = [(1_000_000, 60_000, 16, 6, 1_090_000, 0.05, 90_000), (1_000_000, 900_000, 4, 4, 2_500_000, 1.0, 1_500_000)]
    rows = [
        (a, c[0], kind, round(v)) for a in ("merge", "hash") for c in cases
        for kind, v in advisor.topology_costs(*c[:6], algorithm=a, node_inner=c[6]).items()
    ]
    return spark.createDataFrame(rows, "algorithm string, t long, kind string, cost long")


@query("cost_rows_moved", """SELECT plan, CAST(moved AS BIGINT) AS moved, CAST(input AS BIGINT) AS input, CAST(output AS BIGINT) AS output FROM (
SELECT 'pairwise' AS plan, 1000 + 30 AS moved, 1030 AS input, 30000 AS output UNION ALL SELECT 'b', 30 * 8, 1000 // 4 + 30, 1000 // 4 * 30
UNION ALL SELECT 'f', 1000 + 30 * 8, 125 + 30, 125 * 30 UNION ALL SELECT 'h', 1000 + 30 * 8, 125 + 30, 125 * 30
UNION ALL SELECT 'grid', 1000 * 2 + 30 * 4, 250 + 15, 30000 // 8)""")
def rows_moved(spark, sf):
    got = {p: advisor.rows_moved(p, 1000, 30, 8, 8, 4, 2, 0.25) for p in ("pairwise", "b", "f", "h", "grid")}
    return spark.createDataFrame([(p, v["moved"], v["input"], v["output"]) for p, v in got.items()], "plan string, moved long, input long, output long")


# -- legality, applicability, properties ------------------------------------------------------

@query("legality", f"""SELECT kind, how, CASE
  WHEN how = 'cross' THEN kind IN ('serial', 'broadcast_left', 'broadcast_right', 'full_cross')
  WHEN how = 'inner' OR kind IN ('serial', 'symmetric', 'component') THEN TRUE
  WHEN kind IN ('broadcast_right', 'left') THEN how IN ('left', 'left_semi', 'left_anti')
  WHEN kind IN ('broadcast_left', 'right') THEN how IN ('right', 'right_semi', 'right_anti') ELSE FALSE END
  AND NOT (how = 'cross' AND kind IN ('symmetric', 'component')) AS legal
FROM {_values([(k,) for k in topology.LEGAL], 'kind')}, (SELECT * FROM {_values([(h,) for h in JOINS], 'how')}) h""")
def legality(spark, sf):
    return spark.createDataFrame([(k, h, topology.is_legal(k, h)) for k in topology.LEGAL for h in JOINS], "kind string, how string, legal boolean")


@query("applicability", f"""SELECT variant, how, source, variant <> 'b' OR how = 'inner' OR (how = 'left' AND source = 'L') OR (how = 'right' AND source = 'R') AS legal
FROM (VALUES ('b'), ('f'), ('h')) v(variant), (VALUES {', '.join(f"('{h}')" for h in VARIANT_JOINS)}) h(how), (VALUES ('L'), ('R')) s(source)""")
def applicability(spark, sf):
    rows = [(v, h, s, is_applicable(v, h, s)) for v in "bfh" for h in VARIANT_JOINS for s in "LR"]
    return spark.createDataFrame(rows, "variant string, how string, source string, legal boolean")


@query("variant_properties", f"""SELECT * FROM {_values([
    ('b', 'if needed', False, False, 'broadcast', 'separate', 'yes', 'low', 'low', 'high'),
    ('f', 'always', True, True, 'partial replication', 'same join', 'no', 'high', 'high', 'low'),
    ('h', 'if needed', True, True, 'partial replication', 'separate', 'cold part', 'moderate', 'high', 'moderate'),
], 'variant, cold, hot, partitioner, partners, cold_keys, keeps, overhead, robustness, operators')}""")
def properties(spark, sf):
    names = ("repartition_cold", "repartition_hot", "partitioner", "partners", "cold_keys", "keeps_partitioning", "overhead", "robustness", "operators")
    rows = [(v, *(p[c] for c in names)) for v, p in PROPERTIES.items()]
    return spark.createDataFrame(rows, "variant string, cold string, hot boolean, partitioner boolean, partners string, cold_keys string, keeps string, overhead string, robustness string, operators string")


_CASES = {  # (fragments of T, of S, range columns of S, sort columns of S)
    "one and one": (1, 1, ("a",), ("a", "b")), "one and many": (1, 4, ("a", "b"), ("a", "b")), "many and one": (4, 1, ("a",), ("a", "b")),
    "many, keyed": (4, 3, ("a", "b"), ("b",)), "many, seek": (4, 3, ("a", "b"), ("a", "b")), "many, other": (4, 3, ("z",), ("z",)),
}


@query("topology_options", f"""SELECT * FROM {_values([
    ('one and one', 'serial', '1'), ('one and one', 'broadcast_left', '|S|'), ('one and one', 'full_cross', '|T|*|S|'), ('one and one', 'partial_cross', 'nodes'),
    ('one and many', 'broadcast_left', '|S|'), ('one and many', 'full_cross', '|T|*|S|'), ('one and many', 'partial_cross', 'nodes'),
    ('many and one', 'broadcast_right', '|T|'), ('many and one', 'serial', '|T|*k'), ('many and one', 'full_cross', '|T|*|S|'), ('many and one', 'partial_cross', 'nodes'),
    ('many, keyed', 'symmetric', '|S|'), ('many, keyed', 'symmetric', '|S|*k'), ('many, keyed', 'symmetric', '|S|*k'), ('many, keyed', 'serial', '|T|*k'),
    ('many, keyed', 'full_cross', '|T|*|S|'), ('many, keyed', 'partial_cross', 'nodes'),
    ('many, seek', 'symmetric', '|S|'), ('many, seek', 'symmetric', '|S|*k'), ('many, seek', 'symmetric', '|S|*k'), ('many, seek', 'full_cross', '|T|*k'),
    ('many, seek', 'serial', '|T|*k'), ('many, seek', 'full_cross', '|T|*|S|'), ('many, seek', 'partial_cross', 'nodes'),
    ('many, other', 'serial', '|T|*k'), ('many, other', 'full_cross', '|T|*|S|'),
], 'layouts, kind, dop')}""")
def topology_options(spark, sf):
    frag = lambda n: [w.layout.Fragment(i, "", 1, 1, (i,), (i,)) for i in range(n)]
    rows = []
    for name, (tn, sn, ranged, ordered) in _CASES.items():
        t, s = w.layout.Layout(None, ("a", "b"), ("a", "b"), frag(tn)), w.layout.Layout(None, ranged, ordered, frag(sn))
        rows += [(name, o.kind, o.dop) for o in topology.options(t, s, ["a", "b"], "inner")]
    return spark.createDataFrame(rows, "layouts string, kind string, dop string")


@query("variant_choice", f"""SELECT * FROM {_values([
    ('few partners', 'b'), ('many partners, half hot', 'f'), ('many partners, few hot', 'h'), ('hot side lies by key', 'h'), ('full outer, few hot', 'h'), ('full outer, half hot', 'f'),
    ('no hot key', 'none'), ('list too long', 'f'),
], 'situation, variant')}""")
def variant_choice(spark, sf):
    few, many = [(0, "L", 8, 5000, 3, 5000, 3)], [(0, "L", 8, 5000, 3_000_000, 5000, 3_000_000)]
    choose = advisor.choose_variant
    got = {
        "few partners": choose("inner", few, 1, 10_000), "many partners, half hot": choose("inner", many, 1, 10_000),
        "many partners, few hot": choose("inner", many, 1, 1_000_000), "hot side lies by key": choose("inner", few, 1, 1_000_000, keyed_sides=(True, False)),
        "full outer, few hot": choose("full", few, 1, 1_000_000), "full outer, half hot": choose("full", few, 1, 10_000),
        "no hot key": choose("inner", [], 1), "list too long": choose("inner", None, 1),
    }
    return spark.createDataFrame([(k, v.variant) for k, v in got.items()], "situation string, variant string")


# -- graphs ------------------------------------------------------------------------------------

def _overlaps(name: str) -> str:
    t, s = ([(i, *b) for i, b in enumerate(x)] for x in w.GRAPHS[name])
    return f"SELECT CAST(t.i AS INTEGER) AS t, CAST(s.i AS INTEGER) AS s FROM (SELECT * FROM {_values(t, 'i, lo, hi')}) t, (SELECT * FROM {_values(s, 'i, lo, hi')}) s WHERE t.lo <= s.hi AND s.lo <= t.hi"


for _name in w.GRAPHS:
    query(f"graph_{_name}", _overlaps(_name))(lambda spark, sf, g=_name: spark.createDataFrame(pcg.prune(*w.w7_manifests(g), ["k"]), "t int, s int"))


@query("graph_join_of_manifests", _overlaps("asymmetric"))
def manifests(spark, sf):
    t, s = (spark.createDataFrame([(f.part_id, f.path, f.lo, f.hi) for f in x.fragments], "part_id int, path string, lo struct<k:int>, hi struct<k:int>") for x in w.w7_manifests("asymmetric"))
    return pcg.graph_table(t, s, ["k"], ["k"], borders=4).select(F.col("t_part").alias("t"), F.col("s_part").alias("s"))


@query("graph_pruned", f"""SELECT t, s FROM ({_overlaps('prefix')}) WHERE t <> 2 AND NOT (t = 1 AND s = 3)
  AND t IN (SELECT i FROM (SELECT * FROM {_values([(i, *b) for i, b in enumerate(w.GRAPHS['prefix'][0])], 'i, lo, hi')}) x WHERE lo < 35)""")
def pruned(spark, sf):
    """Declared constraints (all pairs of T 2, one pair of T 1) and a predicate on the range column."""
    from dataclasses import replace

    t, s = w.w7_manifests("prefix")
    t = replace(t, constraints={"never": [[2, j] for j in range(7)] + [[1, 3]]})
    return spark.createDataFrame(pcg.prune(t, s, ["k"], t_predicate=[("k", "<", 35)]), "t int, s int")


# -- movement ----------------------------------------------------------------------------------

def _moved(spark, sf) -> DataFrame:
    return table(spark, sf, "lineitem").select("l_returnflag", "l_orderkey")


def _task():
    return F.spark_partition_id().alias("task")


@query("exchange_hash", "SELECT count(DISTINCT l_orderkey) AS keys, CAST(1 AS BIGINT) AS most_tasks_of_a_key, count(*) AS n FROM lineitem")
def by_hash(spark, sf):
    per = exchange.partition(_moved(spark, sf), "hash", ["l_orderkey"], 8).select("l_orderkey", _task()).groupBy("l_orderkey").agg(F.countDistinct("task").alias("t"), F.count("*").alias("n"))
    return per.agg(F.count("*").alias("keys"), F.max("t").alias("most_tasks_of_a_key"), F.sum("n").alias("n"))


@query("exchange_range", "SELECT count(*) AS n, CAST(0 AS BIGINT) AS overlaps FROM lineitem")
def by_range(spark, sf):
    per = exchange.partition(_moved(spark, sf), "range", ["l_orderkey"], 8).select("l_orderkey", _task()).groupBy("task").agg(
        F.min("l_orderkey").alias("lo"), F.max("l_orderkey").alias("hi"), F.count("*").alias("n")
    )
    last = F.lag("hi").over(Window.partitionBy(F.lit(1)).orderBy("task"))  # one row for each of 8 tasks
    return per.withColumn("over", (F.col("lo") <= last).cast("long")).agg(F.sum("n").alias("n"), F.coalesce(F.sum("over"), F.lit(0)).alias("overlaps"))


@query("exchange_random", "SELECT count(*) AS n, CAST(8 AS BIGINT) AS tasks, TRUE AS even FROM lineitem")
def by_chance(spark, sf):
    per = exchange.partition(table(spark, sf, "lineitem"), "random", None, 8).select(_task()).groupBy("task").agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("n"), F.count("*").alias("tasks"), (F.max("n") < 1.2 * F.avg("n")).alias("even"))


@query("exchange_custom", "SELECT CAST(l_orderkey % 8 AS INTEGER) AS task, count(*) AS n, min(l_orderkey) AS least FROM lineitem GROUP BY 1")
def by_rule(spark, sf):
    return exchange.partition(_moved(spark, sf), "custom", n=8, custom=F.col("l_orderkey")).select("l_orderkey", _task()).groupBy("task").agg(F.count("*").alias("n"), F.min("l_orderkey").alias("least"))


@query("exchange_merged", "SELECT how, count(*) AS n, CAST(tasks AS BIGINT) AS tasks FROM lineitem, (VALUES ('initial', 6), ('full', 1), ('partial', 3)) v(how, tasks) GROUP BY how, tasks")
def merged(spark, sf):
    wide = exchange.initial(_moved(spark, sf), 6)
    out = None
    for how, df in (("initial", wide), ("full", exchange.full_merge(wide)), ("partial", exchange.partial_merge(wide, 3))):
        row = df.select(_task()).agg(F.count("*").alias("n"), F.countDistinct("task").alias("tasks")).select(F.lit(how).alias("how"), "n", "tasks")
        out = row if out is None else out.unionByName(row)
    return out


@query("exchange_partial_repartition", "SELECT count(*) AS n, CAST(0 AS BIGINT) AS astray, CAST(8 AS BIGINT) AS tasks FROM lineitem")
def partial_repartition(spark, sf):
    """Every row of one of four partitions lands in one of that partition's two tasks."""
    four = exchange.partition(_moved(spark, sf), "custom", n=4, custom=F.col("l_orderkey")).withColumn("home", F.col("l_orderkey") % 4)
    split = exchange.partial_repartition(four, 2, ["l_orderkey"]).select("home", _task())
    return split.agg(F.count("*").alias("n"), F.sum((F.floor(F.col("task") / 2) != F.col("home")).cast("long")).alias("astray"), F.countDistinct("task").alias("tasks"))


@query("exchange_distribute", "SELECT count(*) AS n, CAST(4 AS BIGINT) AS shards, TRUE AS even FROM lineitem")
def distribute(spark, sf):
    per = exchange.distribute(table(spark, sf, "lineitem"), 4, "shard").groupBy("shard").agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("n"), F.count("*").alias("shards"), (F.max("n") < 1.2 * F.avg("n")).alias("even"))


def _disorder(df: DataFrame, keys: int) -> DataFrame:
    """Rows that come after a larger key in their task, and how many tasks the key with most of them has."""
    seen = df.withColumn("task", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id())
    before = F.max("l_orderkey").over(Window.partitionBy("task").orderBy("at").rowsBetween(Window.unboundedPreceding, -1))
    return seen.withColumn("late", (F.col("l_orderkey") < before).cast("long")).agg(F.count("*").alias("n"), (F.coalesce(F.sum("late"), F.lit(0)) == 0).alias("in_order"))


for _scheme, _ordered in (("random", None), ("concat", None), ("sort_merge", True), ("sort_concat", True)):
    if _ordered:
        query(f"merge_{_scheme}", "SELECT count(*) AS n, TRUE AS in_order FROM lineitem")(
            lambda spark, sf, x=_scheme: _disorder(exchange.merge(_moved(spark, sf).orderBy(F.xxhash64("l_orderkey")), x, ["l_orderkey"], 4), 4)
        )
    else:
        query(f"merge_{_scheme}", "SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY l_orderkey")(
            lambda spark, sf, x=_scheme: exchange.merge(_moved(spark, sf), x, ["l_orderkey"], 4).groupBy("l_orderkey").agg(F.count("*").alias("n"))
        )


# -- measures -----------------------------------------------------------------------------------

@query("measure_selectivity", "SELECT count(*) FILTER (WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT')) / count(*) AS share FROM lineitem")
def selectivity(spark, sf):
    urgent = table(spark, sf, "orders").where("o_orderpriority = '1-URGENT'")
    return spark.createDataFrame([(metrics.selectivity(_moved(spark, sf), urgent, [("l_orderkey", "o_orderkey")]),)], "share double")


_HOT = f"""WITH l AS (SELECT user_key AS k, count(*) AS ml FROM {_EVENTS} GROUP BY 1), r AS (SELECT c_custkey AS k, count(*) AS mr FROM customer GROUP BY 1),
h AS (SELECT k, ml, coalesce(mr, 0) AS mr, least(ml // 50, 8) AS dop FROM l LEFT JOIN r USING (k) WHERE ml > {{limit}} AND ml // 50 >= 2)"""
_MODEL = costs.CostModel(1, 50, 25)


@query("measure_replicated", f"{_HOT.format(limit=500)} SELECT CAST(coalesce(sum(mr * (dop - 1)), 0) AS BIGINT) AS replicated_rows, CAST(coalesce(sum(dop), 0) AS BIGINT) AS witness_rows FROM h")
def replicated(spark, sf):
    got = metrics.replicated(w.celebrity_events(spark, sf), _people(spark, sf), EVENT, "full", costs=_MODEL, n=8, threshold=500)
    return spark.createDataFrame([(got["replicated_rows"], got["witness_rows"])], "replicated_rows long, witness_rows long")


@query("measure_detection", f"""WITH t AS (SELECT hot_part, count(*) AS m FROM {_LINES} GROUP BY 1)
SELECT count(*) FILTER (WHERE m > 40 AND m > 60) / count(*) FILTER (WHERE m > 40) AS recall, CAST(1.0 AS DOUBLE) AS precision FROM t""")
def detection(spark, sf):
    lines = w.hot_lines(spark, sf)
    got = metrics.detection_quality(detect.exact(lines, ["hot_part"], 60), detect.exact(lines, ["hot_part"], 40), ["hot_part"])
    return spark.createDataFrame([(got["recall"], got["precision"])], "recall double, precision double")


@query("sweep_thresholds", " UNION ALL ".join(
    f"SELECT * FROM ({_HOT.format(limit=x)} SELECT {x} AS threshold, count(*) AS hot_keys, CAST(coalesce(sum(dop), 0) AS BIGINT) AS shares FROM h)" for x in (10, 100, 500)))
def thresholds(spark, sf):
    """How many keys are hot, and in how many shares, as the threshold grows."""
    out = None
    for x in (10, 100, 500):
        hot = detect.hot_keys(w.celebrity_events(spark, sf), _people(spark, sf), EVENT, _MODEL, 8, threshold=x)
        row = hot.agg(F.lit(x).alias("threshold"), F.count("*").alias("hot_keys"), F.coalesce(F.sum("dop"), F.lit(0)).cast("long").alias("shares"))
        out = row if out is None else out.unionByName(row)
    return out


for _n in (2, 32):
    query(f"sweep_tasks_{_n}", f"SELECT * FROM {_LINES} l JOIN {_PARTS} p ON l.hot_part = p.p_partkey")(
        lambda spark, sf, n=_n: w.w3(spark, sf, "f", n=n, costs=_MODEL)
    )


# -- the running example ---------------------------------------------------------------------------

_RUN = f"""SELECT coalesce(t.b, s.b) AS b, a, c FROM (SELECT CAST(a AS INTEGER) AS a, CAST(b AS INTEGER) AS b FROM {_values(w.RUNNING_T, 'a, b')}) t
{{}} JOIN (SELECT CAST(b AS INTEGER) AS b, CAST(c AS INTEGER) AS c FROM {_values(w.RUNNING_S, 'b, c')}) s ON t.b = s.b"""
for _v in ("b", "f", "h", "grid"):
    for _how in VARIANT_JOINS:
        query(f"running_{_v}_{_how}", _RUN.format(_how))(lambda spark, sf, v=_v, h=_how: w.w6(spark, v, h))


@query("skew_duplicate_list", f"SELECT l.*, p.* FROM {_EVENTS} l LEFT JOIN (SELECT c_custkey, c_name FROM customer) p ON l.user_key = p.c_custkey")
def duplicate_list(spark, sf):
    """A given list that names its keys several times."""
    from ..operators.skew import skew_join

    hot = spark.createDataFrame([(7,), (7,), (8,), (7,)], "user_key bigint")
    return skew_join(w.celebrity_events(spark, sf), _people(spark, sf), EVENT, "left", "f", hot, dop_rule="full")


