"""Finding frequent join keys: exactly, from statistics, from a sample, from a sketch, or as given."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..keys import Sides, present
from ..session import materialise
from .costs import CostModel, dop_column, hot_column

#: Most hot keys that are held on the driver and broadcast; beyond it they stay a table and join by shuffle.
PINNED = 200_000


def exact(df: DataFrame, keys: list[str], threshold: float | None = None, fraction: float | None = None) -> DataFrame:
    """Keys with more rows than an absolute threshold (or, for comparison, a share of all rows)."""
    counts = present(df.select(*keys), keys).groupBy(*keys).agg(F.count("*").alias("m"))
    if fraction is not None:
        total = df.agg(F.count("*").alias("total"))
        return counts.crossJoin(F.broadcast(total)).where(F.col("m") > F.col("total") * fraction).drop("total")
    return counts.where(F.col("m") > threshold)


def sampled(df: DataFrame, keys: list[str], threshold: float, fraction: float = 0.1, seed: int = 7) -> DataFrame:
    """Counts of a sample, scaled up."""
    counts = present(df.select(*keys), keys).sample(False, fraction, seed).groupBy(*keys).agg(F.count("*").alias("m"))
    return counts.withColumn("m", F.round(F.col("m") / fraction).cast("long")).where(F.col("m") > threshold)


def sketch(df: DataFrame, keys: list[str], threshold: float, max_items: int = 4096, verify: bool = True) -> DataFrame:
    """Frequent-items sketch of bounded size; ``verify`` counts its candidates exactly.

    More keys over the threshold than the sketch can list are counted exactly instead.
    """
    name = F.to_json(F.struct(*keys))
    named = present(df.select(*keys), keys).withColumn("_name", name)
    top = min(max_items // 4, 1024)
    listed = named.agg(F.expr(f"approx_top_k(_name, {top}, {max_items})").alias("t")).select(F.explode("t").alias("t")).collect()  # ``top`` at most
    if len(listed) >= top and min(r.t["count"] for r in listed) > threshold:
        return exact(df, keys, threshold)
    found = df.sparkSession.createDataFrame([r.asDict(recursive=True) for r in listed], "t struct<item:string,count:long>")
    found = found.select(F.col("t.item").alias("_name"), F.col("t.count").alias("m")).where(F.col("m") > threshold)
    own = named.join(F.broadcast(found.select("_name")), "_name", "left_semi")  # at most ``top`` names
    counts = own.groupBy(*keys).agg(F.count("*").alias("m"), F.first("_name").alias("_name"))
    if verify:
        return counts.where(F.col("m") > threshold).drop("_name")
    return counts.drop("m").join(F.broadcast(found), "_name").drop("_name")


def from_stats(stats: DataFrame, keys: list[str], threshold: float, count: str = "m") -> DataFrame:
    """Keys of a table of known or estimated counts (a histogram, a manifest, a past run)."""
    return present(stats.select(*keys, F.col(count).cast("long").alias("m")).where(F.col("m") > threshold), keys)


def from_catalog(spark: SparkSession, table: str, key: str, threshold: float) -> DataFrame:
    """Likely hot keys of a numeric column, from the equal-height histogram that the catalog keeps: the table is not read.

    A value that fills whole bins has about their rows. Such a list is a candidate list for ``skew_join``, which counts it.
    """
    rows = spark.sql(f"DESCRIBE EXTENDED {table} `{key}`").collect()  # a line for each statistic and bin
    height, bins = 0.0, {}
    for r in rows:
        if r.info_name == "histogram" and r.info_value and (found := re.search(r"height: ([0-9.eE+-]+)", r.info_value)):
            height = float(found.group(1))
        elif r.info_name and r.info_name.startswith("bin_") and (found := re.search(r"lower_bound: (\S+), upper_bound: (\S+),", r.info_value)):
            lo, hi = map(float, found.groups())
            if lo == hi:
                bins[lo] = bins.get(lo, 0) + 1
    kind = spark.table(table).schema[key].dataType
    found = [(v, round(n * height)) for v, n in bins.items() if n * height > threshold]
    return spark.createDataFrame(found, "k double, m long").select(F.col("k").cast(kind).alias(key), "m")


def counted_candidates(found: DataFrame, df: DataFrame, keys: list[str], threshold: float) -> DataFrame:
    """Candidates of an inexact detector with their true counts, those over the threshold."""
    found, rows = pinned(found.select(*keys).distinct())
    names = found if rows is None else F.broadcast(found)
    return df.select(*keys).join(names, keys, "left_semi").groupBy(*keys).agg(F.count("*").alias("m")).where(F.col("m") > threshold)


DETECTORS = {"exact": exact, "sampled": sampled, "sketch": sketch}


def classify(left_hot: DataFrame, right_hot: DataFrame, keys: list[str]) -> DataFrame:
    """Keys with both frequencies (0 where not hot) and the side that is hot: the larger, left at a tie."""
    both = left_hot.select(*keys, F.col("m").alias("_l")).join(right_hot.select(*keys, F.col("m").alias("_r")), keys, "full")
    both = both.select(*keys, F.coalesce("_l", F.lit(0)).alias("ml"), F.coalesce("_r", F.lit(0)).alias("mr"))
    return both.withColumn("source", F.when(F.col("ml") >= F.col("mr"), "L").otherwise("R"))


def frequencies(s: Sides, among: DataFrame | None = None, small: bool = False) -> DataFrame:
    """Every key with its rows on both sides (ml, mr), or those of a list: one pass over each side, one shuffle of partial counts."""
    l, r = (present(x.select(*s.keys), s.keys) for x in (s.left, s.right))
    if among is not None:
        names = F.broadcast(among.select(*s.keys)) if small else among.select(*s.keys)
        l, r = (x.join(names, s.keys, "left_semi").select(*s.keys) for x in (l, r))
    both = l.select(*s.keys, F.lit(1).alias("_l"), F.lit(0).alias("_r")).union(r.select(*s.keys, F.lit(0).alias("_l"), F.lit(1).alias("_r")))
    return both.groupBy(*s.keys).agg(F.sum("_l").alias("ml"), F.sum("_r").alias("mr"))


def pinned(hot: DataFrame) -> tuple[DataFrame, list | None]:
    """The list on the driver if it is small, so that its size is known before it is broadcast."""
    rows = hot.limit(PINNED + 1).collect()
    if len(rows) > PINNED:
        return hot, None
    return hot.sparkSession.createDataFrame(rows, hot.schema) if rows else hot.limit(0), rows


def hot_keys(
    left: DataFrame, right: DataFrame, on, costs: CostModel | None = None, n: int = 200, mode: str = "exact",
    dop_rule: str = "paper", threshold: float | None = None, rule: str = "m_only", **options,
) -> DataFrame:
    """The hot-key list of a join: keys, source, dop, m (hot side), n (other side)."""
    s = Sides.of(left, right, on)
    table, _ = sides_hot(s, costs or CostModel(), n, mode, dop_rule, threshold, rule, **options)
    names = [x for x, _ in s.pairs]
    return table.select(*(F.col(k).alias(c) for k, c in zip(s.keys, names)), "source", "dop", "m", "n")


def hot_from_counts(
    left: DataFrame, right: DataFrame, on, costs: CostModel | None = None, n: int = 200, dop_rule: str = "paper", threshold: float | None = None, count: str = "m",
) -> DataFrame:
    """The hot-key list of a join from counts of both sides' keys, as ``hot_keys`` gives it: no input is read.

    Such counts can come from a histogram that is kept, and can be carried through joins and
    aggregations, which spares later joins of the same rows their own detection.
    """
    costs = costs or CostModel()
    limit = costs.min_m(2) if threshold is None else threshold
    s = Sides.of(left, right, on)
    at = f"l{s.left_names.index(count)}", f"r{s.right_names.index(count)}"
    l, r = (present(x, s.keys) for x in (s.left, s.right))
    both = l.select(*s.keys, F.col(at[0]).alias("ml"), F.lit(0).alias("mr")).union(r.select(*s.keys, F.lit(0).alias("ml"), F.col(at[1]).alias("mr")))
    counts = both.groupBy(*s.keys).agg(F.sum("ml").alias("ml"), F.sum("mr").alias("mr")).where((F.col("ml") > limit) | (F.col("mr") > limit))
    return _ranked(counts, s.keys, costs, n, dop_rule).select(*(F.col(k).alias(c) for k, (c, _) in zip(s.keys, s.pairs)), "source", "dop", "m", "n")


def _ranked(counts: DataFrame, keys: list[str], costs: CostModel, n: int, dop_rule: str) -> DataFrame:
    """Counted keys with the side that is hot and the tasks that it takes; without those that one task serves best."""
    m, other = F.greatest("ml", "mr"), F.least("ml", "mr")
    return counts.where(m > 0).select(
        *keys, F.when(F.col("ml") >= F.col("mr"), "L").otherwise("R").alias("source"), dop_column(costs, m, other, n, dop_rule).alias("dop"),
        m.alias("m"), other.alias("n"), "ml", "mr",
    ).where("dop >= 2")


def sides_hot(
    s: Sides, costs: CostModel, n: int, mode: str, dop_rule: str, threshold: float | None, rule: str, given: DataFrame | None = None,
    totals: list | None = None, **options,
):
    """As ``hot_keys`` over internal names, with the frequencies ml and mr; also the rows on the driver, if few.

    A key that no row of its hot side has is left out: with the other side copied
    to tasks where no partner waits, its preserved rows would be repeated or lost.
    Exact detection reads each side's keys once; the others find candidates first and
    count those. A given list with columns ml and mr is taken as counted. ``totals``
    receives the rows with a key of either side, in the same job, where all are counted.
    """
    limit = costs.min_m(2) if threshold is None else threshold
    if given is None and mode == "exact":
        counts, chosen = frequencies(s), (F.col("ml") > limit) | (F.col("mr") > limit)
    elif given is not None and {"ml", "mr"} <= set(given.columns):
        counts, chosen = present(given.select(*s.keys, F.col("ml").cast("long").alias("ml"), F.col("mr").cast("long").alias("mr")), s.keys).dropDuplicates(s.keys), F.lit(True)
    else:
        if given is None:
            find = DETECTORS[mode]
            hot = find(s.left, s.keys, limit, **options).select(*s.keys).union(find(s.right, s.keys, limit, **options).select(*s.keys)).distinct()
        else:
            hot = present(given, s.keys).select(*s.keys).distinct()
        hot, rows = pinned(hot)
        if rows is not None and not rows:
            return _empty(hot, s.keys), []
        counts, chosen = frequencies(s, hot, rows is not None), F.lit(True)
    listed = _ranked(counts.where(chosen), s.keys, costs, n, dop_rule)
    if given is None and rule != "m_only":
        listed = listed.where(hot_column(costs, F.col("m"), F.col("n"), rule))
    if totals is not None and given is None and mode == "exact":
        whole = counts.agg(F.sum("ml").alias("ml"), F.sum("mr").alias("mr"))
        kinds = {f.name: f.dataType for f in listed.schema}
        row = whole.select(*(F.col(c) if c in ("ml", "mr") else F.lit(None).cast(kinds[c]).alias(c) for c in listed.columns))
        rows = listed.withColumn("_all", F.lit(False)).unionByName(row.withColumn("_all", F.lit(True))).orderBy(F.desc("_all")).limit(PINNED + 2).collect()
        if rows and rows[0]["_all"]:
            totals += [rows[0].ml or 0, rows[0].mr or 0]
            rows = rows[1:]
        if len(rows) <= PINNED:
            rows = [tuple(r)[:-1] for r in rows]
            return (s.left.sparkSession.createDataFrame(rows, listed.schema), rows) if rows else (_empty(listed, s.keys), [])
    table, rows = pinned(listed)
    if rows is None:
        return materialise(listed, "hot"), None
    return (table, [tuple(r) for r in rows]) if rows else (_empty(listed, s.keys), [])


def _empty(hot: DataFrame, keys: list[str]) -> DataFrame:
    return hot.limit(0).select(
        *keys, F.lit("L").alias("source"), F.lit(1).alias("dop"), *(F.lit(0).cast("long").alias(c) for c in ("m", "n", "ml", "mr"))
    )


def verify_present(hot: DataFrame, left: DataFrame, right: DataFrame, on) -> DataFrame:
    """A given list without the keys that their hot side does not have. Key columns as in ``left``."""
    s = Sides.of(left, right, on)
    names = [x for x, _ in s.pairs]
    named = hot.select(*(F.col(c).alias(k) for c, k in zip(names, s.keys)), *[c for c in hot.columns if c not in names])
    there = named.where("source = 'L'").join(s.left.select(*s.keys), s.keys, "left_semi").unionByName(
        named.where("source = 'R'").join(s.right.select(*s.keys), s.keys, "left_semi")
    )
    return there.select(*(F.col(k).alias(c) for c, k in zip(names, s.keys)), *[c for c in hot.columns if c not in names])
