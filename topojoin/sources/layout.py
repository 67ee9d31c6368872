"""Tables in range-partitioned, sorted fragments, with a manifest of their bounds."""

from __future__ import annotations

import bisect
import json
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.types import StructType

from ..session import scratch

MANIFEST = "_manifest"


def order_key(value) -> tuple:
    """Tuples of bounds in Spark's order: null first, strings by their bytes."""
    return tuple((0,) if v is None else (1, v.encode("utf-8") if isinstance(v, str) else v) for v in value)


@dataclass(frozen=True)
class Fragment:
    part_id: int
    path: str
    rows: int
    bytes: int
    lo: tuple
    hi: tuple
    null_rows: int = 0


@dataclass(frozen=True)
class Layout:
    """A table and what is known of its fragments. ``range_cols`` and ``sort_cols`` are sequences."""

    df: DataFrame
    range_cols: tuple[str, ...]
    sort_cols: tuple[str, ...]
    fragments: list[Fragment] = field(default_factory=list)
    constraints: dict = field(default_factory=dict)

    @property
    def bytes(self) -> int:
        return sum(f.bytes for f in self.fragments)

    @property
    def schema(self) -> StructType:
        return self.df.schema

    def manifest(self) -> DataFrame:
        """One row per fragment: part_id, path, rows, bytes, lo, hi, null_rows."""
        kinds = {f.name: f.dataType.simpleString() for f in self.df.schema}
        bound = "struct<" + ",".join(f"`{c}`:{kinds[c]}" for c in self.range_cols) + ">"
        rows = [(f.part_id, f.path, f.rows, f.bytes, f.lo, f.hi, f.null_rows) for f in self.fragments]
        return self.df.sparkSession.createDataFrame(
            rows, f"part_id int, path string, rows bigint, bytes bigint, lo {bound}, hi {bound}, null_rows bigint"
        )


def write_range(df: DataFrame, cols: list[str], n: int, sort_cols: list[str] | None = None, path: str | None = None, constraints: dict | None = None) -> Layout:
    """Range-partition by ``cols``, sort inside, write, and record the bounds.

    ``constraints`` may declare under ``never`` pairs (own part_id, other part_id) that cannot
    join. Without a path the layout lies in the scratch folder and goes with the process.
    """
    sort_cols = list(sort_cols or cols)
    path = path or scratch(df.sparkSession, "layout")
    df.repartitionByRange(n, *cols).sortWithinPartitions(*sort_cols).write.parquet(path)
    return _described(df.sparkSession, path, cols, sort_cols, constraints or {})


def _described(spark: SparkSession, path: str, cols, sort_cols, constraints: dict, schema: StructType | None = None) -> Layout:
    out = spark.read.parquet(path) if schema is None else spark.read.schema(schema).parquet(path)
    layout = Layout(out, tuple(cols), tuple(sort_cols), _fragments(out, cols), constraints)
    meta = {"range_cols": list(cols), "sort_cols": list(sort_cols), "part_count": len(layout.fragments), "constraints": constraints}
    layout.manifest().withColumn("meta", F.lit(json.dumps(meta))).coalesce(1).write.mode("overwrite").parquet(f"{path}/{MANIFEST}")
    return layout


def _fragments(df: DataFrame, cols) -> list[Fragment]:
    key = F.struct(*cols)
    nulls = F.lit(False)
    for c in cols:
        nulls = nulls | F.col(c).isNull()
    rows = (
        df.select(*cols, F.col("_metadata.file_path").alias("_path"), F.col("_metadata.file_size").alias("_bytes"))
        .groupBy("_path", "_bytes").agg(F.count("*").alias("n"), F.min(key).alias("lo"), F.max(key).alias("hi"), F.sum(nulls.cast("long")).alias("nulls"))
        .collect()
    )
    rows.sort(key=lambda r: (order_key(tuple(r.lo)), order_key(tuple(r.hi)), r._path))
    return [Fragment(i, r._path, r.n, r._bytes, tuple(r.lo), tuple(r.hi), r.nulls) for i, r in enumerate(rows)]


def read(spark: SparkSession, path: str) -> Layout:
    """A layout that was written before, bounds from its manifest."""
    rows = spark.read.parquet(f"{path}/{MANIFEST}").orderBy("part_id").collect()
    if not rows:
        raise ValueError(f"{path} has no fragments")
    meta = json.loads(rows[0].meta)
    frags = [Fragment(r.part_id, r.path, r.rows, r.bytes, tuple(r.lo), tuple(r.hi), r.null_rows) for r in rows]
    return Layout(spark.read.parquet(path), tuple(meta["range_cols"]), tuple(meta["sort_cols"]), frags, meta["constraints"])


def manifest_of(spark: SparkSession, path: str) -> DataFrame:
    """The manifest of a written layout as a table, for graphs of more fragments than a driver should hold."""
    return spark.read.parquet(f"{path}/{MANIFEST}").drop("meta")


def write_hash(df: DataFrame, cols: list[str], n: int, name: str) -> DataFrame:
    """Hash buckets that Spark's own planner knows: joins on ``cols`` need no exchange."""
    df.write.mode("overwrite").bucketBy(n, *cols).sortBy(*cols).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)


def write_buckets(df: DataFrame, cols: list[str], n: int, path: str | None = None) -> Layout:
    """Hash partitions as a layout: one fragment for each bucket that has rows, ``part_id`` its number."""
    path, bucket = path or scratch(df.sparkSession, "buckets"), F.pmod(F.hash(*cols), F.lit(n))
    df.withColumn("_b", bucket).repartitionById(n, F.col("_b")).drop("_b").sortWithinPartitions(*cols).write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    at = F.col("_metadata.file_path").alias("_path"), F.col("_metadata.file_size").alias("_bytes")
    rows = out.select(bucket.alias("_b"), *at).groupBy("_path", "_bytes").agg(F.count("*").alias("n"), F.min("_b").alias("b")).orderBy("b").collect()
    frags = [Fragment(r.b, r._path, r.n, r._bytes, (), ()) for r in rows]
    return Layout(out, tuple(cols), tuple(cols), frags, {"buckets": n})


def located(df: DataFrame, value: Column, borders: list[tuple], kinds: list, name: str) -> DataFrame:
    """``df`` with the number of borders that ``value`` (a struct, null first) reaches: a binary search in a broadcast array.

    ``borders`` are ascending tuples of the types ``kinds``.
    """
    spark = df.sparkSession
    kind = "struct<" + ",".join(f"b{i}:{k.simpleString()}" for i, k in enumerate(kinds)) + ">"
    table = spark.createDataFrame([([tuple(b) for b in borders],)], f"_borders array<{kind}>")
    steps = [1 << i for i in reversed(range(len(borders).bit_length()))]
    own = value.cast(kind)

    def step(at: Column, size: Column) -> Column:
        to = at + size
        reached = F.when(to > len(borders), False).otherwise(F.get("_borders", to - 1) <= F.col("_value"))
        return F.when(reached, to).otherwise(at)

    found = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), step) if steps else F.lit(0)
    return df.withColumn("_value", own).crossJoin(F.broadcast(table)).withColumn(name, found).drop("_value", "_borders")


def align(t: Layout, to: Layout, on, path: str | None = None) -> Layout:
    """``t`` refined to the ranges of ``to``: fragments that span a border are split, the others stay as files.

    ``part_id`` of the result is the number of the range in ``to``; several fragments
    may share one (merged by reading them together).
    """
    from ..plans.topology import aligned_prefix

    width = aligned_prefix(t, to, on)
    if width < 1:
        raise ValueError("the range columns share no prefix that the join equates")
    cols = list(t.range_cols[:width])
    bounds = [f.lo[:width] for f in to.fragments[1:]]
    keys = [order_key(b) for b in bounds]
    of = lambda v: bisect.bisect_right(keys, order_key(v[:width]))
    stay = [replace(f, part_id=of(f.lo)) for f in t.fragments if of(f.lo) == of(f.hi)]
    move = [f for f in t.fragments if of(f.lo) != of(f.hi)]
    if not move:
        return replace(t, fragments=stay)
    spark = t.df.sparkSession
    path = path or scratch(spark, "aligned")
    rows = spark.read.schema(t.schema).parquet(*(f.path for f in move))
    rows = located(rows, F.struct(*cols), bounds, [t.schema[c].dataType for c in cols], "_id")
    rows.repartitionById(len(bounds) + 1, F.col("_id")).drop("_id").sortWithinPartitions(*t.sort_cols).write.parquet(path)
    made = _fragments(spark.read.schema(t.schema).parquet(path), t.range_cols)
    frags = sorted([*stay, *(replace(f, part_id=of(f.lo)) for f in made)], key=lambda f: (f.part_id, order_key(f.lo)))
    whole = spark.read.schema(t.schema).parquet(*(f.path for f in frags))
    return Layout(whole, t.range_cols, t.sort_cols, frags, t.constraints)
