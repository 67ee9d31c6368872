"""Session profiles, table access and the shared scratch folder."""

from __future__ import annotations

import atexit
import re
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.types import BinaryType, BooleanType, DateType, NumericType, StringType, TimestampNTZType, TimestampType

#: Settings of the three kinds of run; all can be changed while a session runs.
PROFILES = {
    "baseline": {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"},
    "adaptive": {"spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true"},
    "bench": {"spark.sql.adaptive.enabled": "true", "spark.sql.autoBroadcastJoinThreshold": "10m"},
}


class profile:
    """``with profile(spark, name):`` runs under a profile and restores what was set before."""

    def __init__(self, spark: SparkSession, name: str, **more: str):
        self.spark, self.wanted = spark, PROFILES[name] | more

    def __enter__(self):
        self.before = {k: self.spark.conf.get(k, None) for k in self.wanted}
        for k, v in self.wanted.items():
            self.spark.conf.set(k, v)
        return self.spark

    def __exit__(self, *exc):
        for k, v in self.before.items():
            self.spark.conf.unset(k) if v is None else self.spark.conf.set(k, v)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, label: str) -> str:
    """A new folder that driver and executors share. Our own only where the session names none and all runs on this machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    path = f"{(named or '/tmp/checkpoints/topojoin').rstrip('/')}/{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


#: Scratch folders written and not yet deleted.
_written: list[tuple[SparkSession, str]] = []


@atexit.register
def release() -> None:
    """Delete all scratch folders of this process; nothing may read them any more."""
    while _written:
        spark, path = _written.pop()
        try:
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)
        except Exception:  # the session is gone: its folders stay for whoever cleans the checkpoint folder
            continue


def materialise(df: DataFrame, label: str, **options) -> DataFrame:
    """Cut the lineage by writing to the shared folder; survives lost executors."""
    path = scratch(df.sparkSession, label)
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


#: Most bytes that are broadcast, and bytes in memory for a byte of a compressed file.
BROADCAST_BYTES, UNPACKED = 512 << 20, 8


def input_bytes(df: DataFrame) -> int | None:
    """Bytes of the files and local rows that a plan reads; None where the planner does not know."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())]
    return sum(sizes) if all(x < 1 << 55 for x in sizes) else None


def surely_fits(df: DataFrame, most: int = BROADCAST_BYTES) -> bool:
    """Is a side that only picks from its files small by their size?"""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    picks = not re.search(r"Join|Generate|Expand|Union", plan) and set(re.findall(r"(\w+)\(", plan)) <= {"cast", "isnotnull", "isnull", "Some"}
    known = input_bytes(df) if picks else None
    return known is not None and known * UNPACKED <= most


def fits_broadcast(df: DataFrame, most: int = BROADCAST_BYTES) -> bool:
    """Is a side small enough for every task? By the files it reads where it only picks from them, else by the bytes of its rows, counted."""
    if surely_fits(df, most):
        return True
    total = df.agg(F.sum(F.length(F.to_json(F.struct(*(F.col(f"`{c}`") for c in df.columns)))).cast("long"))).first()[0] if df.columns else 0
    return (total or 0) <= most


def copy_bytes(spark: SparkSession, most: int = BROADCAST_BYTES) -> int:
    """Most bytes of one copy: ``most``, and no more than a sixth of the memory of the driver, which builds it, or of an executor, which holds it."""
    sc = spark.sparkContext
    heaps = [int(sc._jvm.java.lang.Runtime.getRuntime().maxMemory())]
    if not sc._jsc.sc().isLocal():
        heaps.append(int(sc._jsc.sc().executorMemory()) << 20)
    return min(most, min(heaps) // 6)


def row_bytes(df: DataFrame) -> Column:
    """Bytes of a row in a hash table: 64 around it, a word for every column, and what lies outside the words."""
    flat = (NumericType, BooleanType, DateType, TimestampType, TimestampNTZType)
    size = F.lit(64 + 8 * len(df.columns)).cast("long")
    for f in df.schema:
        c = F.col(f"`{f.name}`")
        if not isinstance(f.dataType, flat):
            size = size + F.coalesce(F.octet_length(c) if isinstance(f.dataType, (StringType, BinaryType)) else F.octet_length(F.to_json(F.struct(c))), F.lit(0))
    return size


def scan_partitions(df: DataFrame) -> int | None:
    """Partitions of a plan without a shuffle (the splits of its files); None where it has one."""
    execution = df._jdf.queryExecution()
    if "Adaptive" in execution.executedPlan().getClass().getSimpleName():
        return None
    return execution.toRdd().getNumPartitions()


def layout_keys(df: DataFrame) -> list[str]:
    """Columns by which a plan's rows already lie hashed: those of the bucketed table that it picks from; none otherwise."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    if leaves.size() != 1 or re.search(r"Join|Aggregate|Repartition|Generate|Window|Sort|Union", plan.toString()):
        return []
    leaf = leaves.apply(0)
    if leaf.getClass().getSimpleName() != "LogicalRelation" or leaf.relation().getClass().getSimpleName() != "HadoopFsRelation":
        return []
    spec = leaf.relation().bucketSpec()
    return spec.get().bucketColumnNames().mkString(",").split(",") if spec.isDefined() else []
