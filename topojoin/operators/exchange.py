"""Data movement by name: partitioning, merging, replication."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..session import partitions, scan_partitions


def _n(df: DataFrame, n: int | None) -> int:
    return n or partitions(df.sparkSession)


def partition(df: DataFrame, fn: str, keys: list[str] | None = None, n: int | None = None, custom: Column | None = None) -> DataFrame:
    """Partition by hash, range, random, or a custom integer expression."""
    n = _n(df, n)
    if fn == "hash":
        return df.repartition(n, *keys)
    if fn == "range":
        return df.repartitionByRange(n, *keys)
    if fn == "random":  # a function of the row, so that a task that runs twice deals alike
        return df.withColumn("_p", F.pmod(F.xxhash64(*(keys or df.columns)), F.lit(n)).cast("int")).repartitionById(n, F.col("_p")).drop("_p")
    if fn == "custom":
        return df.withColumn("_p", F.pmod(custom, F.lit(n)).cast("int")).repartitionById(n, F.col("_p")).drop("_p")
    raise ValueError(f"unknown partition function {fn!r}")


def initial(df: DataFrame, n: int | None = None) -> DataFrame:
    return df.repartition(_n(df, n))


def repartition(df: DataFrame, keys: list[str], n: int | None = None) -> DataFrame:
    return df.repartition(_n(df, n), *keys)


def full_merge(df: DataFrame) -> DataFrame:
    return df.coalesce(1)


def partial_merge(df: DataFrame, n: int) -> DataFrame:
    """Neighbouring partitions read together, without a shuffle."""
    return df.coalesce(n)


def partial_repartition(df: DataFrame, k: int, keys: list[str] | None = None) -> DataFrame:
    """Each partition as it lies split ``k`` ways by a hash of ``keys`` (all columns without them).

    A task's rows go only to its own k targets, so a partition keeps its neighbours' rows out.
    """
    parts = scan_partitions(df) or _n(df, None)
    here = F.spark_partition_id()
    target = here * k + F.pmod(F.xxhash64(*(keys or df.columns)), F.lit(k))
    return df.withColumn("_p", target.cast("int")).repartitionById(parts * k, F.col("_p")).drop("_p")


def merge(df: DataFrame, scheme: str, keys: list[str], n: int | None = None) -> DataFrame:
    """How a task combines what it fetches: in any order, merged by order, one partition after the other, or both.

    ``concat`` reads partitions together without a shuffle; ``sort_concat`` has ranges in
    order, each sorted, so that the tasks read one after the other are in order as a whole.
    """
    n = _n(df, n)
    if scheme == "random":
        return df.repartition(n, *keys)
    if scheme == "sort_merge":
        return df.repartition(n, *keys).sortWithinPartitions(*keys)
    if scheme == "concat":
        return df.coalesce(n)
    if scheme == "sort_concat":
        return df.repartitionByRange(n, *keys).sortWithinPartitions(*keys)
    raise ValueError(f"unknown merge scheme {scheme!r}")


def replicate(df: DataFrame, k: int, name: str = "_copy") -> DataFrame:
    """Distribution with duplication: k numbered copies."""
    return df.withColumn(name, F.explode(F.sequence(F.lit(0), F.lit(k - 1))))


def distribute(df: DataFrame, k: int, name: str = "_shard") -> DataFrame:
    """Distribution without duplication: one shard number per row."""
    return df.withColumn(name, F.pmod(F.xxhash64(*df.columns), F.lit(k)).cast("int"))
