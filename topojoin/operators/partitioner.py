"""The skew partitioner: every row gets a target task, or several."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..keys import hashable


def base(keys: list[str], n: int) -> Column:
    """Where Spark's own hash partitioning would send the key."""
    return F.pmod(F.hash(*keys), F.lit(n))


def assign(
    df: DataFrame, hot: DataFrame, side: str, keys: list[str], n: int, shard: str = "row_hash", rotate: bool = True,
    grid: bool = False, broadcast: bool = True, copies: bool = True,
) -> DataFrame:
    """Rows with a target ``_p``.

    Rows of a key that is hot on this side are spread over its ``dop`` tasks, rows
    of a key hot on the other side are copied to each of them, all others go where
    their hash says. Rows with a null key match nothing and are spread. The target
    is a pure function of the row, so a task that runs twice deals alike;
    ``shard="counter"`` (only straight above a scan or a checkpoint) is not.
    ``rotate`` starts the tasks of a key at its hash instead of at task 0. With
    ``grid``, keys with ``p`` and ``q`` over 1 take p x q cells, rows of the left
    side spread over p bands and copied along q, those of the right the other way.
    ``copies=False`` says that no key is hot on the other side, so no row has two targets.
    """
    start = F.pmod(F.hash(*keys), F.lit(n)) if rotate else F.lit(0)
    listed = hot.select(*keys, F.col("source").alias("_src"), F.col("dop").alias("_dop"), *((F.col(c).alias(f"_{c}g") for c in ("p", "q")) if grid else ()))
    tagged = df.withColumn("_row", F.monotonically_increasing_id()) if shard == "counter" else df
    row = F.col("_row") if shard == "counter" else F.xxhash64(*hashable(df), F.lit(41))  # computed where a row is spread
    tagged = tagged.join(F.broadcast(listed) if broadcast else listed, keys, "left")
    nulls = F.lit(False)
    for k in keys:
        nulls = nulls | F.col(k).isNull()
    cold = F.when(nulls, F.pmod(row, F.lit(n))).otherwise(base(keys, n))
    spread = F.pmod(start + F.pmod(row, F.col("_dop")), F.lit(n))
    one = F.when(F.col("_src").isNull(), cold).otherwise(spread).cast("int")
    if not copies and not grid:
        return tagged.select(*df.columns, one.alias("_p"))
    copied = F.transform(F.sequence(F.lit(0), F.col("_dop") - 1), lambda i: F.pmod(start + i, F.lit(n)).cast("int"))
    targets = F.when(F.col("_src") != side, copied).otherwise(F.array(one))
    if grid:
        own, other = ("_pg", "_qg") if side == "L" else ("_qg", "_pg")
        band = F.pmod(row, F.col(own))
        cell = (lambda j: band * F.col("_qg") + j) if side == "L" else (lambda i: i * F.col("_qg") + band)
        cells = F.transform(F.sequence(F.lit(0), F.col(other) - 1), lambda j: F.pmod(start + cell(j), F.lit(n)).cast("int"))
        targets = F.when((F.col("_pg") > 1) & (F.col("_qg") > 1), cells).otherwise(targets)
    return tagged.select(*df.columns, F.explode(targets).alias("_p"))
