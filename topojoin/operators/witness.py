"""Witness rows: a preserved row that is copied to several tasks must find a partner in each."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..keys import OUTER


def needed(how: str, source: str) -> bool:
    """True if keys hot on ``source`` have their copied rows on a preserved side."""
    return ("R" if source == "L" else "L") in OUTER.get(how, set())


def _cells(hot: DataFrame, keys: list[str], n: int, rotate: bool, grid: bool) -> DataFrame:
    start = F.pmod(F.hash(*keys), F.lit(n)) if rotate else F.lit(0)
    size = F.when((F.col("p") > 1) & (F.col("q") > 1), F.col("p") * F.col("q")).otherwise(F.col("dop")) if grid else F.col("dop")
    return hot.select(*keys, F.explode(F.sequence(F.lit(0), size.cast("int") - 1)).alias("_i"), start.alias("_s")).select(
        *keys, F.pmod(F.col("_s") + F.col("_i"), F.lit(n)).cast("int").alias("_p")
    )


def add(
    rows: DataFrame, hot: DataFrame, keys: list[str], n: int, flag: str, mode: str = "always", rotate: bool = True, grid: bool = False,
    input_parts: int | None = None,
) -> DataFrame:
    """Dealt rows of the hot side with one witness for each of the key's tasks.

    ``always`` adds them all; ``verified`` leaves out tasks that have a row of the
    key; ``threshold`` leaves out keys with so many rows that round-robin dealing
    would likely cover every task (an ablation: that is no guarantee); ``never``
    adds none.
    """
    marked = rows.withColumn(flag, F.lit(False))
    if mode == "never":
        return marked
    if mode == "threshold":
        hot = hot.where(F.col("m") < F.lit(input_parts or n) * F.lit(n) / 2)
    extra = _cells(hot, keys, n, rotate, grid)  # no cell twice: a key takes at most n tasks
    if mode == "verified":
        extra = extra.join(rows.select(*keys, "_p").distinct(), [*keys, "_p"], "left_anti")
    elif mode not in ("always", "threshold"):
        raise ValueError(f"unknown witness mode {mode!r}")
    blank = [F.lit(None).cast(f.dataType).alias(f.name) for f in rows.schema if f.name not in (*keys, "_p")]
    return marked.unionByName(extra.select(*keys, "_p", *blank, F.lit(True).alias(flag)))


def strip(joined: DataFrame) -> DataFrame:
    """Results that no witness took part in."""
    for flag in ("_wl", "_wr"):
        if flag in joined.columns:
            joined = joined.where(~F.coalesce(F.col(flag), F.lit(False))).drop(flag)
    return joined
