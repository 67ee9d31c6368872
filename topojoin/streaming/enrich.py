"""Skew care around streams: enrichment with a static table, and hot keys per window."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from ..keys import key_pairs
from ..operators import detect


def enrich(stream: DataFrame, dim: DataFrame, on, hot: DataFrame, how: str = "left", salt: int = 16) -> DataFrame:
    """Stream-static join, stateless, with rows of hot keys spread over ``salt`` tasks.

    ``hot`` has the stream's key columns; it is broadcast only if it is a list that the driver
    may hold. Only the stream side may be preserved.
    """
    if how not in ("inner", "left"):
        raise ValueError("a stream can be enriched by an inner or a left join")
    pairs = key_pairs(on)
    listed, rows = detect.pinned(hot.select(*(F.col(x).alias(f"_h{i}") for i, (x, _) in enumerate(pairs))).distinct())
    listed = listed.withColumn("_hot", F.lit(True))
    listed = listed if rows is None else F.broadcast(listed)
    match = lambda cols: [F.col(c) == F.col(f"_h{i}") for i, c in enumerate(cols)]
    spread = stream.join(listed, match([x for x, _ in pairs]), "left").withColumn(
        "_salt", F.when(F.col("_hot"), F.pmod(F.xxhash64(*stream.columns), F.lit(salt))).otherwise(0).cast("int")
    ).drop("_hot", *(f"_h{i}" for i in range(len(pairs))))
    side = dim.select(*(F.col(c).alias(f"_d_{c}") for c in dim.columns))
    side = side.join(listed, match([f"_d_{y}" for _, y in pairs]), "left").withColumn(
        "_copy", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(salt - 1))).otherwise(F.array(F.lit(0))))
    ).drop("_hot", *(f"_h{i}" for i in range(len(pairs))))
    cond = [spread["_salt"] == side["_copy"], *(spread[x] == side[f"_d_{y}"] for x, y in pairs)]
    same = {y for x, y in pairs if x == y}
    return spread.join(side, cond, how).select(
        *(spread[c] for c in stream.columns), *(side[f"_d_{c}"].alias(c) for c in dim.columns if c not in same)
    )


def hot_keys(events: DataFrame, keys: list[str], time: str = "ts", window: str = "10 minutes", slide: str | None = None, watermark: str = "15 minutes", threshold: int = 1000) -> DataFrame:
    """Keys over a threshold in each window; rows later than the watermark are dropped."""
    w = F.window(time, window, slide) if slide else F.window(time, window)
    return events.withWatermark(time, watermark).groupBy(w.alias("window"), *keys).agg(F.count("*").alias("m")).where(F.col("m") > threshold)


def sessions(events: DataFrame, keys: list[str], time: str = "ts", gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    return events.withWatermark(time, watermark).groupBy(F.session_window(time, gap).alias("session"), *keys).agg(F.count("*").alias("m"))


def refreshed(stream: DataFrame, dim: DataFrame, on, find_hot: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None], how: str = "left", salt: int = 16):
    """A writer that finds the hot keys of every micro-batch anew and enriches it with them."""

    def each(batch: DataFrame, number: int) -> None:
        sink(enrich(batch, dim, on, find_hot(batch), how, salt), number)

    return stream.writeStream.foreachBatch(each)
