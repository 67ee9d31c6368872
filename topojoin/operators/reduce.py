"""Reducing a join's input before it moves: semi-join and Bloom filter."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..keys import Sides, present


def _named(left: DataFrame, reduced: DataFrame, s: Sides) -> DataFrame:
    return reduced.select(*(F.col(f"l{i}").alias(c) for i, c in enumerate(left.columns)))


def semi_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    """Rows of ``left`` that have a partner; only the right side's distinct keys move."""
    s = Sides.of(left, right, on)
    return _named(left, s.left.join(present(s.right.select(*s.keys), s.keys).distinct(), s.keys, "left_semi"), s)


#: Bits of a word of the filter; the filter has ``bits`` in all and is broadcast, so its size is fixed by the parameter.
_WORD = 32


def bloom(left: DataFrame, right: DataFrame, on, bits: int = 1 << 20, hashes: int = 3) -> DataFrame:
    """Rows of ``left`` that may have a partner: false positives stay, partners are never lost.

    The filter is an array of words, or-ed together in partial aggregates, at most
    ``bits / 32`` rows whatever the size of ``right``.
    """
    s = Sides.of(left, right, on)
    slot = lambda i: F.pmod(F.xxhash64(*s.keys, F.lit(i)), F.lit(bits))
    marks = present(s.right.select(*s.keys), s.keys).select(F.explode(F.array(*(slot(i) for i in range(hashes)))).alias("slot"))
    words = marks.groupBy(F.floor(F.col("slot") / _WORD).cast("int").alias("word")).agg(
        F.bit_or(F.pow(F.lit(2.0), F.col("slot") % _WORD).cast("long")).alias("set")
    )
    kept = s.left
    for i in range(hashes):  # one broadcast look-up for each hash: the table of words is bounded
        w = F.broadcast(words.select(F.col("word").alias("_word"), F.col("set").alias("_set")))
        kept = kept.withColumn("_slot", slot(i)).join(
            w, (F.floor(F.col("_slot") / _WORD).cast("int") == F.col("_word")) & (F.col("_set").bitwiseAND(F.pow(F.lit(2.0), F.col("_slot") % _WORD).cast("long")) != 0), "left_semi"
        ).drop("_slot")
    return _named(left, present(kept, s.keys), s)
