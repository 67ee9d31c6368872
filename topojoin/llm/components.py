"""Connected components of a link table by alternating stars, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .common import mark, materialise, release

MOST_ROUNDS = 40
#: Links of a written file, nearly: few files for few links.
FILE_ROWS = 200_000


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.pmod(F.xxhash64("v", "u"), F.lit(1_000_003)))).first()
    return tuple(r)


def connected(links: DataFrame) -> DataFrame:
    """node, component (smallest node that links reach) for every node of ``links(a, b)``.

    Minima are aggregated before the shuffle and joined back, so a node with very
    many links is not gathered in one task. Each round is written out.
    """
    files = links.count() // FILE_ROWS + 1
    edges = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    since = mark()
    edges = materialise(edges.coalesce(files), "links")
    state = _state(edges)
    for _ in range(MOST_ROUNDS):
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        hung = large.join(least, "u")
        small = hung.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(hung.select("u", F.col("m").alias("v")))
        edges = materialise(small.where("u <> v").distinct().coalesce(files), "stars")
        release(since, keep=1)
        new = _state(edges)
        if new == state:
            break
        state = new
    else:
        raise RuntimeError(f"components did not converge in {MOST_ROUNDS} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        edges.select(F.col("v").alias("node"), F.col("v").alias("component"))
    ).distinct()
