"""Packing: length buckets that minimise padding, and token-budget batches inside them.

The histogram has the rows of every length, over the whole corpus: no more classes than
the longest text has words, however many texts there are. Dynamic programming over it
chooses the bucket boundaries: the cost of a bucket is (its longest length * rows -
tokens), and as lengths are sorted the best cut of each layer moves in one direction,
which divide and conquer uses; all ranges of one depth are searched at once.

Defined results: null and empty texts have length 0, cost nothing and share the
first bucket; a text longer than the budget has a batch of its own; batches are
formed inside (bucket, shard), where shards are set by the histogram and dealt by id,
length and text, so that none grows with the corpus or with a repeated id; repeated
rows each take a place (rows equal in all of these in any order); only the columns named
by ``pack`` are returned.
"""

from __future__ import annotations

import bisect

import numpy as np
from pyspark.sql import Column, DataFrame, Window, functions as F

BUCKETS, BUDGET = 16, 16_384
#: Rows of one (bucket, shard): the most that a task numbers together is near it.
SHARD_ROWS = 20_000


def word_count(text: Column) -> Column:
    """Words of a text, natively: runs of other characters than blanks and control spaces."""
    t = F.regexp_replace(F.coalesce(text, F.lit("")), r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")
    return F.when(t == "", 0).otherwise(F.size(F.split(t, r"[\x20\x09-\x0D]+"))).cast("long")


def boundaries(histogram: list[tuple[int, int]], buckets: int = BUCKETS) -> tuple[list[int], int]:
    """Best upper ends of at most ``buckets`` buckets, and the padding they cost. ``histogram`` has (length, rows)."""
    h = np.array(sorted(histogram), np.int64).reshape(-1, 2)
    n = len(h)
    if not n:
        return [], 0
    top = h[:, 0]
    rows, tokens = (np.concatenate([[0], np.cumsum(x)]) for x in (h[:, 1], h[:, 0] * h[:, 1]))
    cost = lambda i, j: top[j - 1] * (rows[j] - rows[i]) - (tokens[j] - tokens[i])  # noqa: E731  classes i..j-1
    best = np.concatenate([[0], cost(np.zeros(n, np.int64), np.arange(1, n + 1))])
    cuts = [np.zeros(n + 1, np.int32)]
    while len(cuts) < min(buckets, n):
        best, arg = _layer(best, cost, n)
        cuts.append(arg)  # one more bucket never costs more
    ends, j = [], n
    for arg in reversed(cuts):
        if j > 0:
            ends.append(int(top[j - 1]))
            j = int(arg[j])
    return ends[::-1], int(best[n])


def _layer(best: np.ndarray, cost, n: int) -> tuple[np.ndarray, np.ndarray]:
    """min over i < j of best[i] + cost(i, j) for every j, and the least such i."""
    new, arg = np.zeros(n + 1, np.int64), np.zeros(n + 1, np.int32)
    lo, hi, a, b = (np.array([x]) for x in (1, n, 0, n - 1))
    while len(lo):
        mid = (lo + hi) // 2
        last = np.minimum(mid - 1, b)
        size = last - a + 1
        start = np.concatenate([[0], np.cumsum(size)[:-1]])
        which = np.repeat(np.arange(len(mid)), size)
        i = np.arange(size.sum()) - start[which] + a[which]
        c = best[i] + cost(i, mid[which])
        new[mid] = np.minimum.reduceat(c, start)
        hit = np.flatnonzero(c == new[mid][which])
        _, first = np.unique(which[hit], return_index=True)
        arg[mid] = i[hit[first]]
        left, right = mid > lo, mid < hi
        lo, hi, a, b = (
            np.concatenate(x) for x in ((lo[left], mid[right] + 1), (mid[left] - 1, hi[right]), (a[left], arg[mid][right]), (arg[mid][left], b[right]))
        )
    return new, arg


def pack(docs: DataFrame, buckets: int = BUCKETS, budget: int = BUDGET, length: Column | None = None) -> DataFrame:
    """doc_id, n_tokens, bucket, bucket_tokens, shard, batch, place, padding: one row per document."""
    dealt = ["text"] if "text" in docs.columns else []
    n = word_count(F.col("text")) if length is None else F.greatest(F.coalesce(length, F.lit(0)), F.lit(0)).cast("long")
    sized = docs.select(F.col("doc_id").cast("long").alias("doc_id"), n.alias("n_tokens"), F.xxhash64("doc_id", *dealt).alias("_deal"))
    hist = [(r.n_tokens, r["count"]) for r in sized.groupBy("n_tokens").count().collect()]  # bounded by the longest text
    ends, _ = boundaries(hist, buckets)
    if not ends:
        ends = [0]
    held = [0] * len(ends)
    for length_, rows in hist:
        held[bisect.bisect_left(ends, length_)] += rows
    shards = [max(1, -(-h // SHARD_ROWS)) for h in held]
    pick = lambda values: F.element_at(F.array(*(F.lit(int(v)).cast("long") for v in values)), F.col("bucket") + 1)
    bucket = F.lit(len(ends) - 1)
    for i in range(len(ends) - 2, -1, -1):
        bucket = F.when(F.col("n_tokens") <= ends[i], F.lit(i)).otherwise(bucket)
    placed = (
        sized.withColumn("bucket", bucket.cast("int"))
        .withColumn("bucket_tokens", pick(ends))
        .withColumn("shard", F.pmod("_deal", pick(shards)).cast("int"))
        .withColumn("number", F.row_number().over(Window.partitionBy("bucket", "shard").orderBy("doc_id", "n_tokens", "_deal")) - 1)
    )
    room = F.greatest(F.lit(1), F.floor(F.lit(budget) / F.greatest(F.col("bucket_tokens"), F.lit(1)))).cast("long")
    return placed.select(
        "doc_id", "n_tokens", "bucket", "bucket_tokens", "shard", F.floor(F.col("number") / room).cast("long").alias("batch"),
        (F.col("number") % room).cast("long").alias("place"), (F.col("bucket_tokens") - F.col("n_tokens")).alias("padding"),
    )
