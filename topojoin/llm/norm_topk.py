"""Exact top-k by integer inner product: data in order of length, SVD-rotated partial sums.

Rows are placed in bands of descending length. The longest rows, a bounded number,
give every query a first threshold; a query then visits only the bands whose
length times its own reaches it (Cauchy-Schwarz). In a band, vectors are rotated
so that the leading coordinates carry most of the energy: a partial product over
those plus the product of the residual lengths bounds the whole, and only rows
whose bound reaches the threshold are multiplied in full, in integers.

Defined results: null, empty and non-finite vectors take no part; vectors of
different lengths meet as if the shorter ended in zeros; zero vectors take part and
score 0; a query never finds itself (rows that repeat its id count as itself, and ask
with the least of their vectors); equal scores go to the smaller vec_id; fewer
candidates than asked give fewer rows. Scores are exact while they fit 64 bits.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import finite_vectors, map_rows
from .vector_cells import asked, best, block_count, local_best, sized

SCALE = 1024
#: Rows that set the first thresholds, rows of the rotation's sample, leading coordinates, bands.
SEEDS, SAMPLE, HEAD, BANDS = 2048, 2048, 24, 32
STEP = 512
#: Room for rounding in the bounds, relative to the product of lengths. Never cuts a true hit.
SLACK = 1e-9


def integers(vec) -> F.Column:
    return F.transform(vec, lambda x: F.floor(F.lit(float(SCALE)) * x))


def exact_products(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """x @ q in integers; through doubles where every partial sum is exact there."""
    if len(x) and float(np.abs(x).max(initial=0)) * float(np.abs(q).max(initial=0)) * x.shape[1] < 2**52:
        return (x.astype(np.float64) @ q.astype(np.float64)).astype(np.int64)
    return x.astype(np.int64) @ q.astype(np.int64)


def int_matrix(column, dim: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return np.asarray(column.flatten(), dtype=np.int64).reshape(-1, dim)


def top_products(embeddings: DataFrame, vec_col: str = "embedding", id_col: str = "vec_id", k: int = 10, query_mod: int = 100) -> DataFrame:
    """query_id, rank, vec_id, score (long) for the rows whose id is divisible by ``query_mod``."""
    base = finite_vectors(embeddings, id_col, vec_col, drop_zero=False).withColumn("vec", integers(F.col("vec")))
    base, dim, n, query_blocks = sized(base, query_mod)
    length = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double")))
    base = base.withColumn("length", length)
    blocks = block_count(n, dim)

    seeds = base.orderBy(F.desc("length"), "vec_id").limit(SEEDS).collect()
    seed_ids = np.array([r.vec_id for r in seeds], np.int64)
    seed_vecs = np.array([r.vec for r in seeds], np.int64).reshape(-1, max(dim, 1))
    some = base.orderBy(F.xxhash64("vec_id", F.lit(3)), "vec_id").limit(SAMPLE).select("vec").collect()
    sample = np.array([r.vec for r in some], np.float64).reshape(-1, max(dim, 1))
    rotation = np.linalg.svd(sample, full_matrices=True)[2].T if len(sample) and dim else np.eye(max(dim, 1))
    head = min(HEAD, max(dim, 1))

    # Bands of descending length, and slices by hash inside a band that holds many rows of about one length.
    shares = [i / BANDS for i in range(1, BANDS)]
    cuts = sorted(set(base.agg(F.percentile_approx("length", F.array(*map(F.lit, shares)), 10_000)).first()[0] or []), reverse=True)
    band = F.lit(len(cuts))
    for i in range(len(cuts) - 1, -1, -1):
        band = F.when(F.col("length") >= cuts[i], F.lit(i)).otherwise(band)
    banded = base.withColumn("band", band)
    held = {r.band: (r.n, r.top) for r in banded.groupBy("band").agg(F.count("*").alias("n"), F.max("length").alias("top")).collect()}
    per = max(1, -(-n // blocks))
    first, tops = [], []  # of each band: its first block; of each block: the greatest length
    for b in range(len(cuts) + 1):
        rows, top = held.get(b, (0, 0.0))
        first.append(len(tops))
        tops += [float(top)] * -(-rows // per)
    first.append(len(tops))
    pick = lambda v, c: F.element_at(F.array(*map(F.lit, v)), c + 1)
    slices = pick([max(1, b - a) for a, b in zip(first, first[1:])], F.col("band"))
    placed = banded.withColumn("block", (pick(first[:-1], F.col("band")) + F.pmod(F.xxhash64("vec_id", F.lit(2)), slices)).cast("int"))
    placed = placed.select("block", "vec_id", "vec", "length")

    def thresholds():
        def run(ids, vecs, lengths):
            q = np.array(vecs, np.int64).reshape(len(ids), -1)
            out = []
            for i, v in zip(ids, q):
                s = exact_products(seed_vecs, v)[seed_ids != i]
                out.append(float(np.partition(s, len(s) - k)[len(s) - k]) if len(s) >= k else -np.inf)
            reach = [[b for b, t in enumerate(tops) if t * n * (1 + SLACK) >= limit] for n, limit in zip(lengths, out)]
            yield ids, vecs, lengths, out, reach

        return run

    own = asked(base, query_mod, "length")
    schema = own.sparkSession.createDataFrame([], "query_id long, vec array<long>, length double, least double, blocks array<int>").schema
    queries = map_rows(own, ["query_id", "vec", "length"], thresholds, schema)

    def search(q, x):
        ids, own_ids = x.column("vec_id").to_numpy(), q.column("query_id").to_numpy()
        order = np.lexsort((ids, -x.column("length").to_numpy()))
        ids, whole, size = ids[order], int_matrix(x.column("vec"), dim)[order], x.column("length").to_numpy()[order]
        turned = whole @ rotation
        rest = np.sqrt(np.maximum((turned[:, head:] ** 2).sum(1), 0)) if dim > head else np.zeros(len(ids))
        qs, q_size, least = int_matrix(q.column("vec"), dim), q.column("length").to_numpy(), q.column("least").to_numpy().copy()
        q_turned = qs @ rotation
        q_rest = np.sqrt(np.maximum((q_turned[:, head:] ** 2).sum(1), 0)) if dim > head else np.zeros(len(qs))
        got = [(np.zeros(0, np.int64), np.zeros(0, np.int64)) for _ in own_ids]
        for lo in range(0, len(ids), STEP):
            part = slice(lo, lo + STEP)
            live = np.flatnonzero(q_size * size[lo] * (1 + SLACK) >= least)
            if not len(live):
                break  # lengths descend: no later row can reach any threshold
            bound = q_turned[live, :head] @ turned[part, :head].T + np.outer(q_rest[live], rest[part])
            bound += SLACK * np.outer(q_size[live], size[part])
            for row, i in enumerate(live):
                hit = np.flatnonzero((bound[row] >= least[i]) & (ids[part] != own_ids[i]))
                if not len(hit):
                    continue
                s = exact_products(whole[part][hit], qs[i])
                a, b = np.concatenate([got[i][0], ids[part][hit]]), np.concatenate([got[i][1], s])
                top = local_best(b, a, k)
                got[i] = (a[top], b[top])
                if len(top) == k:
                    least[i] = max(least[i], float(b[top[-1]]))
        at = np.repeat(np.arange(len(own_ids)), [len(a) for a, _ in got])
        return at, np.concatenate([a for a, _ in got]), np.concatenate([b for _, b in got])

    return best(queries, placed, len(tops), query_blocks, k, search, "long")


