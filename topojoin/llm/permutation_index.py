"""Approximate nearest neighbours by inner product: a permutation index.

Each vector is represented by its ``POSTED`` nearest pivots in order and posted in their
inverted files. The index is a table of blocks: the different vectors of a block, their
ids, and for each pivot a list of (row, place). A query walks the lists of its own
nearest pivots and sums up what footrule saves there (a pivot that is not among the
nearest counts as the place after the last). The rows of least footrule are ranked
again by the exact inner product.

Inner products become distances by one more coordinate that gives all vectors the
same length, so vectors of any length may take part. The pivots come from a bounded
sample of the vectors, chosen by a hash of the id, and keep a distance from
each other, so that a crowd of near vectors takes up few; every vector is indexed.

Equal vectors are one entry of the index, which carries the ids that can be among
the best of any query, and is expanded when it is ranked. One rule says at any size
how many entries are ranked again: ``LEAST`` of the table and ``SHARE`` of it, dealt
over the blocks, and all whose savings come near those of the best (``NEAR``), so that
a query within a crowd sees the crowd.

Defined results: null, empty, zero and non-finite vectors take no part; vectors of
different lengths meet as if the shorter ended in zeros; a query never finds itself
(rows that repeat its id count as itself, and ask with the least of their vectors);
equal scores go to the smaller vec_id; fewer candidates than asked give fewer rows; an
empty table gives none.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from .common import finite_vectors
from .vector_cells import as_matrix, asked, best, block_count, local_best, sized

PIVOTS, POSTED = 256, 80
#: Vectors that pivots are chosen from, and the least squared distance of two, in medians of all.
SAMPLE, APART = 4096, 0.25
#: Queries that walk the lists together, and blocks wanted on small tables.
TOGETHER, SPREAD = 128, 8
#: Entries of the table that are ranked again for a query: at least so many, so large a share, and all that save so much of what the best save.
LEAST, SHARE, NEAR = 256, 0.035, 0.8


def lifted(v: np.ndarray, longest: float) -> np.ndarray:
    """Vectors with one more coordinate that gives all the same length."""
    return np.column_stack([v, np.sqrt(np.maximum(longest**2 - (v * v).sum(1), 0))])


def choose_pivots(sample: np.ndarray, longest: float, most: int = PIVOTS) -> np.ndarray:
    """The first vectors of the sample that keep a distance from those before."""
    x = lifted(sample, longest)
    few = x[:512]
    square = lambda a, b: np.maximum((a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T, 0)
    between = square(few, few)[np.triu_indices(len(few), 1)]
    least = APART * float(np.median(between)) if len(between) else 0.0
    chosen, gap = [], np.full(len(x), np.inf)
    for i in range(len(x)):
        if len(chosen) == most:
            break
        if gap[i] >= least:
            chosen.append(i)
            gap = np.minimum(gap, square(x, x[i : i + 1])[:, 0])
    return sample[chosen]


def ordered_pivots(x: np.ndarray, pivots: np.ndarray, longest: float, posted: int, query: bool = False) -> np.ndarray:
    """Places of the pivots in each vector's order of nearness; ``posted`` where not among the nearest."""
    near = x @ pivots.T if query else lifted(x, longest) @ lifted(pivots, longest).T
    order = np.argsort(-near, axis=1, kind="stable")[:, :posted]
    places = np.full(near.shape, order.shape[1], np.uint8)
    np.put_along_axis(places, order, np.arange(order.shape[1], dtype=np.uint8)[None], 1)
    return places


def posting_lists(places: np.ndarray, posted: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each pivot, the rows that it is near to and its places there."""
    rows = [np.flatnonzero(p < posted).astype(np.int32) for p in places.T]
    return [(r, places[r, i]) for i, r in enumerate(rows)]


def walked(lists: list[tuple[np.ndarray, np.ndarray]], n: int, places: np.ndarray, posted: int) -> np.ndarray:
    """For each query and row, the savings at the pivots near to both: the nearest pivot weighs ``posted``, the last 1,
    the lesser of the two weights counts, and footrule is posted * (posted + 1) less twice the sum.
    """
    own, out = posted - places.T.astype(np.int16), np.zeros((n, len(places)), np.int16)
    for (rows, at), w in zip(lists, own):
        if len(rows) and w.any():
            out[rows] += np.minimum(np.int16(posted) - at[:, None].astype(np.int16), w)
    return np.ascontiguousarray(out.T)


def reranked(n: int, total: int, k: int) -> int:
    """How many of a block's ``n`` entries are ranked again at least, for the ``k`` best of ``total`` entries."""
    return min(n, k + int(np.ceil((SHARE + LEAST / max(total, 1)) * n)))


def entries(base: DataFrame, k: int) -> DataFrame:
    """vec, ids: each different vector once, with the ids that the ``k`` best of a query can need.

    These are the ``k`` + 1 smallest, as a query may be one of them; an id that rows
    repeat is listed as often, up to ``k`` times.
    """
    vec = F.transform("vec", lambda x: F.when(x == 0, F.lit(0.0)).otherwise(x))  # -0.0 is 0.0
    keyed = base.select("vec_id", vec.alias("vec")).withColumn("key", F.md5(F.col("vec").cast("string")))
    place = F.dense_rank().over(Window.partitionBy("key").orderBy("vec_id"))
    few = keyed.withColumn("place", place).where(F.col("place") <= k + 1)
    rows = few.groupBy("key", "vec_id").agg(F.first("vec").alias("vec"), F.count("*").alias("n"))
    repeat = lambda m: F.array_repeat(m["vec_id"], F.least(m["n"], F.lit(k)).cast("int"))
    ids = F.flatten(F.transform(F.collect_list(F.struct("vec_id", "n")), repeat))
    return rows.groupBy("key").agg(F.first("vec").alias("vec"), ids.alias("ids")).drop("key")


BLOCK = "block int, vecs binary, ids binary, ends binary, sizes binary, rows binary, places binary"


class Index:
    """The index of a table: its blocks as a DataFrame, and what a query needs to walk them."""

    def __init__(self, embeddings: DataFrame, vec_col: str, id_col: str, k: int, query_mod: int):
        base = finite_vectors(embeddings, id_col, vec_col, drop_zero=True)
        self.base, self.dim, self.total, self.query_blocks = sized(base, query_mod)
        self.k, count = k, block_count(self.total, self.dim, SPREAD)
        squares = F.aggregate("vec", F.lit(0.0), lambda a, v: a + v * v)
        self.longest = float(np.sqrt(self.base.agg(F.max(squares)).first()[0] or 0.0))
        different = entries(self.base, k)
        some = self.base.orderBy(F.xxhash64("vec_id", F.lit(5)), "vec_id", "vec").limit(SAMPLE).select("vec").collect()
        self.pivots = choose_pivots(np.array([r.vec for r in some]).reshape(-1, max(self.dim, 1)), self.longest)
        self.posted = min(POSTED, len(self.pivots))
        placed = different.withColumn("block", F.pmod(F.xxhash64(F.col("ids")[0], F.lit(2)), F.lit(count)).cast("int"))
        self.blocks = placed.groupBy("block").applyInArrow(self._builder(), BLOCK)

    def _builder(self):
        dim, pivots, longest, posted = self.dim, self.pivots, self.longest, self.posted

        def build(x: pa.Table) -> pa.Table:
            members, xs = x.column("ids").combine_chunks(), as_matrix(x.column("vec"), dim)
            lists = posting_lists(ordered_pivots(xs, pivots, longest, posted), posted)
            held = [
                xs, members.flatten().to_numpy(), np.cumsum(members.value_lengths().to_numpy()).astype(np.int64), np.array([len(r) for r, _ in lists], np.int64),
                np.concatenate([r for r, _ in lists]), np.concatenate([p for _, p in lists]),
            ]
            names = [c.split()[0] for c in BLOCK.split(", ")]
            return pa.table([x.column("block").slice(0, 1), *(pa.array([h.tobytes()], pa.binary()) for h in held)], names=names)

        return build

    def postings(self) -> DataFrame:
        """The inverted files as rows: pivot, place, vec_id (the smallest of each different vector)."""

        def spread(batches):
            for batch in batches:
                for _, _, ids, ends, sizes, rows, places in zip(*(c.to_pylist() for c in batch.columns)):
                    first = np.frombuffer(ids, np.int64)[np.concatenate([[0], np.frombuffer(ends, np.int64)[:-1]])]
                    sizes = np.frombuffer(sizes, np.int64)
                    pivot = np.repeat(np.arange(len(sizes)), sizes)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(pivot, pa.int32()), pa.array(np.frombuffer(places, np.uint8), pa.int32()), pa.array(first[np.frombuffer(rows, np.int32)])],
                        names=["pivot", "place", "vec_id"],
                    )

        return self.blocks.mapInArrow(spread, "pivot int, place int, vec_id long")

    def search(self, queries: DataFrame) -> DataFrame:
        """query_id, rank, vec_id, score for queries (query_id, vec)."""
        dim, k, total, pivots, longest, posted = self.dim, self.k, self.total, self.pivots, self.longest, self.posted

        def cell(q, x):
            own = q.column("query_id").to_numpy()
            xs, ids, ends, sizes, rows, places = (
                np.frombuffer(x.column(c)[0].as_py(), t)
                for c, t in (("vecs", np.float64), ("ids", np.int64), ("ends", np.int64), ("sizes", np.int64), ("rows", np.int32), ("places", np.uint8))
            )
            xs, qs, cut = xs.reshape(-1, dim), as_matrix(q.column("vec"), dim), np.cumsum(sizes)[:-1]
            lists = list(zip(np.split(rows, cut), np.split(places, cut)))
            walk = ordered_pivots(qs, pivots, longest, posted, query=True)
            most, near_best = reranked(len(xs), total, k), min(len(xs), max(1, -(-(k + 1) * len(xs) // max(total, 1))))
            at, found, scores = [], [], []
            for i in range(len(own)):
                if len(xs) > most:
                    if i % TOGETHER == 0:
                        saved = walked(lists, len(xs), walk[i : i + TOGETHER], posted)
                    s = saved[i % TOGETHER]
                    ranked = np.partition(s, [len(s) - most, len(s) - near_best])
                    near = np.flatnonzero(s >= min(ranked[len(s) - most], NEAR * ranked[len(s) - near_best]))
                else:
                    near = np.arange(len(xs))
                exact = (xs[near] * qs[i]).sum(1)
                if len(near) > k + 1:  # every entry but the query's own gives a row
                    good = exact >= np.partition(exact, len(exact) - k - 1)[len(exact) - k - 1]
                    near, exact = near[good], exact[good]
                mine = np.concatenate([ids[ends[j - 1] if j else 0 : ends[j]] for j in near])
                exact = np.repeat(exact, np.diff(ends, prepend=0)[near])
                mine, exact = mine[mine != own[i]], exact[mine != own[i]]
                top = local_best(exact, mine, k)
                at.append(np.full(len(top), i))
                found.append(mine[top])
                scores.append(exact[top])
            return np.concatenate(at), np.concatenate(found), np.concatenate(scores)

        return best(queries, self.blocks, block_count(self.total, self.dim, SPREAD), self.query_blocks, k, cell, "double")


def nearest(embeddings: DataFrame, vec_col: str = "embedding", id_col: str = "vec_id", k: int = 20, query_mod: int = 20) -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose id is divisible by ``query_mod``."""
    index = Index(embeddings, vec_col, id_col, k, query_mod)
    return index.search(asked(index.base, query_mod))
