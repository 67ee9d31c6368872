"""Query blocks against data blocks, and the best of each query over all blocks.

A stated set of queries meets every row, block by block: one task holds one block
of each, both of bounded size, and hands on no more than ``k`` rows a query.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from .common import as_matrix

#: Rows of a block at most (nearly: blocks are dealt by hash) and its components, queries of a block, and blocks wanted on small tables.
BLOCK_ROWS, BLOCK_CELLS, BLOCK_QUERIES, LEAST_ROWS, SPREAD = 8192, 1 << 20, 2048, 256, 64


def block_count(n: int, dim: int = 0, spread: int = SPREAD) -> int:
    most = max(LEAST_ROWS, min(BLOCK_ROWS, BLOCK_CELLS // max(dim, 1)))
    return max(-(-n // most), min(spread, -(-n // LEAST_ROWS)), 1)


def sized(base: DataFrame, modulus: int) -> tuple[DataFrame, int, int, int]:
    """(rows with vectors of one length, that length, rows, blocks of queries). Shorter vectors are filled up with zeros."""
    r = base.agg(
        F.min(F.size("vec")).alias("least"), F.max(F.size("vec")).alias("dim"), F.count("*").alias("n"),
        F.sum((F.col("vec_id") % modulus == 0).cast("long")).alias("q"),
    ).first()
    if not r.n:
        return base, 0, 0, 1
    if r.least < r.dim:
        zero = F.lit(0).cast(base.schema["vec"].dataType.elementType)
        base = base.withColumn("vec", F.concat("vec", F.array_repeat(zero, F.lit(r.dim) - F.size("vec"))))
    return base, r.dim, r.n, max(1, -(-(r.q or 0) // BLOCK_QUERIES))


def asked(base: DataFrame, modulus: int, *more: str) -> DataFrame:
    """The queries, each id once: rows that repeat an id ask with the least of their vectors."""
    own = base.where(F.col("vec_id") % modulus == 0).groupBy(F.col("vec_id").alias("query_id"))
    return own.agg(F.min(F.struct("vec", *more)).alias("q")).select("query_id", "q.*")


def best(queries: DataFrame, base: DataFrame, blocks: int, query_blocks: int, k: int, search: Callable, score_type: str) -> DataFrame:
    """The ``k`` best rows of each query, ties to the smaller vec_id.

    ``queries`` has (query_id, vec, and what the search needs), ``base`` has (block,
    vec_id, vec, ...), or ``queries`` names the blocks itself in an array ``blocks``.
    ``search(q, x)`` takes two Arrow tables and returns (query positions, vec_ids, scores).
    """
    to = F.col("blocks") if "blocks" in queries.columns else F.sequence(F.lit(0), F.lit(blocks - 1))
    q = queries.withColumn("qblock", F.pmod(F.xxhash64("query_id", F.lit(1)), F.lit(query_blocks)).cast("int"))
    q = q.withColumn("block", F.explode(to)).drop("blocks")
    x = base.withColumn("qblock", F.explode(F.sequence(F.lit(0), F.lit(query_blocks - 1))))
    kind = pa.int64() if score_type == "long" else pa.float64()
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", kind)])

    def cell(q: pa.Table, x: pa.Table) -> pa.Table:
        if not q.num_rows or not x.num_rows:
            return schema.empty_table()
        at, ids, scores = search(q, x)
        own = q.column("query_id").to_numpy()
        return pa.table([pa.array(own[at], pa.int64()), pa.array(ids, pa.int64()), pa.array(scores, kind)], schema=schema)

    found = q.groupBy("block", "qblock").cogroup(x.groupBy("block", "qblock")).applyInArrow(
        cell, f"query_id long, vec_id long, score {score_type}"
    )
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def local_best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the ``k`` best of one query, ties to the smaller id."""
    if len(score) > 4 * k:
        limit = np.partition(score, len(score) - k)[len(score) - k]
        keep = np.flatnonzero(score >= limit)
    else:
        keep = np.arange(len(score))
    return keep[np.lexsort((ids[keep], -score[keep]))[:k]]


__all__ = ["as_matrix", "asked", "best", "block_count", "local_best", "sized"]
