"""Join topologies: which partitions of the inputs meet in which task."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..keys import Sides, hashable, join_keys, key_pairs, kind_of, present
from ..session import BROADCAST_BYTES, copy_bytes, materialise, partitions, row_bytes, scratch, surely_fits

#: Join types that a graph may compute without removing duplicates afterwards.
_ALL = {"inner", "left", "left_semi", "left_anti", "right", "right_semi", "right_anti", "full"}
_LEFT, _RIGHT = {"inner", "left", "left_semi", "left_anti"}, {"inner", "right", "right_semi", "right_anti"}
LEGAL = {
    "serial": _ALL | {"cross"}, "symmetric": _ALL, "broadcast_right": _LEFT | {"cross"}, "broadcast_left": _RIGHT | {"cross"},
    "full_cross": {"inner", "cross"}, "pair": {"inner"}, "left": _LEFT, "right": _RIGHT, "component": _ALL,
}


def is_legal(kind: str, how: str) -> bool:
    """May a topology (or a grouping of a pruned graph: pair, left, right, component) compute a join type?"""
    return (how if how == "cross" else kind_of(how)) in LEGAL[kind]


def any_grouping(kind: str, how: str) -> bool:
    return any(is_legal(g, how) for g in ("pair", "left", "right", "component")) if kind in ("partial_cross", "index") else is_legal(kind, how)


@dataclass(frozen=True)
class TopologyOption:
    kind: str
    dop: str
    k: str
    why: str


def prefix(a: tuple, b: tuple) -> bool:
    return tuple(b[: len(a)]) == tuple(a)


def aligned_prefix(t, s, on) -> int:
    """Length of the longest common prefix of the range columns whose members the join equates."""
    pairs, n = set(key_pairs(on)), 0
    for a, b in zip(t.range_cols, s.range_cols):
        if (a, b) not in pairs:
            break
        n += 1
    return n


def options(t, s, on, how: str = "inner") -> list[TopologyOption]:
    """Every legal (parallelism, topology) of two layouts."""
    tn, sn = len(t.fragments), len(s.fragments)
    s_keys = [y for _, y in key_pairs(on)]
    keyed = len(s.range_cols) <= len(s_keys) and set(s.range_cols) <= set(s_keys)
    seek = keyed and set(s.sort_cols[: len(s_keys)]) == set(s_keys)
    out = []
    if tn == sn == 1:
        out.append(TopologyOption("serial", "1", "-", "one partition on each side"))
    if tn == 1:
        out.append(TopologyOption("broadcast_left", "|S|", "-", "the left input is one partition"))
    if tn > 1 and sn > 1 and keyed:
        out.append(TopologyOption("symmetric", "|S|", "1", "S is ranged on join columns"))
        out.append(TopologyOption("symmetric", "|S|*k", "<1", "adjacent partitions merged on both sides"))
        out.append(TopologyOption("symmetric", "|S|*k", ">1", "partitions split on the remaining join columns"))
    if tn > 1 and sn == 1:
        out.append(TopologyOption("broadcast_right", "|T|", "1", "the right input is one partition"))
    if tn > 1 and sn > 1 and seek:
        out.append(TopologyOption("full_cross", "|T|*k", ">=1", "S merged to k groups and sorted for seeks"))
    if tn > 1:
        out.append(TopologyOption("serial", "|T|*k", "1/|T|", "everything merged"))
    out.append(TopologyOption("full_cross", "|T|*|S|", "-", "no condition"))
    if aligned_prefix(t, s, on):
        out.append(TopologyOption("partial_cross", "nodes", "-", "ranges share a prefix that the join equates"))
    return [o for o in out if any_grouping(o.kind, how)]


class TooLarge(ValueError):
    """One row of a side that should be broadcast is over the bound."""


def _joined(l: DataFrame, r: DataFrame, keys: list[str], how: str) -> DataFrame:  # noqa: E741
    """Two sides under their internal names; the keys stay with their own columns."""
    if not keys:
        return l.crossJoin(r)
    j = l.join(r, [l[c] == r[c] for c in keys], how)
    if how.startswith("left_"):
        return j
    return j.select(*(l[c] for c in l.columns if c not in keys), *(r[c] for c in r.columns if c not in keys))


#: Small row groups: a round skips those of other parts, and a writer holds little beside a sort or a hash table.
GROUPS = {"parquet.block.size": 8 << 20}


def copies(weights: dict[int, int], parts: int, most: int) -> list[tuple[int, int]]:
    """(part, blocks) of a side cut by keys: a part that its keys make larger than a copy goes in blocks of rows."""
    return [(p, max(1, math.ceil(weights.get(p, 0) / most))) for p in range(parts)]


def in_copies(s: Sides, side: str, how: str, total: int, most: int) -> DataFrame:
    """The join with one side broadcast in copies of about ``most`` bytes, one after the other.

    Copies go by the hash of the keys, so that a row of the other side meets the copy of its part alone. That
    side does not move: its rows are written where they lie, in order of their parts, and every round reads
    its own stretch. Rows that share a key are dealt to blocks where they exceed a copy; preserved rows
    without a partner then come from a round of their own against the keys.
    """
    spark, keys, left = s.left.sparkSession, s.keys, side == "left"
    copied, kept = (s.left, s.right) if left else (s.right, s.left)
    shape = _joined(s.left, s.right, keys, how).schema
    copied, semi = present(copied, keys), how.startswith("left_")
    if semi:
        copied = copied.select(*keys).distinct()
        total = copied.agg(F.sum(row_bytes(copied))).first()[0] or 0
    parts = max(1, math.ceil(1.1 * total / most)) if keys else 1  # keys spread a little unevenly: parts are a tenth smaller than a copy
    part = F.pmod(F.xxhash64(*keys), F.lit(parts)).cast("int") if keys else F.lit(0)
    cut = lambda df: df.withColumn("_part", part).sortWithinPartitions("_part")
    # Numbered in the order of their parts, the rows of a part make even blocks whatever order the input has.
    copied = materialise(cut(copied).withColumn("_row", F.monotonically_increasing_id()), "copied", **GROUPS)
    kept = materialise(cut(kept), "kept", **GROUPS)
    weights = {r[0]: r[1] for r in copied.groupBy("_part").agg(F.sum(row_bytes(copied.drop("_part", "_row")))).collect()}
    path = scratch(spark, "copies")

    add = lambda df: df.select(shape.names).write.mode("append").options(**GROUPS).parquet(path)
    meet = lambda copy, rest, how: add(_joined(*((copy, rest) if left else (rest, copy)), keys, how))

    for p, blocks in copies(weights, parts, most):
        mine, theirs = (df.where(F.col("_part") == p).drop("_part") for df in (copied, kept))
        if blocks == 1 or semi:
            meet(F.broadcast(mine.drop("_row")), theirs, how)
            continue
        for i in range(blocks):
            meet(F.broadcast(mine.where(F.col("_row") % blocks == i).drop("_row")), theirs, "inner")
        if how != "inner":
            known = mine.select(*keys).distinct()
            alone = theirs.join(F.broadcast(known), [theirs[c] == known[c] for c in keys], "left_anti")
            add(alone.withColumns({f.name: F.lit(None).cast(f.dataType) for f in shape if f.name not in theirs.columns}))
    return spark.read.schema(shape).parquet(path)


def execute(kind: str, left: DataFrame, right: DataFrame, on=None, how: str = "inner", k: float = 1, n: int | None = None, most: int = BROADCAST_BYTES) -> DataFrame:
    """The join under a topology, over plain DataFrames.

    A side is broadcast in one copy if it fits ``most`` bytes and the memory there is (``session.copy_bytes``), else
    in several, one after the other (``in_copies``); one row over ``most`` is refused. ``k`` merges or splits the
    partitions of a symmetric join, and merges S to k groups in a full cross. A cross join takes no key;
    a natural one takes the columns that both sides have.
    """
    n = n or partitions(left.sparkSession)
    if how != "cross":
        on = join_keys(left, right, on, how)
    how = kind_of(how)
    if not is_legal(kind, how):
        raise ValueError(f"{kind} cannot compute a {how} join without repeated rows")
    if how.startswith("right_"):
        mirror = {"broadcast_left": "broadcast_right", "broadcast_right": "broadcast_left"}.get(kind, kind)
        return execute(mirror, right, left, [(y, x) for x, y in key_pairs(on)], how.replace("right", "left"), k, n, most)
    side = {"broadcast_left": "left", "broadcast_right": "right"}.get(kind)
    if side:
        small, fits = left if side == "left" else right, copy_bytes(left.sparkSession, most)
        if not surely_fits(small, fits):
            named = Sides(*(df.toDF(*(f"{x}{i}" for i in range(len(df.columns)))) for x, df in (("l", left), ("r", right))), [], left.columns, right.columns) if how == "cross" else Sides.of(left, right, on)
            rows = getattr(named, side)
            total, widest = rows.agg(F.sum(row_bytes(rows)), F.max(row_bytes(rows))).first()
            if (widest or 0) > most:
                raise TooLarge(f"{kind}: a row of the side to copy is over {most} bytes; use the symmetric topology or a skew join")
            if (total or 0) > fits:
                how = "inner" if how == "cross" else how
                return named.output(in_copies(named, side, how, total, fits), how)
    if how == "cross":
        if kind == "serial":
            return left.coalesce(1).crossJoin(right.coalesce(1))
        sides = {"broadcast_left": (F.broadcast(left), right), "broadcast_right": (left, F.broadcast(right)), "full_cross": (left, right.hint("shuffle_replicate_nl"))}
        return sides[kind][0].crossJoin(sides[kind][1])
    s = Sides.of(left, right, on)
    joined = lambda l, r, keys: _joined(l, r, keys, how)
    if kind == "serial":
        return s.output(joined(s.left.coalesce(1), s.right.coalesce(1).hint("merge"), s.keys), how)
    if kind == "broadcast_right":
        return s.output(joined(s.left, F.broadcast(s.right), s.keys), how)
    if kind == "broadcast_left":
        return s.output(joined(F.broadcast(s.left), s.right, s.keys), how)
    if kind == "full_cross" and k > 1:
        # Every row of T goes to its own stripe and all k groups, every row of S to its group and all stripes.
        number = lambda df, m, seed: F.pmod(F.xxhash64(*hashable(df), F.lit(seed)), F.lit(m)).cast("int")
        every = lambda m: F.explode(F.sequence(F.lit(0), F.lit(int(m) - 1)))
        l = s.left.withColumn("_stripe", number(s.left, n, 3)).withColumn("_group", every(k))
        r = s.right.withColumn("_group", number(s.right, int(k), 5)).withColumn("_stripe", every(n))
        l, r = (d.withColumn("_p", F.col("_stripe") * int(k) + F.col("_group")).drop("_stripe", "_group").repartitionById(n * int(k), F.col("_p")) for d in (l, r))
        return s.output(joined(l.hint("merge"), r, [*s.keys, "_p"]), how)
    if kind == "full_cross":
        return s.output(joined(s.left, s.right.hint("shuffle_replicate_nl"), s.keys), how)
    if kind != "symmetric":
        raise ValueError(kind)
    if k == 1:
        return s.output(joined(s.left.hint("merge"), s.right, s.keys), how)
    # Merged or split hash partitions: the group takes part in the join key, so one shuffle places it exactly.
    part = F.pmod(F.hash(s.keys[0]), F.lit(n))
    if k < 1:
        tasks = max(1, round(n * k))
        group = F.floor(part * tasks / n).cast("int")
    else:
        tasks = n * int(k)
        group = (part * int(k) + F.pmod(F.xxhash64(*s.keys[-1:]), F.lit(int(k)))).cast("int")
    l, r = (d.withColumn("_p", group).repartitionById(tasks, F.col("_p")) for d in (s.left, s.right))
    return s.output(joined(l.hint("merge"), r, [*s.keys, "_p"]), how)
