"""Partial-cross joins: a pruned graph of fragment pairs, joined without moving the data.

The manifests' bounds tell which fragments can hold equal keys. Only a list of node
descriptions is shuffled; each task reads its fragments where they lie and joins
them in Arrow batches.
"""

from __future__ import annotations

import datetime
import heapq
import time
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from ..keys import key_pairs, kind_of
from ..session import UNPACKED
from ..sources.layout import Layout, located, order_key
from .keyindex import KeyIndex
from .topology import aligned_prefix, is_legal

#: Most bytes in memory of a node's inner side where it is held whole; beyond it, it is streamed in order, or the node refused.
NODE_BYTES = 1 << 30
#: Fragments up to which the graph is made on the driver; beyond it, by a join of the manifests.
DRIVER_FRAGMENTS = 100_000
#: Borders that the manifests are cut at for their join.
BORDERS = 1024
BATCH_ROWS = 1 << 16
Predicate = "list[tuple[str, str, object]]"
_OPS = {"<": "__lt__", "<=": "__le__", ">": "__gt__", ">=": "__ge__", "==": "__eq__"}


def possible(f, cols: tuple[str, ...], predicate) -> bool:
    """Can a fragment hold rows that satisfy a conjunction of comparisons?

    By its bounds on the first range column, and on each further one while those before have one value.
    """
    for c, op, v in predicate or []:
        at = cols.index(c) if c in cols else -1
        if at < 0 or tuple(f.lo[:at]) != tuple(f.hi[:at]) or f.lo[at] is None or f.hi[at] is None:
            continue
        lo, hi = f.lo[at], f.hi[at]
        if (op == "<" and lo >= v) or (op == "<=" and lo > v) or (op == ">" and hi <= v) or (op == ">=" and hi < v) or (op == "==" and not lo <= v <= hi):
            return False
    return True


def declared(t: Layout, s: Layout) -> set[tuple[int, int]]:
    """Pairs that constraints of either layout rule out, as positions in the lists of fragments."""
    at = [{f.part_id: i for i, f in enumerate(x.fragments)} for x in (t, s)]
    pairs = {(a, b) for a, b in t.constraints.get("never", [])} | {(a, b) for b, a in s.constraints.get("never", [])}
    return {(at[0][a], at[1][b]) for a, b in pairs if a in at[0] and b in at[1]}


def prune(t: Layout, s: Layout, on, t_predicate=None, s_predicate=None, never: set[tuple[int, int]] = frozenset()) -> list[tuple[int, int]]:
    """Pairs (T fragment, S fragment) that can hold equal keys; positions in the lists of fragments.

    Bounds are cut to the aligned prefix and closed at both ends, so neighbours may
    overlap. ``never`` holds pairs that are ruled out beside those that the layouts declare. A sweep over
    the sorted bounds: its work is in proportion to the fragments and the pairs found.
    """
    width, never = aligned_prefix(t, s, on), set(never) | declared(t, s)
    left = [(i, f) for i, f in enumerate(t.fragments) if possible(f, t.range_cols, t_predicate)]
    right = [(i, f) for i, f in enumerate(s.fragments) if possible(f, s.range_cols, s_predicate)]
    if width == 0:
        return [(i, j) for i, _ in left for j, _ in right if (i, j) not in never]
    cut = lambda v: order_key(v[:width])
    events = sorted([(cut(f.lo), 0, i, cut(f.hi)) for i, f in left] + [(cut(f.lo), 1, i, cut(f.hi)) for i, f in right])
    live: tuple[list, list] = ([], [])
    out = []
    for lo, side, i, hi in events:
        other = live[1 - side]
        while other and other[0][0] < lo:
            heapq.heappop(other)
        out += [(i, j) if side == 0 else (j, i) for _, j in other]
        heapq.heappush(live[side], (hi, i))
    return sorted(set(out) - set(never))


def graph_table(t: DataFrame, s: DataFrame, t_cols: list[str], s_cols: list[str], borders: int = BORDERS) -> DataFrame:
    """``prune`` as a join of two manifests: t_part, t_path, s_part, s_path of the pairs that can hold equal keys.

    ``t_cols`` and ``s_cols`` are the aligned prefix. A bounded sample of the lower bounds cuts
    the order of keys into stretches; fragments meet where they share a stretch, and a pair
    that shares several meets in the first of them.
    """
    kinds = [t.schema["lo"].dataType[c].dataType for c in t_cols]
    bound = lambda side, cols: F.struct(*(F.col(f"{side}.`{c}`").alias(f"b{i}") for i, c in enumerate(cols)))
    some = t.select(bound("lo", t_cols).alias("b")).orderBy(F.xxhash64("b"), "b").limit(borders).collect()
    cuts = sorted({tuple(r.b) for r in some}, key=order_key)

    def cut(m: DataFrame, cols: list[str], x: str) -> DataFrame:
        m = m.select(F.col("part_id").alias(f"{x}_part"), F.col("path").alias(f"{x}_path"), bound("lo", cols).alias(f"{x}_lo"), bound("hi", cols).alias(f"{x}_hi"))
        m = located(located(m, F.col(f"{x}_lo"), cuts, kinds, f"{x}_from"), F.col(f"{x}_hi"), cuts, kinds, "_to")
        return m.withColumn("_stretch", F.explode(F.sequence(F.col(f"{x}_from"), F.col("_to")))).drop("_to")

    both = cut(t, t_cols, "t").join(cut(s, s_cols, "s"), "_stretch")
    met = (F.col("t_lo") <= F.col("s_hi")) & (F.col("s_lo") <= F.col("t_hi")) & (F.col("_stretch") == F.greatest("t_from", "s_from"))
    return both.where(met).select("t_part", "t_path", "s_part", "s_path")


@dataclass(frozen=True)
class Node:
    """Fragments that meet in one task; ``split`` (k, j): only the j-th of k shares of their keys."""

    t: tuple[int, ...]
    s: tuple[int, ...]
    split: tuple[int, int] = (1, 0)


def group(graph: list[tuple[int, int]], t: Layout, s: Layout, by: str = "left", target_bytes: int | None = None, k: int | None = None) -> list[Node]:
    """Join tasks from pairs: one per pair, per left or right fragment, or per connected component.

    ``target_bytes`` merges neighbouring nodes up to a size (partial merge). With ``k``, S is
    merged to k groups of neighbours, and each T fragment has a node with each group.
    """
    if k is not None:
        meets, size = defaultdict(list), max(1, -(-len(s.fragments) // k))
        for a, b in graph:
            meets[a, b // size].append(b)
        nodes = [Node((a,), tuple(sorted(m))) for (a, _), m in sorted(meets.items())]
    elif by == "pair":
        nodes = [Node((a,), (b,)) for a, b in graph]
    elif by in ("left", "right"):
        own, many = (0, len(t.fragments)) if by == "left" else (1, len(s.fragments))
        meets = defaultdict(list)
        for e in graph:
            meets[e[own]].append(e[1 - own])
        nodes = [Node((i,), tuple(meets[i])) if by == "left" else Node(tuple(meets[i]), (i,)) for i in range(many)]
    elif by == "component":
        parent = {("t", i): ("t", i) for i in range(len(t.fragments))} | {("s", i): ("s", i) for i in range(len(s.fragments))}

        def find(x):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for a, b in graph:
            parent[find(("s", b))] = find(("t", a))
        sets = defaultdict(lambda: ([], []))
        for side, i in parent:
            sets[find((side, i))][side == "s"].append(i)
        nodes = [Node(tuple(sorted(a)), tuple(sorted(b))) for a, b in sets.values()]
    else:
        raise ValueError(by)
    if target_bytes and by != "pair" and k is None:
        nodes = _merged(nodes, t, s, target_bytes)
    return nodes


def _merged(nodes: list[Node], t: Layout, s: Layout, target: int) -> list[Node]:
    out: list[Node] = []
    size = lambda n: sum(t.fragments[i].bytes for i in n.t) + sum(s.fragments[i].bytes for i in n.s)
    for n in nodes:
        if out and size(both := Node(tuple(sorted({*out[-1].t, *n.t})), tuple(sorted({*out[-1].s, *n.s})))) <= target:
            out[-1] = both
        else:
            out.append(n)
    return out


def node_table(t: Layout, s: Layout, nodes: list[Node]) -> DataFrame:
    """The graph as a table: node_id, side, part_id, path."""
    rows = [(n, x, f.part_id, f.path) for n, node in enumerate(nodes) for x, lay, ids in (("T", t, node.t), ("S", s, node.s)) for f in (lay.fragments[i] for i in ids)]
    return t.df.sparkSession.createDataFrame(rows, "node_id int, side string, part_id int, path string")


def output_schema(t: Layout, s: Layout, on, how: str) -> tuple[StructType, list[str], list[str]]:
    """Key columns named alike come once, from the left; other clashes are refused."""
    if how in ("left_semi", "left_anti"):
        return t.schema, t.df.columns, []
    if how in ("right_semi", "right_anti"):
        return s.schema, [], s.df.columns
    same = {x for x, y in key_pairs(on) if x == y}
    keep = [c for c in s.df.columns if c not in same]
    clash = set(keep) & set(t.df.columns)
    if clash:
        raise ValueError(f"columns on both sides: {sorted(clash)}; rename one")
    fields = [f for f in t.schema] + [f for f in s.schema if f.name in keep]
    return StructType([type(f)(f.name, f.dataType, True) for f in fields]), t.df.columns, keep


def _preserved(how: str) -> set[str]:
    return {"left": {"T"}, "left_anti": {"T"}, "right": {"S"}, "right_anti": {"S"}, "full": {"T", "S"}}.get(how, set())


def join(
    t: Layout, s: Layout, on, how: str = "inner", by: str = "left", algorithm: str = "hash", engine: str = "fragments",
    t_predicate=None, s_predicate=None, target_bytes: int | None = None, batch_rows: int = BATCH_ROWS, full_cross: bool = False,
    k: int | None = None, never: set[tuple[int, int]] = frozenset(), graph: str = "auto",
) -> DataFrame:
    """The join over a pruned graph (or the complete one). ``by`` must be legal for ``how``.

    ``algorithm``: ``hash`` holds a node's inner side and looks every outer batch up in one
    table built once, ``merge`` walks both sides in key order and holds only the stretch
    that an outer batch spans, ``index`` looks the batch's keys up in the inner files
    through their statistics. ``k`` merges S to k groups (inner joins). With
    ``engine='catalyst'`` the same graph runs as a join on key and node (it shuffles); it
    is taken where the files' scheme is one that only Spark reads. ``graph='table'`` prunes
    by a join of the manifests instead of on the driver, for nodes by pair or left.
    """
    how = kind_of(how)
    if not is_legal("pair" if k is not None else by, how):
        raise ValueError(f"nodes by {by} cannot compute a {how} join without repeated rows")
    width = aligned_prefix(t, s, on)
    many = len(t.fragments) + len(s.fragments) > DRIVER_FRAGMENTS and not (full_cross or target_bytes or k or t.constraints or s.constraints or never)
    if graph == "table" or graph == "auto" and many and width and by in ("pair", "left") and engine == "fragments":
        return _run(t, s, on, how, algorithm, _nodes_by_join(t, s, on, by, how, width), t_predicate, s_predicate, batch_rows)
    pairs = [(i, j) for i in range(len(t.fragments)) for j in range(len(s.fragments))] if full_cross else prune(t, s, on, t_predicate, s_predicate, never)
    nodes = group(pairs, t, s, by, target_bytes, k)
    kept = _preserved(how)
    nodes = [n for n in nodes if (n.t and n.s) or (n.t and "T" in kept) or (n.s and "S" in kept)]
    if engine == "catalyst" or not _arrow_reads(t, s):
        return _catalyst(t, s, on, how, nodes, t_predicate, s_predicate, output_schema(t, s, on, how)[0])
    return _over_nodes(t, s, on, how, algorithm, nodes, t_predicate, s_predicate, batch_rows)


def join_hashed(t: Layout, s: Layout, on, how: str = "inner", k: float = 1, algorithm: str = "hash", t_predicate=None, s_predicate=None) -> DataFrame:
    """Pairwise join of two layouts in as many hash buckets, where they lie.

    ``k`` below 1 merges neighbouring buckets into one task (partial merge), ``k`` above 1
    splits every bucket into k shares of its keys, each task reading its share of the
    bucket's own files (partial repartition). Nothing is shuffled.
    """
    how, n = kind_of(how), t.constraints.get("buckets")
    if not n or n != s.constraints.get("buckets"):
        raise ValueError("both sides must lie in the same number of hash buckets")
    pairs = key_pairs(on)
    if [x for x, _ in pairs] != list(t.range_cols) or [y for _, y in pairs] != list(s.range_cols):
        raise ValueError("the buckets must be of the join's keys")
    if any(t.schema[x].dataType != s.schema[y].dataType for x, y in pairs):
        raise ValueError("hashes of different types do not meet")
    wide, split = max(1, round(1 / k)) if k < 1 else 1, int(k) if k > 1 else 1
    held: dict = defaultdict(lambda: ([], []))
    for side, x in enumerate((t, s)):
        for i, f in enumerate(x.fragments):
            held[f.part_id // wide][side].append(i)
    nodes = [Node(tuple(a), tuple(b), (split, j)) for _, (a, b) in sorted(held.items()) for j in range(split)]
    kept = _preserved(how)
    nodes = [x for x in nodes if (x.t and x.s) or (x.t and "T" in kept) or (x.s and "S" in kept)]
    return _over_nodes(t, s, on, how, algorithm, nodes, t_predicate, s_predicate, BATCH_ROWS)


def _arrow_reads(t: Layout, s: Layout) -> bool:
    try:
        for f in (*t.fragments[:1], *s.fragments[:1]):
            _opened(f.path)
    except (pa.ArrowInvalid, pa.ArrowNotImplementedError, OSError):
        return False
    return True


def _opened(path: str) -> tuple[pafs.FileSystem, str]:
    """A file's file system and its path there. Names that only Hadoop knows go by the public one."""
    for hadoop, public in (("s3a://", "s3://"), ("s3n://", "s3://")):
        if path.startswith(hadoop):
            path = public + path[len(hadoop) :]
    return pafs.FileSystem.from_uri(path.replace(" ", "%20"))


def _streams(s: Layout, on, how: str) -> bool:
    """Can the inner side be walked in order? Its first sort column must be the first key, of a type that sorts alike everywhere."""
    first = key_pairs(on)[0][1]
    kind = s.schema[first].dataType.simpleString()
    plain = kind in ("tinyint", "smallint", "int", "bigint", "string", "date", "timestamp", "timestamp_ntz") or kind.startswith("decimal")
    return bool(s.sort_cols) and s.sort_cols[0] == first and bool(s.range_cols) and s.range_cols[0] == first and plain and how in ("inner", "left", "left_semi", "left_anti")


def _over_nodes(t: Layout, s: Layout, on, how, algorithm, nodes: list[Node], t_pred, s_pred, batch_rows) -> DataFrame:
    spark = t.df.sparkSession
    if not nodes:
        return spark.createDataFrame([], output_schema(t, s, on, how)[0])
    streams = _streams(s, on, how) and all(n.split == (1, 0) for n in nodes)
    heavy = [n for n in nodes if sum(s.fragments[i].bytes for i in n.s) * UNPACKED > NODE_BYTES]
    if heavy and algorithm == "hash" and streams:
        algorithm = "merge"  # the same rows, in bounded memory
    elif heavy and not (algorithm == "index" or algorithm == "merge" and streams):
        raise ValueError(f"{len(heavy)} nodes hold more than {NODE_BYTES} bytes of the inner side: use finer fragments, by='pair', or the symmetric graph")
    by_lo = lambda x, ids: sorted(ids, key=lambda i: order_key(x.fragments[i].lo))
    rows = [
        (i, [t.fragments[x].path for x in by_lo(t, n.t)], [s.fragments[x].path for x in by_lo(s, n.s)], *n.split) for i, n in enumerate(nodes)
    ]
    plan = spark.createDataFrame(rows, "node_id int, t array<string>, s array<string>, k int, j int").repartitionById(len(rows), F.col("node_id"))
    return _run(t, s, on, how, algorithm, plan, t_pred, s_pred, batch_rows)


def _nodes_by_join(t: Layout, s: Layout, on, by: str, how: str, width: int) -> DataFrame:
    """The nodes as a table, made from the manifests alone."""
    tm, sm = t.manifest(), s.manifest()
    pairs = graph_table(tm, sm, list(t.range_cols[:width]), list(s.range_cols[:width]))
    if by == "pair":
        out = pairs.select(F.array("t_path").alias("t"), F.array("s_path").alias("s"))
    elif by == "left":
        met = pairs.groupBy("t_path").agg(F.array_sort(F.collect_list(F.struct("s_part", "s_path"))).alias("m"))
        kind = "left" if "T" in _preserved(how) else "inner"
        out = tm.join(met, tm["path"] == met["t_path"], kind).select(F.array("path").alias("t"), F.coalesce(F.col("m.s_path"), F.array().cast("array<string>")).alias("s"))
    else:
        raise ValueError("a graph by a join of manifests has nodes by pair or by left")
    number = F.monotonically_increasing_id().alias("node_id")
    return out.select(number, "t", "s", F.lit(1).alias("k"), F.lit(0).alias("j")).repartition(max(1, len(t.fragments)), "t")


#: CPU seconds and bytes that fragment joins took in Python workers, which the engine's own task metrics do not have.
_work: dict = {}


def work(spark) -> tuple:
    """The accumulators of this session: (CPU seconds, bytes of the files read)."""
    sc = spark.sparkContext
    if sc.applicationId not in _work:
        _work[sc.applicationId] = sc.accumulator(0.0), sc.accumulator(0)
    return _work[sc.applicationId]


def _run(t: Layout, s: Layout, on, how, algorithm, plan: DataFrame, t_pred, s_pred, batch_rows) -> DataFrame:
    schema, t_cols, s_cols = output_schema(t, s, on, how)
    job = _Job(
        key_pairs(on), how, algorithm, _streams(s, on, how), to_arrow_schema(t.schema), to_arrow_schema(s.schema), t_cols, s_cols, to_arrow_schema(schema),
        t_pred, s_pred, batch_rows,
    )
    cpu, read = work(t.df.sparkSession)

    def run(batches):
        began = time.process_time()
        for batch in batches:
            for row in batch.to_pylist():
                for path in (*row["t"], *row["s"]):
                    fs, name = _opened(path)
                    read.add(fs.get_file_info(name).size)
                yield from job.node(row["t"], row["s"], (row["k"], row["j"]))
        cpu.add(time.process_time() - began)

    return plan.mapInArrow(run, schema)


class _Stream:
    """The inner rows in the order of their first key; only a stretch of them is held."""

    def __init__(self, files, column: str, empty: pa.Table):
        self.files, self.column, self.empty = files, column, empty
        self.restart()

    def restart(self) -> None:
        self.source, self.held, self.dropped, self.done = self.files(), [], None, False

    def window(self, lo, hi) -> pa.Table:
        """All rows whose first key is from ``lo`` to ``hi``."""
        if self.dropped is not None and lo <= self.dropped:
            self.restart()
        while not self.done and (not self.held or self._last(self.held[-1]) <= hi):
            batch = next(self.source, None)
            if batch is None:
                self.done = True
                break
            part = pa.Table.from_batches([batch])
            part = part.filter(pc.is_valid(part.column(self.column)))
            if part.num_rows:
                self.held.append(part)
        while self.held and self._last(self.held[0]) < lo:
            self.dropped = self._last(self.held.pop(0))
        if not self.held:
            return self.empty
        whole = pa.concat_tables(self.held)
        c = whole.column(self.column)
        return whole.filter(pc.and_(pc.greater_equal(c, lo), pc.less_equal(c, hi)))

    def _last(self, part: pa.Table):
        return part.column(self.column)[-1].as_py()


class _Job:
    """What one task does with its nodes."""

    def __init__(self, pairs, how, algorithm, streams, t_schema, s_schema, t_cols, s_cols, out, t_pred, s_pred, batch_rows):
        self.pairs, self.how, self.algorithm, self.streams = pairs, how, algorithm, streams
        self.t_schema, self.s_schema, self.t_cols, self.s_cols, self.out = t_schema, s_schema, t_cols, s_cols, out
        self.t_pred, self.s_pred, self.batch_rows = t_pred, s_pred, batch_rows

    @staticmethod
    def dataset(paths: list[str]) -> ds.Dataset:
        at = [_opened(p) for p in paths]
        return ds.dataset([p for _, p in at], filesystem=at[0][0], format="parquet")

    @staticmethod
    def condition(pred, schema: pa.Schema):
        out = None
        for c, op, v in pred or []:
            kind = schema.field(c).type
            if isinstance(v, datetime.datetime) and v.tzinfo and kind.tz is None:
                v = v.astimezone(datetime.timezone.utc).replace(tzinfo=None)  # files hold instants in UTC
            e = getattr(ds.field(c), _OPS[op])(pa.scalar(v, kind))
            out = e if out is None else out & e
        return out

    def keys(self, table: pa.Table, side: int) -> list:
        """Key columns of common types; negative zero is zero."""
        cols = []
        for x, y in self.pairs:
            a, b = self.t_schema.field(x).type, self.s_schema.field(y).type
            kind = a if a == b else _wider(a, b)
            c = table.column(y if side else x).cast(kind)
            cols.append(pc.add(c, pa.scalar(0.0, kind)) if pa.types.is_floating(kind) else c)
        return cols

    def share(self, table: pa.Table, side: int, split: tuple[int, int]) -> pa.Table:
        """The rows of one of k shares of the keys, by a hash of the last key that is the same everywhere; null keys are of the first."""
        k, j = split
        if k == 1 or not table.num_rows:
            return table
        c = self.keys(table, side)[-1]
        ok = pc.is_valid(c).to_numpy(zero_copy_only=False)
        if pa.types.is_integer(c.type):
            values = pc.fill_null(c, 0).cast(pa.int64()).to_numpy(zero_copy_only=False)
        else:
            values = c.cast(pa.string()).to_numpy(zero_copy_only=False).astype(object)
            values[~ok] = ""
        own = np.where(ok, pd.util.hash_array(values) % np.uint64(k), 0)
        return table.filter(pa.array(own == j))

    def shaped(self, t: pa.Table | None, ti, s: pa.Table | None, si) -> list[pa.RecordBatch]:
        n = len(ti) if ti is not None else len(si)
        cols = []
        same = {x: y for x, y in self.pairs if x == y}
        for f in self.out:
            if f.name in self.t_cols and ti is not None and t is not None:
                c = t.column(f.name).take(ti)
            elif f.name in self.s_cols and si is not None and s is not None:
                c = s.column(f.name).take(si)
            elif f.name in same and s is not None and ti is None:
                c = s.column(same[f.name]).take(si)
            else:
                c = pa.nulls(n, f.type)
            cols.append(c.cast(f.type))
        return pa.table(cols, schema=self.out).to_batches(max_chunksize=self.batch_rows)

    def node(self, t_paths: list[str], s_paths: list[str], split: tuple[int, int] = (1, 0)):
        s_empty, inner, seek, stream, index = self.s_schema.empty_table(), self.s_schema.empty_table(), None, None, None
        one_way = self.how in ("inner", "left", "left_semi", "left_anti")
        if s_paths:
            data = self.dataset(s_paths)
            where = self.condition(self.s_pred, data.schema)
            if self.algorithm == "index" and one_way and split == (1, 0):
                seek = data
            elif self.algorithm == "merge" and self.streams and split == (1, 0):
                files = [self.dataset([p]) for p in s_paths]
                stream = _Stream(
                    lambda: (b for f in files for b in f.to_batches(filter=where, batch_size=self.batch_rows, use_threads=False) if b.num_rows),
                    self.pairs[0][1], s_empty,
                )
            else:
                inner = self.share(data.to_table(filter=where), 1, split)
        if seek is None and stream is None:
            index = KeyIndex(self.keys(inner, 1))  # once, whatever the number of outer batches
        met = np.zeros(inner.num_rows, bool)
        for path in t_paths:
            data = self.dataset([path])
            for batch in data.to_batches(filter=self.condition(self.t_pred, data.schema), batch_size=self.batch_rows, use_threads=False):
                t = self.share(pa.Table.from_batches([batch]), 0, split)
                if t.num_rows:
                    yield from self.outer(t, inner, index, met, seek, stream)
        if self.how in ("right", "full", "right_anti"):
            yield from self.shaped(None, None, inner, np.flatnonzero(~met))
        elif self.how == "right_semi":
            yield from self.shaped(None, None, inner, np.flatnonzero(met))

    def outer(self, t: pa.Table, inner: pa.Table, index, met: np.ndarray, seek, stream):
        """What one batch of the outer side gives."""
        keys = self.keys(t, 0)
        if seek is not None:
            inner = self.looked_up(seek, keys)
        elif stream is not None:
            first = pc.drop_null(t.column(self.pairs[0][0]))
            kind = self.s_schema.field(self.pairs[0][1]).type
            lo, hi = (pc.min(first).cast(kind).as_py(), pc.max(first).cast(kind).as_py()) if len(first) else (None, None)
            inner = stream.window(lo, hi) if len(first) else stream.empty
        if index is None:
            index = KeyIndex(self.keys(inner, 1))
        groups = index.groups(keys)
        if self.how in ("left_semi", "left_anti"):
            hit = groups >= 0
            yield from self.shaped(t, np.flatnonzero(hit if self.how == "left_semi" else ~hit), None, None)
            return
        if self.how in ("right", "full", "right_semi", "right_anti"):
            found = np.unique(groups[groups >= 0])
            for g in found:
                met[index.order[index.start[g] : index.start[g] + index.count[g]]] = True
        if self.how in ("right_semi", "right_anti"):
            return
        for ti, si in index.pairs(groups):
            yield from self.shaped(t, ti, inner, si)
        if self.how in ("left", "full"):
            yield from self.shaped(t, np.flatnonzero(groups < 0), None, None)

    def looked_up(self, data: ds.Dataset, keys: list) -> pa.Table:
        """Inner rows that can match a batch: statistics skip row groups, the key list skips rows."""
        cond = self.condition(self.s_pred, data.schema)
        for i, (_, y) in enumerate(self.pairs):
            c = keys[i].cast(self.s_schema.field(y).type)
            values = pc.unique(pc.drop_null(c))
            if not len(values):
                return self.s_schema.empty_table()
            e = (ds.field(y) >= pc.min(values)) & (ds.field(y) <= pc.max(values)) & ds.field(y).isin(values)
            cond = e if cond is None else cond & e
        return data.to_table(filter=cond)


def _wider(a: pa.DataType, b: pa.DataType) -> pa.DataType:
    if pa.types.is_integer(a) and pa.types.is_integer(b):
        return a if a.bit_width >= b.bit_width else b
    if (pa.types.is_integer(a) or pa.types.is_floating(a)) and (pa.types.is_integer(b) or pa.types.is_floating(b)):
        return pa.float64()
    return a


def _catalyst(t: Layout, s: Layout, on, how, nodes: list[Node], t_pred, s_pred, schema) -> DataFrame:
    """The graph as an ordinary join on key and node."""
    spark = t.df.sparkSession

    def tagged(lay: Layout, pred, ids) -> DataFrame:
        rows = [(lay.fragments[i].path, n) for n, node in enumerate(nodes) for i in ids(node)]
        where = spark.createDataFrame(rows, "_path string, _node int")
        out = lay.df.withColumn("_path", F.col("_metadata.file_path"))
        for c, op, v in pred or []:
            out = out.where(getattr(F.col(c), _OPS[op])(F.lit(v)))
        return out.join(F.broadcast(where), "_path").drop("_path")

    left, right = tagged(t, t_pred, lambda n: n.t), tagged(s, s_pred, lambda n: n.s)
    pairs = key_pairs(on)
    cond = left["_node"] == right["_node"]
    for x, y in pairs:
        cond = cond & (left[x] == right[y])
    if how.startswith("right_"):
        return right.join(left, cond, how.replace("right", "left")).drop("_node")
    j = left.join(right, cond, how)
    if how.startswith("left_"):
        return j.drop("_node")
    same = {x for x, y in pairs if x == y}
    t_out = [(F.coalesce(left[c], right[c]) if c in same else left[c]).alias(c) for c in t.df.columns]
    return j.select(*t_out, *(right[c] for c in s.df.columns if c not in same))


def graph_stats(t: Layout, s: Layout, nodes: list[Node]) -> dict:
    """Bytes that a graph reads against the bytes of the tables."""
    read = sum(t.fragments[i].bytes for n in nodes for i in n.t) + sum(s.fragments[i].bytes for n in nodes for i in n.s)
    return {"nodes": len(nodes), "bytes_read": read, "read_amplification": read / max(1, t.bytes + s.bytes)}
