"""Exact substring dedup through suffix arrays built with difference covers.

A byte goes if it is covered by a string of ``LENGTH`` bytes that also starts earlier.
Only text that can repeat is sorted. Every such string contains the smallest of its
k-gram hashes (an anchor), equal strings contain it at the same place, and so the
strings around one anchor are a problem of their own:

1. anchors of all texts, with a digest of the stretch whose strings chose them, are
   dealt by anchor. Stretches that equal an earlier one go whole, and anchors met
   once cannot repeat;
2. the different stretches of one anchor are dealt by anchor, and each task sorts
   their suffixes: triples at two of three positions are named in order, the string
   of names is sorted by recursion, the remaining suffixes follow from those and are
   merged, and adjacent suffixes are compared over their first ``LENGTH`` bytes; an
   anchor with too many different stretches for a task is split string by string;
3. what is covered is merged document by document.

Defined results: null counts as empty; texts shorter than ``LENGTH`` bytes lose
nothing; equal texts lose all but the first (smallest doc_id); rows that repeat a
doc_id and its text are one document, with the same result; different texts of one
doc_id are documents of their own, in the order of their digests; rows without an id
have no place in the order, so they lose nothing and nothing is lost to them; other
columns are ignored by ``report`` and kept by ``dedup``.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType

from .common import bounded_batches, map_rows, materialise, named_rows, partitions

LENGTH, GRAM = 100, 40
#: Bytes of text that a task scans at once (positions take 20 bits), records that it holds, bytes that one sort takes.
PIECE, FLUSH, SORT = 1 << 19, 200_000, 1 << 20
#: Different stretches of one anchor that one task sorts; anchors with more are split string by string.
HEAVY = 1000
#: Bytes of text whose records one task gathers, nearly, and bytes of text for a byte of a compressed file.
TASK_BYTES, COMPRESSED = 1 << 28, 4

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Hashes:
    """Hashes of any stretch of a buffer from two look-ups: sums of letters times powers, modulo 2**64."""

    def __init__(self, most: int):
        self.letter = _mix(np.arange(1, 257, dtype=np.uint64) * _U(_BASE)) | _U(1)
        inverse = pow(_BASE, -1, 2**64)
        self.power, self.back = (np.full(most + 1, x, np.uint64) for x in (_BASE, inverse))
        for p in (self.power, self.back):
            p[0] = 1
            np.multiply.accumulate(p, out=p)

    def load(self, raw: np.ndarray) -> None:
        self.sums = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum(self.letter[raw] * self.power[: len(raw)], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * self.back[start]


def anchors(raw: np.ndarray, ends: np.ndarray, hashes: Hashes):
    """(anchor hash, stretch digest, first start, last start) of every anchor in a buffer of texts.

    ``ends`` has the end of the text that each position belongs to.
    """
    n = len(raw) - LENGTH + 1
    if n <= 0:
        return (np.zeros(0, np.uint64),) * 2 + (np.zeros(0, np.int64),) * 2
    hashes.load(raw)
    at = np.arange(len(raw) - GRAM + 1)
    gram = hashes.of(at, at + GRAM)
    low = _U((1 << 20) - 1)
    value, span, width = (_mix(gram) & ~low) | at.astype(np.uint64), 1, LENGTH - GRAM + 1
    while span * 2 <= width:
        value, span = np.minimum(value[:-span], value[span:]), span * 2
    if span < width:
        value = np.minimum(value[: len(value) - (width - span)], value[width - span :])
    chosen = (value[:n] & low).astype(np.int64)
    start = np.arange(n)
    ok = start + LENGTH <= ends[:n]
    start, chosen = start[ok], chosen[ok]
    if not len(start):
        return (np.zeros(0, np.uint64),) * 2 + (np.zeros(0, np.int64),) * 2
    first = np.concatenate([[True], (chosen[1:] != chosen[:-1]) | (start[1:] != start[:-1] + 1)])
    last = np.concatenate([first[1:], [True]])
    s1, s2, a = start[first], start[last], chosen[first]
    digest = _mix(hashes.of(s1, s2 + LENGTH) + _mix(((a - s1) * 256 + (s2 - s1)).astype(np.uint64)))
    return _mix(gram[a] + _U(GRAM)), digest, s1, s2


BLOBS = StructType([StructField("p", IntegerType()), StructField("rows", BinaryType())])
_ROW = np.dtype([("anchor", "<u8"), ("digest", "<u8"), ("doc", "<i8"), ("start", "<u4"), ("more", "u1")])


def _order(r: np.ndarray) -> np.ndarray:
    """Records sorted by anchor, stretch, and place."""
    return r[np.lexsort((r["start"], r["doc"], r["digest"], r["anchor"]))]


def _covered(r: np.ndarray) -> tuple[list, ...]:
    return r["doc"], r["start"].astype(np.int64), r["start"].astype(np.int64) + r["more"] + LENGTH


FOUND = StructType([
    StructField("p", IntegerType()), StructField("rows", BinaryType()),
    StructField("doc", LongType()), StructField("start", LongType()), StructField("end", LongType()), StructField("anchor", LongType()),
])


def _found(doc, start, end, anchor=None, parts: int = 1) -> pa.RecordBatch:
    n = len(doc)
    return pa.RecordBatch.from_arrays(
        [
            pa.array(np.asarray(doc) % parts, pa.int32()), pa.nulls(n, pa.binary()), pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array(end, pa.int64()),
            pa.nulls(n, pa.int64()) if anchor is None else pa.array(anchor, pa.int64()),
        ], names=FOUND.names,
    )


def _packed(held: list[np.ndarray], parts: int):
    """Records of a task: earlier equal stretches speak for later ones, the rest is packed by anchor."""
    r = _order(np.concatenate(held))
    again = np.concatenate([[False], (r["anchor"][1:] == r["anchor"][:-1]) & (r["digest"][1:] == r["digest"][:-1])])
    if again.any():
        yield _found(*_covered(r[again]), parts=parts)
    r = r[~again]
    p = ((r["anchor"] >> _U(48)) * _U(parts) >> _U(16)).astype(np.int64)  # ascends with the anchors
    cut = np.searchsorted(p, np.arange(parts + 1))
    rows = [(i, r[a:b].tobytes()) for i, (a, b) in enumerate(zip(cut, cut[1:])) if b > a]
    n = len(rows)
    yield pa.RecordBatch.from_arrays(
        [pa.array([i for i, _ in rows], pa.int32()), pa.array([b for _, b in rows], pa.binary())] + [pa.nulls(n, pa.int64())] * 4, names=FOUND.names
    )


def scanned(docs: DataFrame, parts: int) -> DataFrame:
    """Anchors of all texts, packed by partition, and stretches already known to repeat."""

    def run(batches):
        hashes = Hashes(PIECE + (1 << 18))
        held, size = [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for ids, offs, ends, raw in _buffers(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    anchor, digest, s1, s2 = anchors(raw, ends, hashes)
                    if not len(s1):
                        continue
                    r = np.zeros(len(s1), _ROW)
                    r["anchor"], r["digest"], r["more"] = anchor, digest, s2 - s1
                    r["doc"], r["start"] = ids[s1], s1 + offs[s1]
                    held.append(r)
                    size += len(r)
                    if size > FLUSH:
                        yield from _packed(held, parts)
                        held, size = [], 0
        if size:
            yield from _packed(held, parts)

    bounded_batches(docs.sparkSession)
    return docs.select("doc_id", "text").mapInArrow(run, FOUND)


def _buffers(ids: list, texts: list):
    """Texts laid end to end in buffers of bounded size; a long text comes in pieces that overlap."""
    who, size = [], 0

    def out():
        lens = [len(raw) for _, _, raw in who]
        ends = np.repeat(np.cumsum(lens), lens)
        base = np.repeat(np.array([o for _, o, _ in who], np.int64) - np.cumsum([0, *lens[:-1]]), lens)
        return np.repeat(np.array([i for i, _, _ in who], np.int64), lens), base, ends, np.frombuffer(b"".join(r for _, _, r in who), np.uint8)

    for i, t in zip(ids, texts):
        raw = (t or "").encode("utf-8")
        if len(raw) < LENGTH or i is None:
            continue
        for at in range(0, len(raw) - LENGTH + 1, PIECE):
            piece = raw[at : at + PIECE + LENGTH - 1]
            if size + len(piece) > PIECE + LENGTH and who:
                yield out()
                who, size = [], 0
            who.append((i, at, piece))
            size += len(piece)
    if who:
        yield out()


def gathered(packed: DataFrame, parts: int) -> DataFrame:
    """Per anchor: stretches that equal an earlier one, and first ones that differ from others (anchor not null)."""

    def run(batches):
        held = []
        for batch in batches:
            blobs = batch.column(0)
            known = batch.filter(blobs.is_null())
            if known.num_rows:
                yield _found(*(known.column(i).to_numpy(zero_copy_only=False) for i in (1, 2, 3)))
            held += [np.frombuffer(b.as_py(), _ROW) for b in blobs.drop_null()]
        if not held:
            return
        r = np.concatenate(held)
        del held
        order = np.argsort(r["anchor"], kind="stable")
        a = r["anchor"][order]
        same = a[1:] == a[:-1]
        r = _order(r[order[np.concatenate([same, [False]]) | np.concatenate([[False], same])]])
        if not len(r):
            return
        again = np.concatenate([[False], (r["anchor"][1:] == r["anchor"][:-1]) & (r["digest"][1:] == r["digest"][:-1])])
        gone = r[again]
        for at in range(0, len(gone), 100_000):
            yield _found(*_covered(gone[at : at + 100_000]))
        r = r[~again]
        same = r["anchor"][1:] == r["anchor"][:-1]
        r = r[np.concatenate([same, [False]]) | np.concatenate([[False], same])]
        for at in range(0, len(r), 100_000):
            x = r[at : at + 100_000]
            yield _found(*_covered(x), x["anchor"].astype(np.int64))

    return packed.repartitionById(parts, F.col("p")).select("rows", "doc", "start", "end").mapInArrow(run, FOUND)


def suffix_array(s: np.ndarray) -> np.ndarray:
    """Order of the suffixes of ``s`` (positive integers), by a difference cover modulo 3."""
    n = len(s)
    if n < 4:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    t = np.concatenate([s.astype(np.int64), np.zeros(4, np.int64)])
    one = np.arange(1, n + (n % 3 == 1), 3)  # the extra place keeps the two halves of the names apart
    two = np.arange(2, n, 3)
    sample = np.concatenate([one, two])
    top = int(t.max()) + 1
    if top < 2_000_000:
        named, name = np.unique((t[sample] * top + t[sample + 1]) * top + t[sample + 2], return_inverse=True)
    else:
        _, pair = np.unique(t[sample] * top + t[sample + 1], return_inverse=True)
        named, name = np.unique(pair * top + t[sample + 2], return_inverse=True)
    rank = np.zeros(n + 4, np.int64)
    order = np.argsort(name, kind="stable") if len(named) == len(sample) else suffix_array(name + 1)
    rank[sample[order]] = np.arange(1, len(order) + 1)
    ordered = sample[order]
    ordered = ordered[ordered < n]
    zero = np.arange(0, n, 3)
    key = lambda i: t[i] * (n + 5) + rank[i + 1]
    zero = zero[np.argsort(key(zero), kind="stable")]
    ones, twos = ordered[ordered % 3 == 1], ordered[ordered % 3 == 2]
    long_key = lambda i: (_pair(t, i, top) * (n + 5)) + rank[i + 2]
    if top * top * (n + 5) < 2**62:
        before_two = np.searchsorted(long_key(twos), long_key(zero))
    else:
        _, code = np.unique(_pair(t, np.concatenate([twos, zero]), top), return_inverse=True)
        k2 = code * (n + 5) + rank[np.concatenate([twos, zero]) + 2]
        before_two = np.searchsorted(k2[: len(twos)], k2[len(twos) :])
    place = np.arange(len(zero)) + np.searchsorted(key(ones), key(zero)) + before_two
    out = np.empty(n, np.int64)
    free = np.ones(n, bool)
    out[place] = zero
    free[place] = False
    out[free] = ordered
    return out


def _pair(t: np.ndarray, i: np.ndarray, top: int) -> np.ndarray:
    return t[i] * top + t[i + 1]


def repeated_windows(texts: list[bytes], docs: np.ndarray, starts: np.ndarray):
    """(doc, start, end) of what is covered by strings that start earlier in any of the stretches."""
    sizes = np.array([len(t) + 1 for t in texts])
    s = np.frombuffer(b"\0".join(texts) + b"\0", np.uint8)
    s = s.astype(np.int64) + 1
    tails = np.cumsum(sizes) - 1
    s[tails] = 0
    s += 1  # separators are 1, letters 2 and more
    which = np.repeat(np.arange(len(texts)), sizes)
    at = np.arange(len(s))
    fits = at + LENGTH <= tails[which]
    order = suffix_array(s)
    order = order[fits[order]]
    if len(order) < 2:
        return (np.zeros(0, np.int64),) * 3
    same = np.ones(len(order) - 1, bool)
    for d in range(0, LENGTH, 4):  # adjacent prefixes, only while they agree
        live = np.flatnonzero(same)
        if not len(live):
            break
        a, b = order[live], order[live + 1]
        same[live] = (s[a + d] == s[b + d]) & (s[a + d + 1] == s[b + d + 1]) & (s[a + d + 2] == s[b + d + 2]) & (s[a + d + 3] == s[b + d + 3])
    name = np.concatenate([[0], np.cumsum(~same)])
    w = which[order]
    doc, place = docs[w], starts[w] + order - (tails - sizes + 1)[w]
    o = np.lexsort((place, doc, name))
    # The first place of a name stays; a place met twice (stretches may overlap) is one place.
    lead = np.concatenate([[True], name[o][1:] != name[o][:-1]])
    first = np.maximum.accumulate(np.where(lead, np.arange(len(o)), 0))
    later = (doc[o] != doc[o][first]) | (place[o] != place[o][first])
    doc, place = doc[o][later], place[o][later]
    if not len(doc):
        return (np.zeros(0, np.int64),) * 3
    o = np.lexsort((place, doc))
    doc, place = doc[o], place[o]
    new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (place[1:] > place[:-1] + LENGTH)])
    last = np.concatenate([new[1:], [True]])
    return doc[new], place[new], place[last] + LENGTH


STRETCH = StructType([StructField("anchor", LongType()), StructField("doc", LongType()), StructField("start", LongType()), StructField("raw", BinaryType())])
STRING = StructType([StructField("doc", LongType()), StructField("start", LongType()), StructField("string", BinaryType())])
SPAN = StructType([StructField("doc", LongType()), StructField("start", LongType()), StructField("end", LongType())])


def sorted_repeats(docs: DataFrame, open_rows: DataFrame, parts: int) -> DataFrame:
    """What the suffix arrays find among the different stretches of each anchor."""
    lists = open_rows.groupBy("doc").agg(F.collect_list(F.struct("start", "end", "anchor")).alias("todo"))
    texts = docs.join(lists, F.col("doc_id") == F.col("doc")).select("doc", "text", "todo")

    def cut():
        def run(ids, texts, todo):
            out = [[], [], [], []]
            for i, t, rows in zip(ids, texts, todo):
                raw = (t or "").encode("utf-8")
                for x in rows:
                    for o, v in zip(out, (x["anchor"], i, x["start"], raw[x["start"] : x["end"]])):
                        o.append(v)
                    if len(out[0]) > 10_000:
                        yield out
                        out = [[], [], [], []]
            yield out

        return run

    stretches = map_rows(texts, ["doc", "text", "todo"], cut, STRETCH, 64)

    def run(batches):
        held, size, last = [], 0, None

        def sort():
            doc, start, end = repeated_windows([h[2] for h in held], np.array([h[0] for h in held]), np.array([h[1] for h in held]))
            return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array(end, pa.int64())], names=SPAN.names)

        for batch in batches:
            for anchor, doc, start, raw in zip(*(c.to_pylist() for c in batch.columns)):
                if anchor != last and size > SORT:
                    yield sort()
                    held, size = [], 0
                held.append((doc, start, raw))
                size += len(raw)
                last = anchor
        if held:
            yield sort()

    return stretches.repartition(parts, "anchor").sortWithinPartitions("anchor").mapInArrow(run, SPAN)


def split_repeats(docs: DataFrame, open_rows: DataFrame) -> DataFrame:
    """The same for anchors with so many different stretches that no task should have them all: string by string.

    Strings are dealt by their bytes and combined before they move; every place but the
    first of each string is covered. A place is found again by itself, not by its string,
    so that a string of very many documents is never gathered either.
    """
    lists = open_rows.groupBy("doc").agg(F.collect_list(F.struct("start", "end")).alias("todo"))
    texts = docs.join(lists, F.col("doc_id") == F.col("doc")).select("doc", "text", "todo")

    def cut():
        def run(ids, texts, todo):
            doc, at, strings = [], [], []
            for i, t, rows in zip(ids, texts, todo):
                raw = (t or "").encode("utf-8")
                for x in rows:
                    own = range(x["start"], x["end"] - LENGTH + 1)
                    doc += [i] * len(own)
                    at += own
                    strings += [raw[k : k + LENGTH] for k in own]
                    if len(doc) > 10_000:  # a long document can have very many
                        yield doc, at, strings
                        doc, at, strings = [], [], []
            yield doc, at, strings

        return run

    strings = map_rows(texts, ["doc", "text", "todo"], cut, STRING, 64)
    first = strings.groupBy("string").agg(F.min(F.struct("doc", "start")).alias("at")).select("at.doc", "at.start")
    places = open_rows.select("doc", F.explode(F.sequence(F.col("start"), F.col("end") - LENGTH)).alias("start")).distinct()
    return places.join(first, ["doc", "start"], "left_anti").select("doc", "start", (F.col("start") + LENGTH).alias("end"))


def partitions_for(docs: DataFrame) -> int:
    """Enough partitions that a task holds the records of a bounded share of the text, by the size of the files read."""
    leaves = docs._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())]
    size = sum(n for n in sizes if n < 1 << 55)  # beyond it the planner does not know
    return max(partitions(docs.sparkSession), -(-size * COMPRESSED // TASK_BYTES))


def covered(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The documents with ``_row``, and doc (that number), start, end of what goes from each, in bytes, not yet merged."""
    named, repeated = named_rows(docs)
    own = named.select(F.col("_row").alias("doc_id"), "text")
    own = own.dropDuplicates(["doc_id"]) if repeated else own
    parts = partitions_for(docs)
    found = materialise(gathered(scanned(own, parts), parts).drop("p", "rows"), "stretches")
    whole, open_rows = found.where("anchor is null").select("doc", "start", "end"), found.where("anchor is not null")
    heavy = materialise(open_rows.groupBy("anchor").count().where(F.col("count") > HEAVY).select("anchor"), "heavy")
    if not heavy.isEmpty():
        whole = whole.unionByName(split_repeats(own, open_rows.join(heavy, "anchor", "left_semi")))
        open_rows = open_rows.join(heavy, "anchor", "left_anti")
    return named, whole.unionByName(sorted_repeats(own, open_rows, parts))


def merged(spans: list) -> list[list[int]]:
    out: list[list[int]] = []
    for s, e in sorted((x["start"], x["end"]) for x in spans or []):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return out


REPORT = StructType([StructField(c, LongType()) for c in ("doc_id", "n_bytes", "n_removed", "n_spans")] + [StructField("kept_sha256", StringType())])


def report(docs: DataFrame) -> DataFrame:
    """One row per document: bytes, bytes removed, removed runs, digest of what stays."""
    own, found = covered(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    lists = found.groupBy("doc").agg(F.collect_list(F.struct("start", "end")).alias("spans"))
    both = own.join(lists, F.col("_row") == F.col("doc"), "left")

    def make():
        def run(ids, texts, spans):
            out = [[], [], [], [], []]
            for i, t, c in zip(ids, texts, spans):
                raw, runs, at, kept = (t or "").encode("utf-8"), merged(c), 0, hashlib.sha256()
                for s, e in runs:
                    kept.update(raw[at:s])
                    at = e
                kept.update(raw[at:])
                for o, v in zip(out, (i, len(raw), sum(e - s for s, e in runs), len(runs), kept.hexdigest())):
                    o.append(v)
            yield out

        return run

    return map_rows(both, ["doc_id", "text", "spans"], make, REPORT)


def dedup(docs: DataFrame) -> DataFrame:
    """The documents without repeated bytes, all columns kept. Characters that are cut inside go whole."""
    named, found = covered(docs)
    lists = found.groupBy("doc").agg(F.collect_list(F.struct("start", "end")).alias("_spans")).withColumnRenamed("doc", "_doc")
    both = named.join(lists, F.col("_row") == F.col("_doc"), "left").drop("_doc", "_row")
    at = docs.columns.index("text")

    def make():
        def run(*cols):
            *cols, spans = cols
            cols = list(cols)
            texts = []
            for t, c in zip(cols[at], spans):
                raw, out, last = (t or "").encode("utf-8"), [], 0
                for s, e in merged(c):
                    out.append(raw[last:s])
                    last = e
                texts.append((b"".join(out) + raw[last:]).decode("utf-8", "ignore") if c else t)
            cols[at] = texts
            yield cols

        return run

    return map_rows(both, [*docs.columns, "_spans"], make, docs.schema)
