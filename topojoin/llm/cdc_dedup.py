"""Substring dedup by content-defined chunks.

A gear rolling hash over the bytes sets cut points where it is least among its
neighbours, so chunk borders depend on the nearby content alone. Chunks are compared
by a 128-bit digest; of each digest the first occurrence (smallest doc_id, then
start) stays. Repeated chunks that follow one another as in the first occurrence are
extended byte by byte against it on both sides; what touches then is one passage, and
passages of at least ``MIN_PASSAGE`` bytes are taken out.

The chunks are dealt by digest once and sorted, so that the first occurrence comes
first; the texts by document once, for the bytes around it and for the cuts. The places
of a digest that a sample shows to be common are dealt in shares, whose firsts are then
compared, so that they do not gather in one task.

Defined results: null stays null and counts as empty; texts shorter than
``MIN_PASSAGE`` are never cut; rows that repeat a doc_id and its text are one document,
with the same cuts; different texts of one doc_id are documents of their own, in the
order of their digests; rows without an id come first and are never cut; other columns
stay unchanged.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, Window, functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import map_rows, materialise, named_rows

#: A cut is least among so many bytes on each side; most bytes of a chunk, least bytes of a passage that is taken out.
NEAR, MAX_CHUNK, MIN_PASSAGE = 16, 256, 64
#: Bytes that a cut depends on, and bytes beside a first occurrence that a passage is extended over at most.
WINDOW, BESIDE = 16, MAX_CHUNK
#: One document in so many is looked at for common digests; how often one is seen there to be common, how many are listed at most,
#: and the shares that its places are dealt in. All this sets who compares what, never what is found.
SAMPLED, OFTEN, MOST_COMMON, SHARES = 64, 16, 10_000, 16


def gear_table(seed: int = 0x9E3779B9) -> np.ndarray:
    """256 well-mixed 32-bit numbers from a rule."""
    x = (np.arange(1, 257, dtype=np.uint64) * np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15)) & np.uint64(2**64 - 1)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return (x >> np.uint64(32)).astype(np.uint32)


GEAR = gear_table()


def cut_points(raw: bytes) -> list[int]:
    """Ends of the chunks, never inside a UTF-8 character; the last is the length."""
    n = len(raw)
    if n <= NEAR:
        return [n] if n else []
    b = np.frombuffer(raw, np.uint8)
    h, span = GEAR[b], 1
    while span < WINDOW:  # h over 2 * span bytes from two neighbouring halves
        nxt = h.copy()
        nxt[span:] += h[:-span] << np.uint32(span)
        h, span = nxt, span * 2
    side, span = h, 1
    while span < NEAR:  # least of NEAR bytes from each on
        nxt = side.copy()
        np.minimum(side[:-span], side[span:], out=nxt[:-span])
        side, span = nxt, span * 2
    at = np.arange(NEAR, n - NEAR)
    at = at[(h[at] < side[at - NEAR]) & (h[at] < side[at + 1])] + 1
    ends, last = [], 0
    inside = lambda i: i < n and (raw[i] & 0xC0) == 0x80
    for e in [*at.tolist(), n]:
        while e - last > MAX_CHUNK:
            k = last + MAX_CHUNK
            while inside(k):
                k += 1
            if k >= e:
                break
            ends.append(k)
            last = k
        while inside(e):
            e += 1
        if e > last:
            ends.append(e)
            last = e
    return ends


CHUNKS = StructType([
    StructField("doc_id", LongType()), StructField("place", LongType()),
    StructField("d1", LongType(), False), StructField("d2", LongType(), False),
])


#: A place is the start in bytes, and the size in the low bits: one number orders chunks by start.
SIZE_BITS = 12


def chunks(docs: DataFrame) -> DataFrame:
    """Every chunk of every text: document, place, digest."""

    def make():
        def run(ids, texts):
            who, place, d = [], [], []
            for i, t in zip(ids, texts):
                raw, last = (t or "").encode("utf-8"), 0
                for e in cut_points(raw):
                    who.append(i)
                    place.append((last << SIZE_BITS) + e - last)
                    d.append(hashlib.blake2b(raw[last:e], digest_size=16).digest())
                    last = e
                if len(who) > 200_000:
                    yield who, place, *_halves(d)
                    who, place, d = [], [], []
            yield who, place, *_halves(d)

        return run

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), ["doc_id", "text"], make, CHUNKS, 64)


def _halves(digests: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    d = np.frombuffer(b"".join(digests), "<i8").reshape(-1, 2)
    return d[:, 0], d[:, 1]


def common_digests(docs: DataFrame) -> DataFrame:
    """Digests found so often in a sample of documents that their places are shared out over several tasks."""
    some = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(29)), F.lit(SAMPLED)) == 0)
    often = chunks(some).groupBy("d1", "d2").count().where(F.col("count") >= OFTEN)
    return often.orderBy(F.desc("count"), "d1", "d2").limit(MOST_COMMON).select("d1", "d2")


def repeats(docs: DataFrame) -> DataFrame:
    """doc_id, c array<struct<place, to, there>>: repeated chunks and the document and place of their first occurrence.

    For common digests that is the first of the firsts of ``SHARES`` shares, dealt by document.
    """
    place = F.struct("doc_id", "place")
    common = materialise(common_digests(docs), "common").withColumn("common", F.lit(True))
    dealt = chunks(docs).join(F.broadcast(common), ["d1", "d2"], "left")  # ``MOST_COMMON`` digests
    share = F.when(F.col("common"), F.pmod(F.xxhash64("doc_id", F.lit(31)), F.lit(SHARES))).otherwise(F.lit(0)).cast("int")
    before = lambda *keys: F.first(place).over(
        Window.partitionBy(*keys).orderBy("doc_id", "place").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    )
    first = dealt.withColumn("share", share).withColumn("first", before("d1", "d2", "share"))
    kept = materialise(first.where((place != F.col("first")) | F.col("common")).select("doc_id", "place", "d1", "d2", "first"), "places")
    heads = kept.where(place == F.col("first")).withColumn("whole", before("d1", "d2")).select(place.alias("head"), "whole")
    again = kept.join(F.broadcast(heads.distinct()), F.col("first") == F.col("head"), "left")  # ``SHARES`` of each common digest
    again = again.withColumn("first", F.coalesce("whole", "first")).where(place != F.col("first"))
    one = F.struct("place", F.col("first.doc_id").alias("to"), F.col("first.place").alias("there"))
    runs = again.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.array_sort(F.collect_set(one)).alias("c"))
    return materialise(runs, "repeats")


def parts(place: int) -> tuple[int, int]:
    """Start and end of a place."""
    start = place >> SIZE_BITS
    return start, start + (place & ((1 << SIZE_BITS) - 1))


def edges(c) -> list[tuple[int, int, int, int]]:
    """(byte, document, byte there, side) where chunks that run alongside one first occurrence begin (-1) and end (1).

    Only those from which bytes outside the repeated chunks can be reached.
    """
    out, last, borders = [], None, []
    for x in c:
        (start, end), (there, _) = parts(x["place"]), parts(x["there"])
        to, shift = x["to"], start - there
        if not borders or start > borders[-1][1]:
            borders.append([start, end])
        borders[-1][1] = max(borders[-1][1], end)
        here = len(borders) - 1
        if last == (start, to, shift):
            out[-1] = (end, to, end - shift, 1, here)
        else:
            out += [(start, to, there, -1, here), (end, to, end - shift, 1, here)]
        last = (end, to, shift)
    far = lambda e: e[0] - borders[e[4]][0] if e[3] < 0 else borders[e[4]][1] - e[0]
    return [e[:4] for e in out if e[1] is not None and far(e) < BESIDE]


EDGES = "doc_id long, at long, to long, there long, side int"
BYTES = "to long, there long, side int, beside binary"


def _type(df: DataFrame, ddl: str) -> StructType:
    return df.sparkSession.createDataFrame([], ddl).schema


def beside(docs: DataFrame, runs: DataFrame) -> DataFrame:
    """_to, _beside array<struct<at, side, beside>>: the bytes that lie beside the first occurrences of a document's repeats.

    ``docs`` is dealt by ``_doc``. Each place is asked of its document once, however many documents repeat it.
    """

    def ask():
        def run(ids, lists):
            found = [(i, *e) for i, c in zip(ids, lists) for e in edges(c)]
            yield [list(v) for v in zip(*found)] or [[]] * 5

        return run

    asked = map_rows(runs, ["doc_id", "c"], ask, _type(runs, EDGES))
    one = asked.select("to", "there", "side").distinct().groupBy("to").agg(F.collect_list(F.struct("there", "side")).alias("_asked"))

    def answer():
        def run(*cols):
            texts, ids, wanted = cols[at], cols[-2], cols[-1]
            out = []
            for i, t, w in zip(ids, texts, wanted):
                raw = (t or "").encode("utf-8")
                for x in w:
                    k = x["there"]
                    out.append((i, k, x["side"], raw[max(0, k - BESIDE) : k] if x["side"] < 0 else raw[k : k + BESIDE]))
            yield [list(v) for v in zip(*out)] or [[]] * 4

        return run

    at = docs.columns.index("text")
    near = map_rows(docs.join(one.withColumnRenamed("to", "_to"), F.col("_doc") == F.col("_to")).drop("_to"), [*docs.columns, "_asked"], answer, _type(runs, BYTES))
    near = near.dropDuplicates(["to", "there", "side"])  # a repeated doc_id answers once
    back = asked.join(near, ["to", "there", "side"])
    return back.groupBy(F.col("doc_id").alias("_to")).agg(F.collect_list(F.struct("at", "side", "beside")).alias("_beside"))


def passages(raw: bytes, c, around, min_passage: int) -> list[dict[str, int]]:
    """The passages to take out of a text: repeated chunks, extended by the bytes beside their first occurrences."""
    spans = [parts(x["place"]) for x in c or []]
    for e in around or []:
        k, n, there = e["at"], 0, e["beside"]
        if e["side"] < 0:
            most = min(k, len(there))
            while n < most and raw[k - 1 - n] == there[-1 - n]:
                n += 1
            while n and raw[k - n] & 0xC0 == 0x80:
                n -= 1
            spans.append((k - n, k))
        else:
            most = min(len(raw) - k, len(there))
            while n < most and raw[k + n] == there[n]:
                n += 1
            while n and k + n < len(raw) and raw[k + n] & 0xC0 == 0x80:
                n -= 1
            spans.append((k, k + n))
    out: list[list[int]] = []
    for start, end in sorted(spans):
        if out and out[-1][1] >= start:
            out[-1][1] = max(out[-1][1], end)
        else:
            out.append([start, end])
    return [{"start": s, "end": e} for s, e in out if e - s >= min_passage]


def with_repeats(docs: DataFrame) -> DataFrame:
    """The documents, and _c and _beside, from which ``passages`` finds what to take out."""
    named, _ = named_rows(docs)
    runs = repeats(named.select(F.col("_row").alias("doc_id"), "text"))
    dealt = named.withColumnRenamed("_row", "_doc").repartition("_doc")
    own = runs.select(F.col("doc_id").alias("_own"), F.col("c").alias("_c"))
    out = dealt.join(own, F.col("_doc") == F.col("_own"), "left").drop("_own")
    return out.join(beside(dealt, runs), F.col("_doc") == F.col("_to"), "left").drop("_to", "_doc")


def dedup(docs: DataFrame, min_passage: int = MIN_PASSAGE) -> DataFrame:
    """The documents without repeated passages, all columns kept; ``n_chars`` follows where it exists."""
    joined = with_repeats(docs)
    at = docs.columns.index("text")

    def make():
        def run(*cols):
            *cols, c, around = cols
            cols[at] = [kept_text(t, cuts_of(t, *x, min_passage)) for t, *x in zip(cols[at], c, around)]
            yield cols

        return run

    out = map_rows(joined, [*docs.columns, "_c", "_beside"], make, docs.schema)
    return out.withColumn("n_chars", F.length(F.coalesce("text", F.lit(""))).cast("long")) if "n_chars" in docs.columns else out


def cuts_of(text: str | None, c, around, min_passage: int) -> list[dict[str, int]]:
    return passages(text.encode("utf-8"), c, around, min_passage) if text and c else []


def kept_text(text: str | None, spans) -> str | None:
    if not text or not spans:
        return text
    raw, at, out = text.encode("utf-8"), 0, []
    for s in spans:
        out.append(raw[at : s["start"]])
        at = s["end"]
    return (b"".join(out) + raw[at:]).decode("utf-8", "ignore")


REPORT = StructType(
    [StructField(c, LongType()) for c in ("doc_id", "n_bytes", "n_removed", "n_spans")]
    + [StructField("kept_sha256", StringType()), StructField("text", StringType())]
)


def report(docs: DataFrame, min_passage: int = MIN_PASSAGE) -> DataFrame:
    """One row per document: bytes, bytes removed, passages removed, the text that stays and its digest."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    joined = with_repeats(own)

    def make():
        def run(ids, texts, c, around):
            cuts = [cuts_of(t, *x, min_passage) for t, *x in zip(texts, c, around)]
            sizes = [len((t or "").encode("utf-8")) for t in texts]
            kept = [kept_text(t, c) or "" for t, c in zip(texts, cuts)]
            raw = [k.encode("utf-8") for k in kept]
            yield ids, sizes, [n - len(k) for n, k in zip(sizes, raw)], [len(x) for x in cuts], [hashlib.sha256(k).hexdigest() for k in raw], kept

        return run

    return map_rows(joined, ["doc_id", "text", "_c", "_beside"], make, REPORT)
