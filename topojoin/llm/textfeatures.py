"""Hashed words and structure statistics of texts, and factorisation machines over them."""

from __future__ import annotations

import re
import zlib
from collections import Counter
from itertools import chain

import numpy as np
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from .common import Memo, map_rows, sigmoid

STATS = (
    "log_words", "mean_word", "distinct", "repeats", "upper_words", "marks", "symbols", "digits",
    "bare_marks", "top_share", "lines", "distinct_lines", "log_chars", "non_ascii",
)
_WORD = re.compile(r"[^\W\d_]+")
_MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum())
_SYMBOLS = b"#$%&*!|<>{}[]=_~^\\@"
_DIGITS = b"0123456789"


class StemHasher:
    """Text to the slots of its distinct words and of their beginnings, without punctuation."""

    def __init__(self, bits: int, lengths: tuple[int, ...] = (4, 5, 6)):
        mask = (1 << bits) - 1
        code = lambda s: zlib.crc32(s.encode("utf-8", "replace")) & mask
        self.slots = Memo(lambda w: (code(w), *(code(f"{w[:n]}*") for n in lengths if len(w) >= n)))

    def __call__(self, text: str | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        words = set(_WORD.findall((text or "").lower()))
        slots = np.fromiter(set(chain.from_iterable(map(self.slots.__getitem__, words))), np.int32)
        return np.sort(slots), np.zeros(0, np.float32), np.zeros(len(STATS))


class Hasher:
    """Text to (word slots, word weights, statistics)."""

    def __init__(self, bits: int):
        mask = (1 << bits) - 1
        self.slot = Memo(lambda w: zlib.crc32(w.encode("utf-8", "replace")) & mask)

    def __call__(self, text: str | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        text = text or ""
        words = text.split()
        n = max(len(words), 1)
        counts = Counter(text.lower().split())
        slots = np.fromiter(map(self.slot.__getitem__, counts), np.int32, len(counts))
        weights = np.log1p(np.fromiter(counts.values(), np.float32, len(counts)))
        raw = text.encode("utf-8", "replace")
        size = max(len(raw), 1)
        without = lambda chars: (len(raw) - len(raw.translate(None, chars))) / size
        lines = text.split("\n")
        stats = np.array([
            np.log1p(len(words)), len(text) / n, len(counts) / n, sum(map(str.__eq__, words, words[1:])) / n,
            sum(map(str.isupper, words)) / n, without(_MARKS), without(_SYMBOLS), without(_DIGITS),
            words.count("|") / n, max(counts.values(), default=0) / n, len(lines) / n, len(set(lines)) / len(lines),
            np.log1p(len(text)), 1 - len(text) / size,
        ])
        return slots, weights, stats


FEATURES = StructType([
    StructField("doc_id", LongType()), StructField("slots", BinaryType()),
    StructField("weights", BinaryType()), StructField("stats", BinaryType()),
])


def sample(docs: DataFrame, labels: DataFrame, targets: list[str], hasher_of, most: int):
    """Features of at most ``most`` labelled rows, chosen by a hash of the id.

    Returns (ids, slots, weights, stats, targets). The bound is a parameter of the fit alone.
    """
    one = labels.where(F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(
        *(F.max(F.col(t).cast("int")).alias(t) for t in targets)
    )
    for t in targets:
        one = one.where(F.col(t).isNotNull())
    chosen = one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    rows = {r.doc_id: [r[t] for t in targets] for r in chosen.collect()}  # at most ``most`` rows of integers
    if not rows:
        return np.zeros(0, np.int64), [], [], np.zeros((0, len(STATS))), np.zeros((0, len(targets)))
    spark = docs.sparkSession
    ids = spark.createDataFrame([(i,) for i in rows], "doc_id long")
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(ids), "doc_id", "left_semi")

    def make():
        hasher = hasher_of()

        def run(ids, texts):
            out = [hasher(t) for t in texts]
            yield ids, [a.tobytes() for a, _, _ in out], [b.tobytes() for _, b, _ in out], [c.tobytes() for _, _, c in out]

        return run

    got = {}
    for r in map_rows(own, ["doc_id", "text"], make, FEATURES).toLocalIterator():
        got.setdefault(r.doc_id, r)
    order = sorted(got)
    return (
        np.array(order, np.int64),
        [np.frombuffer(got[i].slots, np.int32) for i in order],
        [np.frombuffer(got[i].weights, np.float32) for i in order],
        np.array([np.frombuffer(got[i].stats, np.float64) for i in order]).reshape(-1, len(STATS)),
        np.array([rows[i] for i in order], float).reshape(-1, len(targets)),
    )


class Rows:
    """Sparse rows: slot and value arrays with row starts."""

    def __init__(self, slots: list[np.ndarray], values: list[np.ndarray]):
        sizes = np.array([len(s) for s in slots])
        self.n, self.row = len(slots), np.repeat(np.arange(len(slots)), sizes)
        self.slots = np.concatenate(slots) if len(slots) else np.zeros(0, np.int64)
        self.values = (np.concatenate(values) if len(values) else np.zeros(0)).astype(np.float64)

    def sums(self, x: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, x, self.n)


class FactorisationMachine:
    """Bias, linear weights and low-rank pairwise interactions; rank 0 is a linear model.

    The interaction term is half of (square of sums - sum of squares) over the
    factors, so a row costs time linear in its entries.
    """

    def __init__(self, size: int, rank: int, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.bias, self.w = 0.0, np.zeros(size)
        self.v = rng.normal(0, 0.02, (size, rank))

    def margin(self, x: Rows) -> np.ndarray:
        out = self.bias + x.sums(self.w[x.slots] * x.values)
        for f in self.v.T:
            part = f[x.slots] * x.values
            out += 0.5 * (x.sums(part) ** 2 - x.sums(part**2))
        return out

    def fit(self, slots, values, y, epochs: int = 8, batch: int = 128, rate: float = 0.1, l2: float = 1e-4, seed: int = 3):
        rng, size = np.random.default_rng(seed), len(self.w)
        p = min(max(float(np.mean(y)), 1e-3), 1 - 1e-3)
        self.bias = float(np.log(p / (1 - p)))
        gb, gw, gv = 1e-6, np.full(size, 1e-6), np.full(self.v.shape, 1e-6)
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for at in range(0, len(y), batch):
                own = order[at : at + batch]
                x = Rows([slots[i] for i in own], [values[i] for i in own])
                err = (sigmoid(self.margin(x)) - y[own]) / len(own)
                used, back = np.unique(x.slots, return_inverse=True)
                e = err[x.row] * x.values
                g = np.bincount(back, e, len(used)) + l2 * self.w[used]
                gw[used] += g * g
                self.w[used] -= rate * g / np.sqrt(gw[used])
                for k in range(self.v.shape[1]):
                    f = self.v[x.slots, k]
                    s = x.sums(f * x.values)
                    g = np.bincount(back, e * (s[x.row] - f * x.values), len(used)) + l2 * self.v[used, k]
                    gv[used, k] += g * g
                    self.v[used, k] -= 0.3 * rate * g / np.sqrt(gv[used, k])
                gb += err.sum() ** 2
                self.bias -= rate * err.sum() / np.sqrt(gb)
        return self


def probability_rows(
    docs: DataFrame, hasher_of, score, extra: list[StructField]
) -> DataFrame:
    """One row per document with what ``score(slots, weights, stats)`` gives for each chunk."""
    schema = StructType([StructField("doc_id", LongType())] + extra)

    def make():
        hasher = hasher_of()

        def run(ids, texts):
            got = [hasher(t) for t in texts]
            yield [ids, *score([g[0] for g in got], [g[1] for g in got], np.array([g[2] for g in got]))]

        return run

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), ["doc_id", "text"], make, schema)

