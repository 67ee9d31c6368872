"""Quality classifier: a factorisation machine over hashed words, structure statistics and metadata.

Statistics (length is the one piece of metadata used, taken from the text itself)
are binned at quantiles of the training rows, so that each bin is a feature that
can interact with every word. Labels are read only from rows outside the held-out
third; language, source and id are never features.

Defined results: null and empty texts are scored as texts without words; labels of
a repeated id count once (the larger); without usable labels, or with one class
only, every score is that class's share (0.5 without any).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import DoubleType, StructField

from .common import map_rows, sigmoid
from .textfeatures import STATS, FactorisationMachine, Hasher, Rows, probability_rows, sample

BITS, RANK, BINS = 15, 6, 10
#: Most labelled rows that a fit reads.
TRAIN_ROWS = 6000
CUT = 0.5


def hasher() -> Hasher:
    return Hasher(BITS)


def held_out(doc_id) -> F.Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1


class QualityModel:
    def __init__(self, most: int = TRAIN_ROWS):
        self.most, self.share, self.fm = most, 0.5, None

    def fit(self, docs: DataFrame, labels: DataFrame) -> "QualityModel":
        usable = labels.where(~held_out(F.col("doc_id")))
        _, slots, weights, stats, y = sample(docs, usable, ["quality"], hasher, self.most)
        y = y[:, 0] if len(y) else np.zeros(0)
        if len(y):
            self.share = float(y.mean())
        if len(set(y.tolist())) < 2:
            return self
        self.cuts = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in stats.T]
        self.fm = FactorisationMachine((1 << BITS) + len(STATS) * BINS, RANK)
        self.fm.fit(*self.rows(slots, weights, stats), y)
        return self

    def rows(self, slots, weights, stats):
        bins = np.stack([np.searchsorted(c, v) for c, v in zip(self.cuts, stats.T)], 1)
        own = (1 << BITS) + np.arange(len(STATS)) * BINS + bins
        s = [np.concatenate([a, b]) for a, b in zip(slots, own)]
        norm = [w / max(float(np.linalg.norm(w)), 1e-9) for w in weights]
        return s, [np.concatenate([w, np.full(len(STATS), 0.5)]) for w in norm]

    def score(self, slots, weights, stats) -> list[np.ndarray]:
        if self.fm is None:
            return [np.full(len(slots), self.share)]
        return [sigmoid(self.fm.margin(Rows(*self.rows(slots, weights, stats))))]


def scores(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    model = QualityModel(most).fit(docs, labels)
    out = probability_rows(docs, hasher, model.score, [StructField("score", DoubleType())])
    return out.select(
        "doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score",
        (F.col("score") >= CUT).cast("int").alias("predicted"),
    )


def keep_good(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS, cut: float = CUT) -> DataFrame:
    """The documents that the classifier does not reject, all their columns unchanged. One pass, no join."""
    model = QualityModel(most).fit(docs, labels)
    at = docs.columns.index("text")

    def make():
        own = hasher()

        def run(*cols):
            got = [own(t) for t in cols[at]]
            p = model.score([g[0] for g in got], [g[1] for g in got], np.array([g[2] for g in got]))[0]
            ok = np.flatnonzero(p >= cut)
            yield [[c[i] for i in ok] for c in cols]

        return run

    return map_rows(docs, docs.columns, make, docs.schema)
