"""Toxicity: a chain of linear models, one for each category.

Each later model sees the probabilities of the earlier categories. For training,
those come from models fitted without the row's fold, so a later model learns how
reliable they are on unseen rows; for scoring, from models fitted on all rows.

Any label columns can be the categories. Where only one label is given, kinds of it are
found first: the word slots that speak for it are split in two by the texts that they
occur in (two means by cosine, from the most frequent slot and the one least like it),
and a labelled text is of a kind if it has words of that side. Nothing is fixed but the
number of kinds.

Words count with their beginnings, so that inflected forms of an unseen ending are
recognised.

Defined results: null and empty texts get the probabilities of a text without
words; a null label takes no part in the fit; a category without both classes gets its
share; repeated ids count once in the fit (the larger label) and keep one row each in
the result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import DoubleType, StructField

from .common import sigmoid
from .textfeatures import FactorisationMachine, Rows, StemHasher, probability_rows, sample

BITS = 18
#: Most labelled rows that a fit reads, folds, and most word slots that a category's model uses.
TRAIN_ROWS, FOLDS, SLOTS = 8000, 3, 512
#: Probability from which a document counts as toxic; low, as the models make far fewer false alarms than misses.
CUT = 0.3
#: A slot is used if its log-odds between the classes is this many standard errors from zero.
LEAST_Z = 4.0
#: Names of the kinds found within a single label, and most slots that they are found by.
KINDS, KIND_SLOTS, ROUNDS = ("kind_a", "kind_b"), 128, 10


def hasher() -> StemHasher:
    return StemHasher(BITS)


def log_odds(slots: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """For every slot, how many standard errors its log-odds between the classes is from zero."""
    size, none = 1 << BITS, [np.zeros(0, int)]
    a = np.bincount(np.concatenate([u for u, t in zip(slots, y) if t] or none), minlength=size) + 0.5
    b = np.bincount(np.concatenate([u for u, t in zip(slots, y) if not t] or none), minlength=size) + 0.5
    na, nb = y.sum() + 1, (1 - y).sum() + 1
    return (np.log(a / np.maximum(na - a, 0.5)) - np.log(b / np.maximum(nb - b, 0.5))) / np.sqrt(1 / a + 1 / b)


def kinds_of(slots: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """One column for each kind: labelled rows that have slots of its side."""
    out = np.zeros((len(slots), len(KINDS)))
    if not len(y) or len(set(y.tolist())) < 2:
        return out
    z = log_odds(slots, y)
    best = np.argsort(-z, kind="stable")[:KIND_SLOTS]
    best = np.sort(best[z[best] >= LEAST_Z])
    rows = np.flatnonzero(y)
    if len(best) < 2:
        return out
    has = np.stack([np.isin(best, slots[i]) for i in rows]).astype(float)
    scaled = has / np.maximum(np.linalg.norm(has, axis=0), 1e-9)
    centre = np.stack([c := scaled[:, has.sum(0).argmax()], scaled[:, (scaled.T @ c).argmin()]], 1)
    for _ in range(ROUNDS):
        first = (scaled.T @ centre).argmax(1) == 0
        centre = np.stack([scaled[:, own].sum(1) for own in (first, ~first)], 1)
        centre /= np.maximum(np.linalg.norm(centre, axis=0), 1e-9)
    for k, own in enumerate((first, ~first)):
        out[rows, k] = has[:, own].any(1)
    return out


class Linear:
    """Logistic model over the slots that tell the classes apart, plus dense inputs."""

    def __init__(self, slots: list[np.ndarray], dense: np.ndarray, y: np.ndarray):
        self.share = float(y.mean()) if len(y) else 0.5
        self.ok = len(set(y.tolist())) == 2
        if not self.ok:
            return
        z = log_odds(slots, y)
        best = np.argsort(-np.abs(z), kind="stable")[:SLOTS]
        best = np.sort(best[np.abs(z[best]) >= LEAST_Z])
        self.place = np.full(1 << BITS, -1, np.int32)
        self.place[best] = np.arange(len(best))
        self.n = len(best)
        self.model = FactorisationMachine(self.n + dense.shape[1], 0)
        self.model.fit(*self.rows(slots, dense), y, epochs=20, rate=0.15, l2=1e-4)

    def rows(self, slots, dense):
        own = [p[p >= 0] for p in (self.place[s] for s in slots)]
        extra = self.n + np.arange(dense.shape[1])
        return [np.concatenate([o, extra]).astype(np.int64) for o in own], [np.concatenate([np.ones(len(o)), d]) for o, d in zip(own, dense)]

    def __call__(self, slots, dense) -> np.ndarray:
        return sigmoid(self.model.margin(Rows(*self.rows(slots, dense)))) if self.ok else np.full(len(slots), self.share)


class ClassifierChain:
    """Linear models in a row; ``categories`` are columns of the labels, or one of them, in which kinds are found."""

    def __init__(self, categories: list[str], most: int = TRAIN_ROWS):
        self.given, self.most = list(categories), most
        self.categories = [*KINDS, *self.given] if len(self.given) == 1 else self.given

    def fit(self, docs: DataFrame, labels: DataFrame) -> "ClassifierChain":
        ids, slots, _, _, y = sample(docs, labels, self.given, hasher, self.most)
        if len(self.given) == 1:
            y = np.column_stack([kinds_of(slots, y[:, 0]), y]) if len(ids) else np.zeros((0, len(self.categories)))
        fold = np.arange(len(ids)) % FOLDS
        earlier, self.models = np.zeros((len(ids), 0)), []
        for c in range(len(self.categories)):
            t, unseen = y[:, c] if len(y) else np.zeros(0), np.zeros(len(ids))
            for k in range(FOLDS):
                a, b = np.flatnonzero(fold != k), np.flatnonzero(fold == k)
                if len(b):
                    unseen[b] = Linear([slots[i] for i in a], earlier[a], t[a])([slots[i] for i in b], earlier[b])
            self.models.append(Linear(slots, earlier, t))
            earlier = np.column_stack([earlier, unseen])
        return self

    def score(self, slots, weights, stats) -> list[np.ndarray]:
        earlier = np.zeros((len(slots), 0))
        for m in self.models:
            earlier = np.column_stack([earlier, m(slots, earlier)])
        return list(earlier.T)


def predict(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS, cut: float = CUT, categories: tuple[str, ...] = ("toxic",)) -> DataFrame:
    """doc_id, a probability for each category, and predicted (1 if the last reaches ``cut``)."""
    model = ClassifierChain(list(categories), most).fit(docs, labels)
    out = probability_rows(docs, hasher, model.score, [StructField(f"p_{c}", DoubleType()) for c in model.categories])
    return out.withColumn("predicted", (F.col(f"p_{model.categories[-1]}") >= cut).cast("int"))
