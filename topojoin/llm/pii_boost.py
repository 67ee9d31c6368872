"""Personal data: high-recall generators propose spans, boosted trees accept or reject them.

Base spans (e-mail, IPv4, payment card, international phone) follow fixed formats
and always stay. Looser generators add candidates (national phone numbers, masked
e-mail, cards and addresses with unusual separators) which calibrated boosted
trees judge by format and context. Candidates may overlap each other and base spans (not
lie within one); of those that overlap each other the more probable stay.

The trees learn from written examples and from the corpus: in a bounded sample of
documents, personal data in fixed formats is rewritten in a looser one where it stands,
which gives real contexts, and numbers that only look like it (a failed check digit, a
date, an order number) speak against. A third of all examples is left out of the fit and
calibrates the thresholds.

Defined results: null and empty texts have no span; an empty corpus leaves the written
examples; rows are kept one for one, repeats included; a clashing column name of the input is not carried along by
``find`` and is left as it was by ``redact``.
"""

from __future__ import annotations

import bisect
import hashlib
import random
import re

import numpy as np
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType, StringType, StructField, StructType

from .boost import BoostedTrees
from .common import map_rows

KINDS = ("email", "ip", "card", "phone")
ORDER = {k: i for i, k in enumerate(KINDS)}
#: Wanted precision of added spans on calibration rows; sets the threshold of each kind.
PRECISION = 0.995
CONTEXT = 24
#: Written examples, documents of the corpus sample, and most examples drawn from it.
WRITTEN, SAMPLE_DOCS, DRAWN = 6000, 4000, 12_000

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A match can only begin where a run of digits begins: from inside a run it fails wherever the run's start fails.
IP = re.compile(r"(?<![0-9])([0-9]+)\.([0-9]+)\.([0-9]+)\.([0-9]+)")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")

LOOSE_PHONE = re.compile(r"(?<![0-9A-Za-z.+])(?:00|\(?[0-9])[0-9 ()./-]{5,24}[0-9](?![0-9A-Za-z])")
LOOSE_EMAIL = re.compile(
    r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{2,40} ?(?:\(at\)|\[at\]|\{at\}|＠) ?"
    r"[A-Za-z0-9-]{1,40}(?: ?(?:\.|\(dot\)|\[dot\]|\{dot\}) ?[A-Za-z0-9-]{2,24}){1,3}"
)
LOOSE_CARD = re.compile(r"(?<![0-9A-Za-z])[0-9]{4}(?:([._/ -]{1,2})[0-9]{3,6}){2,4}(?![0-9A-Za-z])")
LOOSE_IP = re.compile(r"(?<![0-9A-Za-z.])[0-9]{1,3}(?: ?(?:\[\.\]|\(\.\)) ?[0-9]{1,3}){3}(?![0-9A-Za-z])")
WORDS = {
    "phone": re.compile(r"phone|tel|call|fax|mobile|cell|whatsapp|t[eé]l[eé]fono|rufen|appel", re.I),
    "card": re.compile(r"card|visa|master|amex|credit|debit|karte|carte|tarjeta", re.I),
    "email": re.compile(r"mail|contact|write|reach|kontakt|correo", re.I),
    "ip": re.compile(r"\bip\b|host|server|addr|client|login", re.I),
}
OTHER = re.compile(r"order|invoice|isbn|ref|version|date|page|total|price|id\b|no\.|#|\$|€|=|hash|key|token", re.I)


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        if i % 2:
            n = n * 2 - 9 * (n > 4)
        total += n
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed formats, leftmost without overlap in each kind."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        lo = at
        while lo > done and text[lo - 1] in LOCAL:
            lo -= 1
        m = DOMAIN.match(text, at + 1) if lo < at else None
        if m:
            out.append((lo, m.end(), "email"))
            done = m.end()
        else:
            done = max(done, at + 1)
        at = text.find("@", done)
    for m in IP.finditer(text):
        if all(len(g.lstrip("0")) <= 3 and int(g.lstrip("0") or 0) <= 255 for g in m.groups()):
            out.append((m.start(), m.end(), "ip"))
    for m in CARD.finditer(text):
        if 14 <= m.end() - m.start() and 14 <= len(d := _digits(m.group())) <= 19 and luhn(d):
            out.append((m.start(), m.end(), "card"))
    for m in PHONE.finditer(text):
        if 10 <= len(_digits(m.group())) <= 15:
            out.append((m.start(), m.end(), "phone"))
    return sorted(out, key=lambda s: (s[0], ORDER[s[2]]))


def candidates(text: str) -> list[tuple[int, int, str]]:
    """Spans of the loose generators; they may overlap each other and the base spans."""
    out = []
    for kind, pattern, need in (
        ("phone", LOOSE_PHONE, None), ("email", LOOSE_EMAIL, None), ("card", LOOSE_CARD, None), ("ip", LOOSE_IP, None)
    ):
        for m in pattern.finditer(text):
            n = len(_digits(m.group()))
            if kind == "phone" and not 8 <= n <= 15 or kind == "card" and not 12 <= n <= 19:
                continue
            out.append((m.start(), m.end(), kind))
    return out


def features(text: str, start: int, end: int, kind: str) -> list[float]:
    """Format and context of one candidate."""
    s, before, after = text[start:end], text[max(0, start - CONTEXT) : start], text[end : end + CONTEXT]
    d = _digits(s)
    groups = [len(g) for g in re.findall(r"[0-9]+", s)] or [0]
    near = before + " " + after
    prev, nxt = before[-1:], after[:1]
    return [
        float(ORDER[kind]), len(s), len(d), len(groups), max(groups), min(groups), groups[0], groups[-1],
        s.count(" "), s.count("-"), s.count("."), s.count("/"), s.count("("), float(s[:1] == "("), float(s[:2] == "00"),
        float(luhn(d)) if d else 0.0, float(len({*d}) <= 2), float(d[:1] in "3456") if d else 0.0,
        float(bool(re.match(r"(?:19|20)[0-9]{2}", d))), float(max(map(int, re.findall(r"[0-9]+", s)), default=0) <= 255),
        float(bool(WORDS[kind].search(near))), float(bool(OTHER.search(before))),
        float(prev.isalnum()), float(nxt.isalnum()), float(prev in "=\"'#$:" if prev else 0), float(nxt in "\"'%" if nxt else 0),
        float(len({*re.findall(r"[^0-9]+", s)})),
    ]


def _examples(n: int, seed: int) -> tuple[list[str], list[int]]:
    """Texts holding one written value each, and whether it is personal data."""
    r = random.Random(seed)
    num = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(r.choice(["an", "er", "ing", "th", "on", "re", "ed", "es", "ti", "or"]) for _ in range(r.randint(1, 3)))

    def card(sep: str) -> str:
        body = r.choice("3456") + num(14)
        last = next(c for c in "0123456789" if luhn(body + c))
        return sep.join((body + last)[i : i + 4] for i in range(0, 16, 4))

    good = [
        lambda: (r.choice(["phone ", "call ", "tel: ", "fax ", "", "mobile "]), r.choice([f"({num(3)}) {num(3)}-{num(4)}", f"{num(3)}-{num(3)}-{num(4)}", f"{num(3)}.{num(3)}.{num(4)}", f"0{num(3)} {num(3)} {num(4)}", f"00{num(2)} {num(3)} {num(3)} {num(3)}", f"0{num(1)} {num(2)} {num(2)} {num(2)} {num(2)}"])),
        lambda: (r.choice(["mail ", "write to ", "contact ", ""]), f"{word()}.{word()}{r.choice(['(at)', ' (at) ', '[at]', ' [at] '])}{word()}{r.choice(['.', ' (dot) ', '[dot]'])}{r.choice(['com', 'org', 'net', 'de'])}"),
        lambda: (r.choice(["card ", "visa ", "credit card ", ""]), card(r.choice([".", "/", " - ", "_"])[:2])),
        lambda: (r.choice(["host ", "server ", "from ", "ip "]), "[.]".join(str(r.randint(0, 255)) for _ in range(4))),
    ]
    bad = [
        lambda: (r.choice(["order ", "invoice ", "ref ", "id ", "# ", "no. ", ""]), r.choice([num(8), num(10), num(12), f"{num(4)}-{num(4)}-{num(2)}", f"{num(2)}-{num(6)}-{num(1)}", f"{num(5)}/{num(4)}"])),
        lambda: (r.choice(["on ", "date ", "", "since "]), f"20{num(2)}-0{r.randint(1, 9)}-{r.randint(10, 28)}" + r.choice(["", f" {r.randint(10, 23)}"])),
        lambda: (r.choice(["pages ", "total ", "$", "€", "="]), r.choice([f"{num(4)}.{num(4)}", f"{num(3)} {num(3)} {num(3)}", f"{num(4)} - {num(4)}", f"{num(8)}.{num(2)}"])),
        lambda: (r.choice(["isbn ", "isbn: "]), f"978-{num(1)}-{num(4)}-{num(4)}-{num(1)}"),
        lambda: (r.choice(["code ", "serial ", "key ", ""]), r.choice("0127890") + num(3) + r.choice([".", "/", "_"]) + num(4) + "." + num(4) + "." + num(4)),
        lambda: (r.choice(["a ", "figure ", ""]), f"{word()} (at) {word()}.{r.choice(['12', word()])}"),
        lambda: (r.choice(["", "version ", "v "]), " ".join(num(1) for _ in range(r.randint(8, 12)))),
    ]
    texts, y = [], []
    for i in range(n):
        label = i % 2
        lead, value = r.choice(good if label else bad)()
        left, right = " ".join(word() for _ in range(4)), " ".join(word() for _ in range(4))
        texts.append(f"{left} {lead}{value}{r.choice([' ', '. ', ', '])}{right}")
        y.append(label)
    return texts, y


def loosened(value: str, kind: str, r: random.Random) -> str:
    """A value of a fixed format as it might be written otherwise."""
    d = _digits(value)
    if kind == "email":
        name, _, domain = value.partition("@")
        return name + r.choice(["(at)", " (at) ", "[at]", " [at] "]) + domain.replace(".", r.choice([".", " (dot) ", "[dot]"]))
    if kind == "ip":
        return value.replace(".", "[.]")
    if kind == "card":
        return r.choice([".", "/", " - ", "_"]).join(d[i : i + 4] for i in range(0, len(d), 4))
    head, rest = d[:2], d[2:]
    cut = [rest[:2], rest[2:5], rest[5:]] if len(rest) > 6 else [rest[:3], rest[3:]]
    return r.choice([f"00{head} ", "0", "(0"]).replace("(0", f"({head}) ") + r.choice([" ", "-", "."]).join(c for c in cut if c)


def drawn_from(text: str, seed: int) -> list[tuple[str, int, list[float]]]:
    """(kind, label, features) of examples that a text of the corpus gives."""
    r, out, base = random.Random(seed), [], base_spans(text)
    for s, e, kind in base:
        around = max(0, s - 4 * CONTEXT)
        value = loosened(text[s:e], kind, r)
        near = text[around:s] + value + text[e : e + 4 * CONTEXT]
        lo, hi = s - around, s - around + len(value)
        out += [(k, 1, features(near, a, b, k)) for a, b, k in candidates(near) if k == kind and a < hi and b > lo]
    for s, e, kind in _clear(candidates(text), [(s, e) for s, e, _ in base]):
        x = features(text, s, e, kind)
        dated = kind == "phone" and re.match(r"(?:19|20)[0-9]{2}[-./](?:0[1-9]|1[0-2])\b", text[s:e])
        if dated or kind == "card" and not luhn(_digits(text[s:e])) or OTHER.search(text[max(0, s - 12) : s]):
            out.append((kind, 0, x))
    return out


DRAW = StructType([StructField("kind", StringType()), StructField("label", LongType()), StructField("x", ArrayType(DoubleType()))])


def drawn(docs: DataFrame, most_docs: int = SAMPLE_DOCS, most: int = DRAWN) -> list:
    """Examples of a bounded sample of the corpus, chosen by a hash of the id."""
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id IS NOT NULL").distinct()
    chosen = ids.orderBy(F.xxhash64("doc_id", F.lit(23)), "doc_id").limit(most_docs)
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id", "left_semi")  # ``most_docs`` ids

    def make():
        def run(ids, texts):
            found = [x for i, t in zip(ids, texts) for x in drawn_from(t or "", i)]
            yield [list(c) for c in zip(*found)] or [[], [], []]

        return run

    got = map_rows(own, ["doc_id", "text"], make, DRAW)
    return got.orderBy(F.xxhash64("kind", "label", "x"), "kind", "label", "x").limit(most).collect()


def train(n: int = WRITTEN, seed: int = 11, docs: DataFrame | None = None) -> tuple[BoostedTrees, dict[str, float]]:
    """Trees and a threshold for each kind, from ``n`` written examples and, if ``docs`` are given, a sample of them."""
    texts, labels = _examples(n, seed)
    rows = [(k, label, features(t, s, e, k)) for t, label in zip(texts, labels) for s, e, k in candidates(t)]
    if docs is not None:
        rows += [(r.kind, r.label, r.x) for r in drawn(docs)]
    kinds, y, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float), np.array([r[2] for r in rows])
    held = np.arange(len(y)) % 3 == 0
    model = BoostedTrees().fit(x[~held], y[~held]).calibrate(x[held], y[held])
    p, cuts = model.probability(x), {}
    for k in KINDS:
        mine = held & (kinds == k)
        order = np.argsort(-p[mine], kind="stable")
        precision = np.cumsum(y[mine][order]) / np.arange(1, mine.sum() + 1)
        ok = np.flatnonzero(precision >= PRECISION)  # the lowest probability down to which the precision holds
        cuts[k] = max(0.5, float(p[mine][order][ok[-1]])) if len(ok) else 1.1
    return model, cuts


def all_spans(text: str, model: BoostedTrees, cuts: dict[str, float]) -> tuple[list, list]:
    """Base spans, and base spans plus those that the model accepts."""
    base = base_spans(text)
    found = candidates(text)
    fresh = _clear(found, [(s, e) for s, e, _ in base]) if base else found
    if not fresh:
        return base, base
    p = model.probability(np.array([features(text, *c) for c in fresh]))
    added: list[tuple[int, int, str]] = []  # in order, without overlap
    for q, c in sorted(zip(p.tolist(), fresh), key=lambda z: (-z[0], z[1])):
        if q < cuts[c[2]]:
            continue
        i = bisect.bisect_left(added, c)
        if (i == 0 or added[i - 1][1] <= c[0]) and (i == len(added) or added[i][0] >= c[1]):
            added.insert(i, c)
    return base, sorted({*base, *added}, key=lambda s: (s[0], ORDER[s[2]], s[1]))


def _clear(found: list, taken: list) -> list:
    """Candidates that do not lie within taken spans; taken is merged first, so one look-up each is enough."""
    merged: list[list[int]] = []
    for s, e in sorted(taken):
        if merged and s <= merged[-1][1]:
            merged[-1][1] = max(e, merged[-1][1])
        else:
            merged.append([s, e])
    starts = [m[0] for m in merged]
    out = []
    for c in found:
        i = bisect.bisect_right(starts, c[0]) - 1
        if i < 0 or merged[i][1] < c[1]:
            out.append(c)
    return out


def _text_of(spans: list) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in spans)


FOUND = StructType(
    [StructField("doc_id", LongType())]
    + [StructField(f"n_{k}", LongType()) for k in KINDS]
    + [StructField("base_sha256", StringType()), StructField("spans", StringType())]
)


def find(docs: DataFrame, model=None) -> DataFrame:
    """One row per document: counts and digest of the base spans, and all spans."""
    model, cuts = model or train(docs=docs)

    def make():
        def run(ids, texts):
            rows = []
            for i, t in zip(ids, texts):
                base, every = all_spans(t or "", model, cuts)
                kinds = [k for _, _, k in base]
                rows.append([i, *(kinds.count(k) for k in KINDS), hashlib.sha256(_text_of(base).encode()).hexdigest(), _text_of(every)])
            yield list(zip(*rows))

        return run

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), ["doc_id", "text"], make, FOUND)


def redact_text(text: str | None, model, cuts) -> str | None:
    """The text with each run of overlapping spans replaced by the name of its first kind."""
    if not text:
        return text
    out, at, pending = [], 0, None
    for s, e, k in all_spans(text, model, cuts)[1]:
        if pending and s < pending[1]:
            pending[1] = max(pending[1], e)
            continue
        if pending:
            out += [text[at : pending[0]], f"[{pending[2].upper()}]"]
            at = pending[1]
        pending = [s, e, k]
    if pending:
        out += [text[at : pending[0]], f"[{pending[2].upper()}]"]
        at = pending[1]
    return "".join(out) + text[at:]


def redact(docs: DataFrame, model=None) -> DataFrame:
    """The documents with personal data replaced in ``text``; ``n_chars`` follows where it exists."""
    model, cuts = model or train(docs=docs)
    arrow_cols = docs.columns
    at = arrow_cols.index("text")

    def make():
        def run(*cols):
            cols = list(cols)
            cols[at] = [redact_text(t, model, cuts) for t in cols[at]]
            yield cols

        return run

    out = map_rows(docs, arrow_cols, make, docs.schema)
    return out.withColumn("n_chars", F.length(F.coalesce("text", F.lit(""))).cast("long")) if "n_chars" in arrow_cols else out
