"""BPE encoding and decoding through a minimal acyclic transducer.

Words that are frequent in the corpus are compiled into an acyclic automaton with
shared suffixes; the number of a word (the count of words before it, summed along
its path) points to its ids. Executors memory-map the compiled file. Words outside
the lexicon are merged exactly, so the lexicon's bound changes speed alone. Texts are
cut, and their ids and tokens put together, a column at a time: Python sees each
different stretch between blanks once a batch.

Defined results: null counts as the empty text, which has no ids and decodes to
the empty string; repeated rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
import mmap
import os
import re
import struct
import tempfile
import unicodedata
from bisect import bisect_left
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import SparkFiles
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import Memo, bounded_batches, map_rows, materialise, new_folder

#: Words compiled into the automaton, by corpus frequency. A bound of the driver's memory.
LEXICON_WORDS = 100_000
#: Distinct words, with what stands beside them between blanks, that a counting task holds before it hands its counts on.
COUNT_FLUSH = 400_000
LONGEST_WORD = 64
#: Letters and bytes of ids that a memo of a worker holds at most, however long the words are.
MEMO_BYTES = 32 << 20
#: Below this code point NFC changes nothing and lower-casing is the same everywhere.
PLAIN_BELOW = 0x300


def byte_chars() -> list[str]:
    """The printable character of each byte in byte-level vocabularies."""
    keep = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in keep else chr(next(spare)) for b in range(256)]


class Splitter:
    """Texts to words, as the tokenizer's normaliser and pre-tokeniser do."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers, Regex

        spec = json.load(open(path))
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.special = {a["content"]: a["id"] for a in spec["added_tokens"]}
        self.cut = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.normalise = Tokenizer.from_file(path).normalizer.normalize_str
        self.split = pre_tokenizers.Split(Regex(pattern), "removed", invert=True).pre_tokenize_str
        low = [chr(i) for i in range(PLAIN_BELOW)]
        letter = "".join(re.escape(c) for c in low if unicodedata.category(c)[0] == "L")
        number = "".join(re.escape(c) for c in low if unicodedata.category(c)[0] == "N")
        space = "\t-\r \x85\xa0"
        plain = pattern.replace("[^\\s\\p{L}\\p{N}]", f"[^{space}{letter}{number}]").replace("\\p{L}", letter).replace("[\\p{N}]", f"[{number}]")
        self.plain = re.compile(plain)
        # Capitals whose small letters lie beyond what the plain pattern knows as letters.
        beyond = "".join(c for c in low if any(x >= chr(PLAIN_BELOW) and unicodedata.category(x)[0] in "LN" for x in c.lower()))
        self.rare = re.compile(f"[^\x00-{chr(PLAIN_BELOW - 1)}]|[{beyond}]")
        # Blanks to Python but not to the pattern, or the other way round; and what may begin a special token. Arrow reads it, too.
        self.odd = f"[^\\x00-{chr(PLAIN_BELOW - 1)}]|[\\x1c-\\x1f\\x85\\xa0{beyond}]|<\\|"

    def stretches(self, texts: pa.Array) -> tuple[pa.Array, pa.ListArray]:
        """Which texts need more care; and what blanks part in the others, A-Z lower-cased: no word spans a blank."""
        texts = pc.fill_null(texts, "")
        odd = pc.match_substring_regex(texts, self.odd)
        return odd, pc.ascii_split_whitespace(pc.ascii_lower(pc.if_else(odd, pa.scalar("", texts.type), texts)))

    def words(self, text: str) -> list[str]:
        if self.rare.search(text) is None:
            return self.plain.findall(text.lower())
        return [w for w, _ in self.split(self.normalise(text))]

    def pieces(self, text: str):
        """Words of each stretch between special tokens, and those tokens' ids."""
        if self.cut is None or "<|" not in text:
            yield self.words(text), None
            return
        for i, part in enumerate(self.cut.split(text)):
            if i % 2:
                yield [], self.special[part]
            elif part:
                yield self.words(part), None


class Merger:
    """Exact merging of one word: lowest rank first, leftmost among equals."""

    #: Symbols up to which a plain list of ranks beats a heap.
    SHORT = 48

    def __init__(self, path: str):
        spec = json.load(open(path))
        model = spec["model"]
        self.vocab, self.suffix = model["vocab"], model["end_of_word_suffix"] or ""
        merges = [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in model["merges"]]
        self.rank = {m: i for i, m in enumerate(merges)}
        self.joined = [a + b for a, b in merges]
        self.chars = byte_chars()

    def ids(self, word: str) -> list[int]:
        sym = [self.chars[b] for b in word.encode("utf-8")]
        if not sym:
            return []
        sym[-1] += self.suffix
        sym = self._short(sym) if len(sym) <= self.SHORT else self._long(sym)
        return [self.vocab[s] for s in sym if s in self.vocab]

    def _short(self, sym: list[str]) -> list[str]:
        none, get = len(self.joined), self.rank.get
        ranks = [get(p, none) for p in zip(sym, sym[1:])]
        while ranks and (r := min(ranks)) < none:
            i = ranks.index(r)
            sym[i : i + 2] = [self.joined[r]]
            del ranks[i]
            if i < len(ranks):
                ranks[i] = get((sym[i], sym[i + 1]), none)
            if i:
                ranks[i - 1] = get((sym[i - 1], sym[i]), none)
        return sym

    def _long(self, sym: list[str]) -> list[str]:
        n, rank = len(sym), self.rank
        nxt, prv, heap = list(range(1, n + 1)), list(range(-1, n - 1)), []

        def offer(i: int) -> None:
            j = nxt[i]
            if j < n and (r := rank.get((sym[i], sym[j]))) is not None:
                heapq.heappush(heap, (r, i, sym[i], sym[j]))

        for i in range(n - 1):
            offer(i)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = nxt[i]
            if sym[i] != a or j >= n or sym[j] != b:
                continue
            sym[i], sym[j] = a + b, ""
            nxt[i] = nxt[j]
            if nxt[j] < n:
                prv[nxt[j]] = i
            offer(i)
            if prv[i] >= 0:
                offer(prv[i])
        return [s for s in sym if s]


@functools.lru_cache(4)
def splitter_of(path: str) -> Splitter:
    """One for all tasks of a worker process."""
    return Splitter(path)


@functools.lru_cache(4)
def merger_of(path: str) -> Merger:
    return Merger(path)


def compile_lexicon(entries: list[tuple[str, list[int]]], path: str) -> None:
    """Write a minimal acyclic automaton of the words, each with its ids, to one file."""
    entries = sorted(dict(entries).items())
    register: dict[tuple, int] = {}
    edges: list[tuple] = []  # of finished states: (final, ((label, target), ...))
    path_nodes: list[list] = [[False, []]]  # unfinished states along the last word

    def finish(down_to: int) -> None:
        while len(path_nodes) - 1 > down_to:
            final, out = path_nodes.pop()
            key = (final, tuple(out))
            state = register.get(key)
            if state is None:
                state = register[key] = len(edges)
                edges.append(key)
            path_nodes[-1][1][-1] = (path_nodes[-1][1][-1][0], state)

    last = ""
    for word, _ in entries:
        common = len(os.path.commonprefix([last, word]))
        finish(common)
        for c in word[common:]:
            path_nodes[-1][1].append((ord(c), -1))
            path_nodes.append([False, []])
        path_nodes[-1][0] = True
        last = word
    finish(0)
    edges.append((path_nodes[0][0], tuple(path_nodes[0][1])))
    words_below = []
    first, label, target, skip, final = [0], [], [], [], []
    for is_final, out in edges:  # targets come before their sources
        n = int(is_final)
        for c, t in out:
            label.append(c)
            target.append(t)
            skip.append(n)
            n += words_below[t]
        words_below.append(n)
        final.append(int(is_final))
        first.append(len(label))
    ends = np.cumsum([0] + [len(i) for _, i in entries])
    parts = [first, label, target, skip, final, ends, [x for _, i in entries for x in i]]
    head = np.array([len(p) for p in parts], np.int32)
    with open(path, "wb") as f:
        for p in (head, *parts):
            f.write(np.asarray(p, np.int32).tobytes())


class Lexicon:
    """A compiled lexicon, memory-mapped."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.map = mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ)
        data = memoryview(self.map).cast("i")
        at, parts = 7, []
        for n in data[:7]:
            parts.append(data[at : at + n])
            at += n
        self.first, self.label, self.target, self.skip, self.final, self.ends, self.out = parts
        self.root = len(self.final) - 1

    def ids(self, word: str) -> list[int] | None:
        state, number, first, label = self.root, 0, self.first, self.label
        for c in map(ord, word):
            hi = first[state + 1]
            at = bisect_left(label, c, first[state], hi)
            if at == hi or label[at] != c:
                return None
            number += self.skip[at]
            state = self.target[at]
        return self.out[self.ends[number] : self.ends[number + 1]].tolist() if self.final[state] else None


def word_counts(docs: DataFrame, path: str) -> DataFrame:
    """How often each word of the tokeniser occurs in the whole corpus."""

    def make():
        splitter, held, words = splitter_of(path), Counter(), Counter()

        def run(texts):
            nonlocal held, words
            odd, parts = splitter.stretches(texts)
            counts = pc.value_counts(parts.values)
            for stretch, n in zip(_strings(counts.field("values")), counts.field("counts").tolist()):
                held[stretch] += n
            for t in texts.filter(odd).to_pylist():
                for own, _ in splitter.pieces(t):
                    words.update(own)
            if len(held) + len(words) > COUNT_FLUSH:
                yield counted()
                held, words = Counter(), Counter()

        def counted():
            for stretch, n in held.items():
                for w in splitter.plain.findall(stretch.lower()):
                    words[w] += n
            return list(words), list(words.values())

        def rest():
            if held or words:
                yield counted()

        return run, rest

    schema = StructType([StructField("word", StringType()), StructField("n", LongType())])
    return _map_with_rest(docs, make, schema).groupBy("word").agg(F.sum("n").alias("n"))


def _strings(values: pa.Array) -> list[str]:
    return values.to_numpy(zero_copy_only=False).tolist()


def _map_with_rest(docs: DataFrame, make, schema: StructType) -> DataFrame:
    """Batches of texts to rows, for a function that also has something to say when the task ends."""
    arrow = to_arrow_schema(schema)

    def run(batches):
        each, rest = make()
        out = lambda g: (pa.RecordBatch.from_arrays([pa.array(v, type=f.type) for v, f in zip(x, arrow)], schema=arrow) for x in g)
        for batch in batches:
            yield from out(each(batch.column(0)))
        yield from out(rest())

    bounded_batches(docs.sparkSession)
    return docs.select("text").mapInArrow(run, schema)


def frequent_words(docs: DataFrame, path: str, most: int = LEXICON_WORDS) -> list[str]:
    """At most ``most`` words, the most frequent of the corpus; never more than those reach the driver.

    Counts are put in classes of an eighth of an octave, and whole classes are taken from the top.
    """
    counts = word_counts(docs, path).where((F.col("n") > 1) & (F.length("word") <= LONGEST_WORD))
    counts = materialise(counts.withColumn("class", F.floor(F.log2("n") * 8).cast("int")), "words")
    least, total = 1 << 30, 0
    for r in counts.groupBy("class").count().orderBy(F.desc("class")).collect():  # 512 classes at most
        if total + r["count"] > most:
            break
        least, total = r["class"], total + r["count"]
    return [r.word for r in counts.where(F.col("class") >= least).select("word").collect()]


def build_lexicon(docs: DataFrame, path: str, most: int = LEXICON_WORDS) -> str:
    """Compile the corpus's most frequent words; returns the name under which executors find the file.

    The file goes to the shared folder, from which every executor fetches its copy to map.
    """
    merger, spark = Merger(path), docs.sparkSession
    shared = new_folder(spark, "lexicon")
    name = f"{shared.rsplit('/', 1)[1]}.bin"
    with tempfile.TemporaryDirectory() as folder:  # the driver's own, for as long as the copy takes
        local = os.path.join(folder, name)
        compile_lexicon([(w, merger.ids(w)) for w in frequent_words(docs, path, most)], local)
        jvm = spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{shared}/{name}")
        at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).copyFromLocalFile(jvm.org.apache.hadoop.fs.Path(f"file://{local}"), at)
    spark.sparkContext.addFile(f"{shared}/{name}")
    return name


class SizedMemo(Memo):
    """A memo bounded by the size of its keys and values, too: it outlives a task."""

    size = 0

    def __missing__(self, key):
        out = self.fn(key)
        self.size += len(key) + len(out)
        if len(self) >= self.most or self.size > MEMO_BYTES:
            self.clear()
            self.size = len(key) + len(out)
        self[key] = out
        return out


class Codec:
    """Encoder and decoder."""

    def __init__(self, path: str, lexicon: Lexicon | None):
        self.splitter, self.merger, self.lexicon = splitter_of(path), merger_of(path), lexicon
        self.token = {i: t for t, i in self.merger.vocab.items()} | {i: t for t, i in self.splitter.special.items()}
        #: The bytes of each token behind a blank, by id.
        self.spelled = pa.array([f" {self.token.get(i, '')}".encode() for i in range(max(self.token) + 1)], pa.large_binary())
        self.memo = SizedMemo(lambda w: struct.pack(f"<{len(i := self.word_ids(w))}I", *i))
        self.whole = SizedMemo(lambda stretch: b"".join(map(self.memo.__getitem__, self.splitter.plain.findall(stretch.lower()))))

    def word_ids(self, word: str) -> list[int]:
        known = self.lexicon.ids(word) if self.lexicon else None
        return self.merger.ids(word) if known is None else known

    def encode(self, text: str) -> list[bytes]:
        """Ids of any text as little-endian 32-bit integers, one string of bytes for each word."""
        out: list[bytes] = []
        for words, special in self.splitter.pieces(text):
            out += map(self.memo.__getitem__, words)
            if special is not None:
                out.append(np.array([special], "<u4").tobytes())
        return out

    def encode_all(self, texts: pa.Array) -> list[bytes | memoryview]:
        """The ids of each text. Each different stretch is looked up once; Arrow copies its ids to all its places."""
        odd, parts = self.splitter.stretches(texts)
        stretches = parts.values.dictionary_encode()
        each = pa.array(list(map(self.whole.__getitem__, _strings(stretches.dictionary))), pa.large_binary())
        data, at = _data_and_ends(each.take(stretches.indices))
        ends = at[parts.offsets.to_numpy()].tolist()
        out = [data[a:b] for a, b in zip(ends, ends[1:])]
        for i in np.flatnonzero(odd.to_numpy(zero_copy_only=False)):
            out[i] = b"".join(self.encode(texts[i].as_py()))
        return out

    def decode_all(self, ids: list[bytes | memoryview]) -> list[memoryview]:
        """Tokens joined by blanks, in UTF-8: this tokeniser's file names no decoder."""
        joined = np.frombuffer(b"".join(ids), "<u4")
        data, at = _data_and_ends(self.spelled.take(pa.array(joined)))
        ends = at[np.cumsum([0] + [len(i) // 4 for i in ids])].tolist()
        return [data[a:b][1:] for a, b in zip(ends, ends[1:])]

    def decode(self, parts: list[bytes]) -> str:
        return str(self.decode_all([b"".join(parts)])[0], "utf-8")


def _data_and_ends(values: pa.LargeBinaryArray) -> tuple[memoryview, np.ndarray]:
    """The bytes of all values one after the other, and where each one begins; the last entry is the end."""
    _, ends, data = values.buffers()
    return memoryview(data or b"").cast("B"), np.frombuffer(ends, np.int64) if len(values) else np.zeros(1, np.int64)


@functools.lru_cache(1)
def codec_of(path: str, lexicon: str) -> Codec:
    """One for all tasks of a worker process, with the words that it has met. ``lexicon`` is new for every run."""
    return Codec(path, Lexicon(lexicon))


CODED = StructType(
    [StructField("doc_id", LongType()), StructField("n_tokens", LongType())]
    + [StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType())]
)


def encode_decode(docs: DataFrame, path: str, most: int = LEXICON_WORDS) -> DataFrame:
    """One row per document: number of ids, digest of the ids, digest of the decoded text."""
    name = build_lexicon(docs, path, most)

    def columns(codec, texts):
        ids = codec.encode_all(texts)
        digests = ([hashlib.sha256(x).hexdigest() for x in of] for of in (ids, codec.decode_all(ids)))
        return [len(x) // 4 for x in ids], *digests

    return _map_coded(docs, path, name, columns, CODED)


def token_ids(docs: DataFrame, path: str, most: int = LEXICON_WORDS) -> DataFrame:
    """The ids themselves: doc_id, ids array<int>."""
    from pyspark.sql.types import ArrayType, IntegerType

    name = build_lexicon(docs, path, most)

    def columns(codec, texts):
        return ([np.frombuffer(x, "<u4").tolist() for x in codec.encode_all(texts)],)

    schema = StructType([StructField("doc_id", LongType()), StructField("ids", ArrayType(IntegerType()))])
    return _map_coded(docs, path, name, columns, schema)


def _map_coded(docs: DataFrame, path: str, name: str, columns, schema: StructType) -> DataFrame:
    """doc_id, and the columns that a function makes of a codec and a batch of texts."""
    arrow = to_arrow_schema(schema)

    def run(batches):
        codec = codec_of(path, SparkFiles.get(name))
        for batch in batches:
            made = zip(columns(codec, batch.column(1)), list(arrow)[1:], strict=True)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(v, type=f.type) for v, f in made)], schema=arrow)

    bounded_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def decode_ids(encoded: DataFrame, path: str) -> DataFrame:
    """The text of each row of ids: doc_id, text."""

    def make():
        codec = Codec(path, None)

        def run(ids, rows):
            yield ids, [" ".join(codec.token[i] for i in r or []) for r in rows]

        return run

    schema = StructType([StructField("doc_id", LongType()), StructField("text", StringType())])
    return map_rows(encoded, ["doc_id", "ids"], make, schema)
