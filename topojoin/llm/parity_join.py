"""N-gram Jaccard join through parity sketches.

A document's shingles are XOR-ed into the blocks of a sketch, each shingle into one
block, so two sketches differ in no more blocks than the sets differ in shingles.
In a band of sizes the similarity asked for bounds that difference by some d, and
with more than d blocks at least one block must be equal: equal blocks are the join
keys (pigeonhole). Empty blocks are equal by chance; there are enough spare blocks
that a document may pass over a number of these, and one with more of them joins
by the blocks of a second, independent partition. A sketch of single bits,
whose Hamming distance bounds the difference from below, looks at candidates before
whole sets do; it has about a bit for each shingle, so that it tells long texts apart
too, and folds to the size of a shorter one.

Equal sets are one node from the start. Among the nodes of an equal block only the
edges to its smallest node are tested first, strongest first; nodes that end in
another component than that node are then tested against the other nodes of the
block. Every linked pair shares a block, so no link between components is lost,
and near copies of one text cost one test each instead of all pairs.

Defined results: null, empty and blank texts have no shingles and link with nothing;
texts with fewer words than a shingle are one shingle; equal sets link; rows that
repeat a doc_id are documents of their own, each in the component of its own text; rows
without an id link like others but name no component; other columns are ignored by
``components`` and kept by ``keep_one``, which keeps or drops rows equal in id and text
together. Sets are compared by 64-bit
shingle hashes and named by 64 bits of their digest.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.types import BinaryType, IntegerType, LongType, StructField, StructType

from .common import Memo, bounded_batches, map_rows, materialise, partitions
from .components import connected

#: Similarity in hundredths: link when 100 * intersection >= SIMILAR * union.
SIMILAR = 85
SKETCH_WORDS = 8
FLUSH_RECORDS = 400_000
#: Join keys that one task gathers and sorts, nearly: more text makes more tasks.
TASK_KEYS = 16_000_000
#: Sets on either side of a cell when the nodes around a hub are tested, and their shingles altogether: with sketches, and with whole sets.
SKETCH_CELL, SET_CELL = (4096, 4096, 1 << 25), (512, 256, 1 << 21)

_U = np.uint64
_MULT = [_U(0x9E3779B97F4A7C15), _U(0xC2B2AE3D27D4EB4F), _U(0x165667B19E3779F9), _U(0xD6E8FEB86659FD93)]


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Shingler:
    """Texts to sorted arrays of distinct shingle hashes."""

    def __init__(self, words: int):
        self.n, self.code = words, Memo(xxhash.xxh3_64_intdigest, 200_000)

    def __call__(self, text: str | None) -> np.ndarray:
        w = (text or "").encode("utf-8").lower().split()
        if not w:
            return np.zeros(0, np.uint64)
        h = np.fromiter(map(self.code.__getitem__, w), np.uint64, len(w))
        k = min(self.n, len(w))
        out = np.full(len(w) - k + 1, k, np.uint64)
        for i in range(k):
            out = mix(out + h[i : len(w) - k + 1 + i] * _MULT[i % 4] + _U(i))
        return np.unique(out)


def set_id(s: np.ndarray) -> int:
    """64 bits of the digest of a set, as a signed number."""
    return int(np.uint64(xxhash.xxh3_64_intdigest(s.tobytes(), 17)).astype(np.int64))


class Bands:
    """Bands of set sizes: sets that can link lie in the same band or in neighbours."""

    def __init__(self, similar: int):
        self.similar, self.top, self.sizes = similar, [0], {}

    def of(self, n: int) -> int:
        while self.top[-1] < n:
            low = self.top[-1] + 1
            self.top.append(max(low, low * 100 // self.similar))
        return int(np.searchsorted(self.top, n))

    def difference(self, band: int) -> int:
        """Most shingles in which linked sets of the band can differ."""
        self.of(self.top[-1] + 1) if band >= len(self.top) else None
        return 2 * self.top[band] * (100 - self.similar) // (100 + self.similar)

    def blocks(self, band: int) -> tuple[int, int]:
        """(d, blocks): over d blocks by as many spare ones as the band's sets are likely to leave empty."""
        if band not in self.sizes:
            d, spare = self.difference(band), 1
            least = self.top[max(band - 2, 0)] + 1  # of the band before, whose sets join here too
            while spare < d:
                k = d + 1 + spare
                empty = k * np.exp(-least / k)
                if spare >= empty + 2.5 * np.sqrt(empty):
                    break
                spare += 1
            self.sizes[band] = d, d + 1 + spare
        return self.sizes[band]


def _blocks(h: np.ndarray, k: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """The k blocks of the sketch, 64 bits each, and which of them no shingle is in."""
    out, empty = np.zeros(k, np.uint64), np.ones(k, bool)
    if seed:
        h = np.sort(mix(h + _U(seed)))
    block = (((h >> _U(32)) * _U(k)) >> _U(32)).astype(np.int64)  # h ascends, so do the blocks
    start = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]]))
    out[block[start]] = np.bitwise_xor.reduceat(mix(h), start)
    empty[block[start]] = False
    return out, empty


def block_keys(h: np.ndarray, bands: Bands) -> np.ndarray:
    """Join keys of one set."""
    if not len(h):
        return np.zeros(0, np.uint64)
    own, out = bands.of(len(h)), []
    for band in (own, own + 1):
        d, k = bands.blocks(band)
        if not d:
            continue  # only equal sets can link
        bits, empty = _blocks(h, k, 0)
        one = mix(bits ^ mix(np.arange(k, dtype=np.uint64) * _MULT[0] + _U(band)))
        out.append(one[~empty])
        if empty.sum() > k - d - 1:  # a linked set may share nothing but empty blocks with this one, and has as many itself
            out.append(mix(_blocks(h, d + 1, 0x5851)[0] + mix(np.arange(d + 1, dtype=np.uint64) * _MULT[1] + _U(band))))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def sketch(h: np.ndarray, words: int = SKETCH_WORDS) -> np.ndarray:
    """A parity sketch of the whole set, for a first look at candidates."""
    at = ((h >> _U(17)) & _U(64 * words - 1)).astype(np.int64)
    odd = (np.bincount(at, minlength=64 * words) & 1).astype(np.uint8)
    return np.packbits(odd, bitorder="little").view(np.int64)


def wide_sketch(h: np.ndarray) -> bytes | None:
    """A sketch with at least a bit for each shingle; none where the small one has that many."""
    if len(h) <= 64 * SKETCH_WORDS:
        return None
    return sketch(h, 1 << (-(-len(h) // 64) - 1).bit_length()).tobytes()


def folded(wide: np.ndarray, words: int) -> np.ndarray:
    """Wide sketches (the last axis) as they would be with fewer words."""
    return np.bitwise_xor.reduce(wide.reshape(*wide.shape[:-1], -1, words), axis=-2)


NODES = StructType(
    [StructField(c, LongType()) for c in ("doc_id", "digest", "n", "sid")]
    + [StructField(f"s{i}", LongType()) for i in range(SKETCH_WORDS)] + [StructField("wide", BinaryType())]
)


def nodes(docs: DataFrame, words: int) -> DataFrame:
    """doc_id, a digest of the text, size and name of its set, the small sketch, and the wide one of a large set."""

    def make():
        shingler = Shingler(words)

        def run(ids, digests, texts):
            sets = [shingler(t) for t in texts]
            sk = np.array([sketch(s) for s in sets])
            yield [ids, digests, [len(s) for s in sets], [set_id(s) for s in sets], *sk.T, [wide_sketch(s) for s in sets]]

        return run

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest_of("text"), "text"), ["doc_id", "digest", "text"], make, NODES)


def digest_of(text: str) -> Column:
    return F.xxhash64(text).alias("digest")


BLOBS = StructType([
    StructField("p", IntegerType()), StructField("low", BinaryType()), StructField("high", BinaryType()), StructField("sids", BinaryType()),
])


def records(docs: DataFrame, words: int, similar: int, parts: int) -> DataFrame:
    """Join keys and set names, packed by the partition that each key belongs to."""

    def run(batches):
        shingler, bands = Shingler(words), Bands(similar)
        held: dict[int, np.ndarray] = {}
        size = 0
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for t in batch.slice(at, 256).column(0).to_pylist():
                    s = shingler(t)
                    sid = set_id(s)
                    if sid not in held:  # copies in this task speak once
                        held[sid] = keys = block_keys(s, bands)
                        size += len(keys)
                    if size > FLUSH_RECORDS:
                        yield _packed(held, parts)
                        held, size = {}, 0
        if size:
            yield _packed(held, parts)

    bounded_batches(docs.sparkSession)
    return docs.select("text").mapInArrow(run, BLOBS)


def _packed(held: dict[int, np.ndarray], parts: int) -> pa.RecordBatch:
    keys = np.concatenate(list(held.values()))
    sids = np.repeat(np.fromiter(held, np.int64, len(held)), [len(v) for v in held.values()])
    p = ((keys >> _U(48)) * _U(parts) >> _U(16)).astype(np.int64)
    order = np.argsort(p, kind="stable")
    keys, sids, p = keys[order], sids[order], p[order]
    cut = np.searchsorted(p, np.arange(parts + 1))
    rows = [(i, a, b) for i, (a, b) in enumerate(zip(cut, cut[1:])) if b > a]
    low, high = keys.astype(np.uint32), (keys >> _U(32)).astype(np.uint16)
    return pa.RecordBatch.from_arrays(
        [
            pa.array([i for i, _, _ in rows], pa.int32()), pa.array([low[a:b].tobytes() for _, a, b in rows], pa.binary()),
            pa.array([high[a:b].tobytes() for _, a, b in rows], pa.binary()), pa.array([sids[a:b].tobytes() for _, a, b in rows], pa.binary()),
        ], names=["p", "low", "high", "sids"],
    )


GROUPS = StructType([
    StructField("a", LongType()), StructField("b", LongType()), StructField("w", LongType()), StructField("members", BinaryType()),
])


def shared_blocks(packed: DataFrame, parts: int) -> DataFrame:
    """Edges to the smallest node of each shared key (w > 0: keys shared), and keys of three or more nodes (w = 0)."""

    def run(batches):
        low, high, sids = [], [], []
        for batch in batches:
            for name, out in (("low", low), ("high", high), ("sids", sids)):
                out += [b.as_py() for b in batch.column(batch.schema.get_field_index(name))]
        key = np.frombuffer(b"".join(low), np.uint32).astype(np.uint64) | (np.frombuffer(b"".join(high), np.uint16).astype(np.uint64) << _U(32))
        sid = np.frombuffer(b"".join(sids), np.int64)
        del low, high, sids
        if not len(key):
            return
        order = np.argsort(key, kind="stable")
        key, sid = key[order], sid[order]
        same = key[1:] == key[:-1]
        keep = np.concatenate([same, [False]]) | np.concatenate([[False], same])
        key, sid = key[keep], sid[keep]
        order = np.lexsort((sid, key))
        key, sid = key[order], sid[order]
        new = np.concatenate([[True], (key[1:] != key[:-1]) | (sid[1:] != sid[:-1])]) if len(key) else np.zeros(0, bool)
        key, sid = key[new], sid[new]
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, int)
        size = np.diff(np.append(start, len(key)))
        hub = np.repeat(sid[start], size)
        other = np.ones(len(sid), bool)
        other[start] = False
        pair = np.stack([sid[other], hub[other]], 1)
        if len(pair):
            o = np.lexsort((pair[:, 1], pair[:, 0]))
            pair = pair[o]
            first = np.flatnonzero(np.concatenate([[True], (pair[1:] != pair[:-1]).any(1)]))
            n = np.diff(np.append(first, len(pair)))
            pair = pair[first]
            yield pa.RecordBatch.from_arrays(
                [pa.array(pair[:, 0]), pa.array(pair[:, 1]), pa.array(n, pa.int64()), pa.nulls(len(n), pa.binary())], names=["a", "b", "w", "members"]
            )
        big = np.flatnonzero(size > 2)
        for at in range(0, len(big), 2000):
            g = big[at : at + 2000]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(key[start[g]].astype(np.int64)), pa.array(sid[start[g]]), pa.array(np.zeros(len(g), np.int64)),
                    pa.array([sid[start[i] : start[i] + size[i]].tobytes() for i in g], pa.binary()),
                ], names=["a", "b", "w", "members"],
            )

    return packed.repartitionById(parts, F.col("p")).mapInArrow(run, GROUPS)


class JaccardJoin:
    """One run: keeps what the rounds of tests share."""

    def __init__(self, docs: DataFrame, words: int, similar: int):
        self.docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
        self.words, self.similar = words, similar
        self.nodes = materialise(nodes(docs, words), "nodes")
        cols = [f"s{i}" for i in range(SKETCH_WORDS)]
        self.sets = self.nodes.where("n > 0").groupBy("sid").agg(
            F.min("doc_id").alias("doc"), F.min("n").alias("n"), *(F.min(c).alias(c) for c in cols)
        )
        bare = self.nodes.where("n > 0").groupBy("sid").agg(F.min("doc_id").alias("doc"), F.min("digest").alias("digest")).where("doc IS NULL")
        lone = not self.nodes.where("doc_id IS NULL AND n > 0").isEmpty()
        self.bare = materialise(bare.select("sid", "digest"), "bare") if lone else None  # sets that only rows without an id have
        self.wides = materialise(self.nodes.where("wide is not null").groupBy("sid").agg(F.min("wide").alias("wide")), "wides")
        keys = self.nodes.agg(F.sum("n")).first()[0] or 0  # a set has fewer keys than shingles
        parts = max(partitions(docs.sparkSession), -(-keys // TASK_KEYS))
        found = materialise(shared_blocks(records(docs, words, similar, parts), parts), "blocks")
        self.groups = found.where("w = 0").select(F.col("a").alias("key"), F.col("b").alias("hub"), "members")
        self.edges = self.hold(found.where("w > 0").groupBy("a", "b").agg(F.sum("w").alias("w")))

    @staticmethod
    def hold(df: DataFrame) -> DataFrame:
        """Written out: plans stay short, whatever the number of rounds."""
        return materialise(df, "round")

    def plausible(self, pairs: DataFrame) -> DataFrame:
        """Pairs whose sizes and small sketches allow a link."""
        side = lambda x: self.sets.select(F.col("sid").alias(x), F.col("n").alias(f"n_{x}"), *(F.col(f"s{i}").alias(f"{x}{i}") for i in range(SKETCH_WORDS)))
        both = pairs.join(side("a"), "a").join(side("b"), "b")
        differ = sum((F.bit_count(F.col(f"a{i}").bitwiseXOR(F.col(f"b{i}"))) for i in range(SKETCH_WORDS)), F.lit(0))
        ok = (F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * self.similar) & (
            differ * (100 + self.similar) <= (F.col("n_a") + F.col("n_b")) * (100 - self.similar)
        )
        seen = self.hold(both.where(ok).select(*pairs.columns, "n_a", "n_b"))
        large = F.least("n_a", "n_b") > 64 * SKETCH_WORDS
        wide = lambda x: self.wides.select(F.col("sid").alias(x), F.col("wide").alias(f"wide_{x}"))
        names, similar = pairs.columns, self.similar

        def test():
            def run(n, m, x, y, *cols):
                ok = []
                for i in range(len(n)):
                    s, t = np.frombuffer(x[i], np.uint64), np.frombuffer(y[i], np.uint64)
                    k = min(len(s), len(t))
                    differ = int(np.bitwise_count(folded(s, k) ^ folded(t, k)).sum(dtype=np.int64))
                    if differ * (100 + similar) <= (n[i] + m[i]) * (100 - similar):
                        ok.append(i)
                yield [[c[i] for i in ok] for c in cols]

            return run

        out = StructType([StructField(c, LongType()) for c in names])
        looked = seen.where(large).join(wide("a"), "a").join(wide("b"), "b")
        return seen.where(~large).select(*names).unionByName(map_rows(looked, ["n_a", "n_b", "wide_a", "wide_b", *names], test, out))

    def verified(self, pairs: DataFrame, bags: DataFrame) -> DataFrame:
        """The pairs (a, b) that link, by their whole sets."""
        pairs = self.hold(pairs.select("a", "b"))
        similar = self.similar
        side = lambda x: bags.select(F.col("sid").alias(x), F.col("bag").alias(f"bag_{x}"))
        both = pairs.join(side("a"), "a").join(side("b"), "b")

        def test():
            def run(a, b, x, y):
                ok = []
                for i in range(len(a)):
                    s, t = np.frombuffer(x[i], np.uint64), np.frombuffer(y[i], np.uint64)
                    common = len(s) + len(t) - len(np.unique(np.concatenate([s, t])))
                    if 100 * common >= similar * (len(s) + len(t) - common):
                        ok.append(i)
                yield [a[i] for i in ok], [b[i] for i in ok]

            return run

        out = StructType([StructField("a", LongType()), StructField("b", LongType())])
        return self.hold(map_rows(both, ["a", "b", "bag_a", "bag_b"], test, out, 64))

    def whole_sets(self, need: DataFrame) -> DataFrame:
        """sid, bag: the set of each named node, written once. Repeated rows can give a node twice, which links bear.

        The texts move to the names by one shuffle, at any size: the list of names grows with the corpus.
        """
        ids = self.hold(need.join(self.sets.select("sid", "doc"), "sid").where("doc IS NOT NULL").select(F.col("doc").alias("doc_id"), "sid"))
        texts = self.docs.join(ids.hint("shuffle_hash"), "doc_id").select("sid", "text")
        if self.bare is not None:
            bare = self.hold(need.join(self.bare, "sid"))
            texts = texts.unionByName(self.docs.where("doc_id IS NULL").withColumn("digest", digest_of("text")).join(bare, "digest").select("sid", "text"))
        words = self.words

        def shingle():
            shingler = Shingler(words)

            def run(sids, texts):
                sets = [shingler(t) for t in texts]
                ok = [i for i, s in enumerate(sets) if set_id(s) == sids[i]]  # a doc_id can have several texts
                yield [sids[i] for i in ok], [sets[i].tobytes() for i in ok]

            return run

        schema = StructType([StructField("sid", LongType()), StructField("bag", BinaryType())])
        return materialise(map_rows(texts, ["sid", "text"], shingle, schema), "sets")

    def apart(self, pairs: DataFrame, labels: DataFrame) -> DataFrame:
        """Pairs whose ends are not yet in one component."""
        side = lambda x: labels.select(F.col("node").alias(x), F.col("component").alias(f"c_{x}"))
        both = pairs.join(side("a"), "a", "left").join(side("b"), "b", "left")
        return both.where(F.coalesce("c_a", "a") != F.coalesce("c_b", "b")).select(*pairs.columns)

    def around_hubs(self, open_edges: DataFrame, labels: DataFrame) -> DataFrame:
        """Links of nodes that stand apart from a block's smallest node to other nodes of its blocks.

        Both sides of a hub are dealt into chunks of bounded size, and each pair of
        chunks is one task's cell: first with sizes and small sketches, which leaves few
        nodes, then with the whole sets of those.
        """
        hubs = open_edges.select(F.col("b").alias("hub")).distinct()

        def spread():
            def run(hub, members):
                for h, m in zip(hub, members):
                    s = np.frombuffer(m, np.int64)
                    yield np.full(len(s), h), s

            return run

        pair = StructType([StructField(c, LongType()) for c in ("hub", "sid")])
        around = self.hold(map_rows(self.groups.join(hubs, "hub"), ["hub", "members"], spread, pair).distinct())
        lost = around.select(F.col("hub").alias("hub"), F.col("sid").alias("sid")).join(open_edges.select(F.col("a").alias("sid"), F.col("b").alias("hub")), ["hub", "sid"], "left_semi")
        named = labels.select(F.col("node").alias("sid"), "component")
        looks = self.sets.drop("doc").join(self.wides, "sid", "left").join(named, "sid", "left").withColumn("component", F.coalesce("component", "sid"))
        near = self.hold(self.cells(lost, around, looks, self.near_cell(), SKETCH_CELL, "hub long, side string, sid long").distinct())
        lost, around = (near.where(F.col("side") == x).select(F.col("hub").alias("hub"), F.col("sid").alias("sid")) for x in "AB")
        bags = self.whole_sets(near.select("sid").distinct()).join(named, "sid", "left").withColumn("component", F.coalesce("component", "sid"))
        return self.hold(self.cells(lost, around, bags, self.linked_cell(), SET_CELL, "a long, b long"))

    def cells(self, lost: DataFrame, around: DataFrame, info: DataFrame, cell, bounds: tuple[int, int, int], schema: str) -> DataFrame:
        """``cell`` over pairs of bounded chunks of a hub's lost and other nodes, each with what ``info`` knows of it."""
        weight, heavy = self.sets.select("sid", "n"), bounds[2]
        chunks = lambda df, most, name: df.join(weight, "sid").groupBy("hub").agg(
            F.greatest(F.ceil(F.count("*") / most), F.ceil(F.sum("n") / heavy)).cast("int").alias(name)
        )
        sizes = self.hold(chunks(around, bounds[0], "_n").join(chunks(lost, bounds[1], "_m"), "hub"))
        chunk = lambda most, seed: F.pmod(F.xxhash64("sid", F.lit(seed)), F.col(most)).cast("int")
        along = lambda most: F.explode(F.sequence(F.lit(0), F.col(most) - 1))
        left = lost.join(sizes, "hub").withColumn("i", chunk("_m", 1)).withColumn("j", along("_n")).join(info, "sid").drop("_n", "_m")
        right = around.join(sizes, "hub").withColumn("j", chunk("_n", 2)).withColumn("i", along("_m")).join(info, "sid").drop("_n", "_m")
        anew = lambda df: df.select(*(F.col(c).alias(c) for c in df.columns)).groupBy("hub", "i", "j")
        return anew(left).cogroup(anew(right)).applyInArrow(cell, schema)

    def near_cell(self):
        """Lost nodes, and others, that have a plausible partner in another component: by sizes and sketches."""
        similar = self.similar
        cols = [f"s{i}" for i in range(SKETCH_WORDS)]

        def cell(a: pa.Table, b: pa.Table) -> pa.Table:
            mine, other = np.zeros(a.num_rows, bool), np.zeros(b.num_rows, bool)
            if a.num_rows and b.num_rows:
                x, y = (np.stack([t.column(c).to_numpy() for c in cols], 1).view(np.uint64) for t in (a, b))
                n, m, c = a.column("n").to_numpy(), b.column("n").to_numpy(), b.column("component").to_numpy()
                mine_wide, classes = a.column("wide").to_pylist(), {}
                for at, w in enumerate(b.column("wide").to_pylist()):
                    if w is not None:
                        classes.setdefault(len(w) // 8, []).append((at, w))
                wides = [(k, np.array([i for i, _ in c]), np.stack([np.frombuffer(w, np.uint64) for _, w in c])) for k, c in classes.items()]
                for k, own in enumerate(a.column("component").to_pylist()):
                    differ = np.bitwise_count(x[k] ^ y).sum(1, dtype=np.int64)
                    ok = (differ * (100 + similar) <= (n[k] + m) * (100 - similar)) & (np.minimum(n[k], m) * 100 >= np.maximum(n[k], m) * similar) & (c != own)
                    if mine_wide[k] is not None and ok.any():
                        s = np.frombuffer(mine_wide[k], np.uint64)
                        for words, at, rows in wides:
                            use = ok[at]
                            if use.any():
                                at, least = at[use], min(words, len(s))
                                differ = np.bitwise_count(folded(rows[use], least) ^ folded(s, least)).sum(1, dtype=np.int64)
                                ok[at] = differ * (100 + similar) <= (n[k] + m[at]) * (100 - similar)
                    mine[k] = ok.any()
                    other |= ok
            hub = np.concatenate([a.column("hub").to_numpy()[mine], b.column("hub").to_numpy()[other]])
            sid = np.concatenate([a.column("sid").to_numpy()[mine], b.column("sid").to_numpy()[other]])
            return pa.table([pa.array(hub, pa.int64()), pa.array(["A"] * int(mine.sum()) + ["B"] * int(other.sum()), pa.string()), pa.array(sid, pa.int64())], names=["hub", "side", "sid"])

        return cell

    def linked_cell(self):
        """One link for each lost node and component that it reaches: by the whole sets."""
        similar = self.similar

        def cell(a: pa.Table, b: pa.Table) -> pa.Table:
            out: list[tuple[int, int]] = []
            if a.num_rows and b.num_rows:
                sets = [np.frombuffer(x.as_py(), np.uint64) for x in b.column("bag")]
                size, whole = np.array([len(s) for s in sets]), np.concatenate(sets)
                start = np.concatenate([[0], np.cumsum(size)[:-1]])
                sid, comp = b.column("sid").to_numpy(), b.column("component").to_numpy()
                for own, mine, bag in zip(a.column("sid").to_pylist(), a.column("component").to_pylist(), a.column("bag")):
                    s = np.frombuffer(bag.as_py(), np.uint64)
                    at = np.minimum(np.searchsorted(s, whole), len(s) - 1)
                    common = np.add.reduceat((s[at] == whole).astype(np.int64), start)
                    hit = np.flatnonzero((100 * common >= similar * (len(s) + size - common)) & (comp != mine))
                    _, first = np.unique(comp[hit], return_index=True)
                    out += [(own, int(sid[hit[i]])) for i in first]
            return pa.table([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], names=["a", "b"])

        return cell

    def components(self) -> DataFrame:
        edges, likely = self.edges, self.hold(self.plausible(self.edges))
        top = likely.groupBy("a").agg(F.max(F.struct("w", "b")).alias("best")).select("a", F.col("best.b").alias("b"))
        bags = self.whole_sets(likely.select(F.col("a").alias("sid")).union(likely.select("b")).distinct())
        links = self.verified(top, bags)
        labels = connected(links)
        for step in (lambda: self.verified(self.apart(likely, labels), bags), lambda: self.around_hubs(self.apart(edges, labels), labels)):
            more = step()
            if not more.isEmpty():
                links = links.unionByName(more)
                labels = connected(links)
        return labels


def _classes(docs: DataFrame, words: int, similar: int) -> DataFrame:
    """doc_id, digest, n_shingles, component_id for every row of ``docs``."""
    join = JaccardJoin(docs, words, similar)
    labels = join.components()
    named = join.sets.select("sid", "doc").join(labels, F.col("sid") == F.col("node"), "left").select(
        "sid", "doc", F.coalesce("component", "sid").alias("component")
    )
    least = named.groupBy("component").agg(F.min("doc").alias("component_id"))
    ids = named.join(least, "component").select("sid", "component_id")
    return join.nodes.select("doc_id", "digest", F.col("n").alias("n_shingles"), "sid").join(ids, "sid", "left").select(
        "doc_id", "digest", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id")
    )


def components(docs: DataFrame, words: int = 4, similar: int = SIMILAR) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of ``docs``."""
    return _classes(docs, words, similar).drop("digest")


def keep_one(docs: DataFrame, words: int = 5, similar: int = 80) -> DataFrame:
    """The documents that are the smallest of their component, all columns unchanged. Rows without an id stay."""
    gone = _classes(docs, words, similar).where("doc_id <> component_id").select(F.col("doc_id").alias("_gone"), F.col("digest").alias("_text")).distinct()
    gone = materialise(gone, "gone")  # of a known size, before the planner chooses how to join
    return docs.join(gone, (F.col("doc_id").cast("long") == F.col("_gone")) & (F.xxhash64("text") == F.col("_text")), "left_anti")
