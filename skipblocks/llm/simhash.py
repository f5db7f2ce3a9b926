"""SimHash near-duplicates with BK-trees over shards of fingerprints.

A fingerprint's 64 bits are cut into four blocks. Two fingerprints that differ in at most two bits agree on two blocks
at least, so every pair of blocks gives a shard key of 32 bits, and each link shows in some shard. Only distinct
fingerprints are dealt out. A shard that stays larger than a bound is cut again by the bits that its members need not
share yet, until it holds what those bits can tell apart; so no key of the data can fill a task. Within a shard a
BK-tree, whose children hang at their integer distance to the parent, answers who lies within the radius; only edges
whose distance fits are followed.
"""

from __future__ import annotations

import math
from functools import lru_cache, partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skipblocks.llm.common import discard, documents, materialize, membership, slices, with_maybe
from skipblocks.llm.graph import Forest, components

SEED = 42
RADIUS = 2
#: Distinct fingerprints of a shard, from which on it is cut again.
SHARD = 1024
MASK = (1 << 64) - 1


def shingle_hashes(words: list[bytes], size: int) -> np.ndarray:
    if not words:
        return np.zeros(0, np.uint64)
    n = max(1, len(words) - size + 1)
    return np.fromiter((xxhash.xxh64_intdigest(b" ".join(words[k : k + size]), SEED) for k in range(n)), np.uint64, n)


def fingerprint(text: bytes, size: int = 3) -> int:
    """Bits set in over half of the shingles' hashes."""
    h = shingle_hashes(text.lower().split(), size)
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), 1 << 16):
        ones += np.unpackbits(h[k : k + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    bits = 2 * ones > len(h)
    return int.from_bytes(np.packbits(bits).tobytes(), "big")


class BkTree:
    def __init__(self, values=()):
        self.nodes: list[int] = []
        self.children: list[dict[int, int]] = []
        for v in values:
            self.add(v)

    def add(self, value: int) -> None:
        self.nodes.append(value)
        self.children.append({})
        if len(self.nodes) == 1:
            return
        at = 0
        while True:
            d = (self.nodes[at] ^ value).bit_count()
            below = self.children[at].get(d)
            if below is None:
                self.children[at][d] = len(self.nodes) - 1
                return
            at = below

    def within(self, value: int, radius: int) -> list[int]:
        """Numbers, in order of adding, of the values at most radius away."""
        out, todo = [], [0] if self.nodes else []
        while todo:
            at = todo.pop()
            d = (self.nodes[at] ^ value).bit_count()
            if d <= radius:
                out.append(at)
            for edge, below in self.children[at].items():
                if d - radius <= edge <= d + radius:
                    todo.append(below)
        return out


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, size: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id long, fp long); each distinct text of a batch is worked out once."""

    def run(batches):
        for b in slices(batches):
            known: dict[bytes, int] = {}
            fps = []
            for t in b.column(1).to_pylist():
                if t not in known:
                    known[t] = _signed(fingerprint(t, size))
                fps.append(known[t])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return documents(docs, id_col, text_col).mapInArrow(run, "doc_id long, fp long")


def _blocks(mask: int, parts: int) -> list[int]:
    """The set bits of a mask, from the top, cut into so many masks of even size."""
    bits = [b for b in range(63, -1, -1) if mask >> b & 1]
    return [sum(1 << b for b in bits[k * len(bits) // parts : (k + 1) * len(bits) // parts]) for k in range(parts)]


def _keys(mask: int, radius: int) -> list[int]:
    """Masks of which any two values within the radius agree on one at least: all choices of all but radius blocks."""
    blocks = _blocks(mask, radius + 2)
    return [sum(c) for c in combinations(blocks, 2)]


def _dealt(rows: DataFrame, radius: int) -> DataFrame:
    """rows (fp, shared): once for each key of the bits not shared yet. shared: mask of bits that a shard agrees on."""

    def run(batches):
        choices: dict[int, list[int]] = {}
        for b in batches:
            fps, shared = b.column(0).to_pylist(), b.column(1).to_pylist()
            out_f, out_m = [], []
            for f, s in zip(fps, shared, strict=True):
                if s not in choices:
                    choices[s] = [_signed((s | m) & MASK) for m in _keys(~s & MASK, radius)]
                out_f += [f] * len(choices[s])
                out_m += choices[s]
            for k in range(0, len(out_f), 20_000):
                yield pa.RecordBatch.from_arrays([pa.array(out_f[k : k + 20_000], pa.int64()), pa.array(out_m[k : k + 20_000], pa.int64())], names=["fp", "shared"])

    return rows.mapInArrow(run, "fp long, shared long").withColumn("key", F.col("fp").bitwiseAND(F.col("shared")))


def _close(shared: int, radius: int) -> bool:
    """Whether all values that agree on these bits lie within the radius."""
    return 64 - (int(shared) & MASK).bit_count() <= radius


def _linked(radius: int):
    def run(batches):
        """Rows come sorted by shard; a shard is at most as large as the bound, or all of it lies within the radius."""
        forest, shard, values = Forest(), None, []

        def close():
            if values and _close(shard[0], radius):
                for v in values[1:]:
                    forest.union(v, values[0])
            elif len(values) > 1:
                tree = BkTree(v & MASK for v in values)
                for k, v in enumerate(values):
                    for j in tree.within(v & MASK, radius):
                        if j < k:
                            forest.union(v, values[j])

        for b in batches:
            fp, shared, key = (b.column(k).to_numpy() for k in range(3))
            change = np.flatnonzero((shared[1:] != shared[:-1]) | (key[1:] != key[:-1])) + 1
            for lo, hi in zip([0, *change.tolist()], [*change.tolist(), len(fp)], strict=True):
                if lo == hi:
                    continue
                own = (shared[lo], key[lo])
                if own != shard:
                    close()
                    shard, values = own, []
                values += fp[lo:hi].tolist()
                if len(values) > 10_000 and _close(shared[lo], radius):
                    close()
                    values = values[:1]
            if len(forest.up) > 500_000:
                yield _edges(forest)
                forest = Forest()
        close()
        yield _edges(forest)

    return run


def _edges(forest: Forest) -> pa.RecordBatch:
    nodes = [x for x in forest.up if forest.root(x) != x]
    return pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([forest.root(x) for x in nodes], pa.int64())], names=["a", "b"])


def _shards(entries: DataFrame, most: int) -> DataFrame:
    """entries (key, rep, ...) with their shard. A key with more rows than ``most`` is dealt to tiles of about that many,
    and each pair of tiles is a shard of its own, so that any two of its rows meet in one and no task holds them all."""
    sizes = entries.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > most)
    sized = entries.join(sizes, "key", "left")
    tiles = F.coalesce(F.ceil(F.col("n") / most), F.lit(1)).cast("int")
    own = F.pmod(F.xxhash64("rep"), tiles).cast("int")
    meets = F.explode(F.transform(F.sequence(F.lit(0), tiles - 1), lambda o: F.least(o, own) * tiles + F.greatest(o, own)))
    rest = [c for c in entries.columns if c != "key"]
    return sized.select("key", meets.alias("tile"), *rest).select(F.when(F.col("tile") == 0, F.col("key")).otherwise(F.xxhash64("key", "tile")).alias("shard"), *rest)


def links(distinct: DataFrame, radius: int = RADIUS, shard: int = SHARD, cuts: int = 3) -> DataFrame:
    """Edges (a, b) that span the components of distinct fingerprints (fp) linked within the radius. A shard still too
    large after so many cuts is dealt to tiles, each pair of which is a shard of its own, so no link is lost."""
    todo = _dealt(distinct.select("fp", F.lit(0).cast("long").alias("shared")), radius)
    found = []

    def look(rows: DataFrame) -> None:
        found.append(rows.select("fp", "shared", "key").repartition("shared", "key").sortWithinPartitions("shared", "key").mapInArrow(_linked(radius), "a long, b long"))

    for _ in range(cuts):
        sizes = todo.groupBy("shared", "key").count()
        apart = F.lit(64) - F.bit_count("shared") > radius
        large = materialize(sizes.where((F.col("count") > shard) & apart).select("shared", "key"), "shards")
        if large.limit(1).count() == 0:
            look(todo)
            break
        look(todo.join(large, ["shared", "key"], "left_anti"))
        todo = materialize(_dealt(todo.join(large, ["shared", "key"], "left_semi").select("fp", "shared").distinct(), radius).distinct(), "shards")
    else:
        rows = todo.withColumnRenamed("key", "bits").withColumn("key", F.xxhash64("shared", "bits")).withColumn("rep", F.col("fp"))
        look(_shards(rows, shard).withColumn("key", F.col("shard")))
    out = found[0]
    for more in found[1:]:
        out = out.union(more)
    return out


def near_duplicates(docs: DataFrame, size: int = 3, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, fingerprint (16 lower-case hex digits), component_id (smallest doc_id reachable by links).

    Links join fingerprints at ``radius`` or fewer differing bits. A null or empty text, or one without words, has
    fingerprint zero and is linked like any other. A row with a null id takes part and gets its component's smallest
    id that is not null, if there is one. Repeated rows each give a row; an empty table gives none; other columns are
    not read.
    """
    prints = materialize(fingerprints(docs, size, id_col, text_col), "prints")
    firsts = prints.groupBy("fp").agg(F.min("doc_id").alias("first_id"))
    joined = components(links(firsts.select("fp"), radius))  # roots are fingerprints here
    members = firsts.join(joined, firsts["fp"] == joined["node"], "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    members = materialize(members, "members")
    lowest = members.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = members.join(lowest, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# Similarity of shingle sets from 64 bits alone is too coarse: at 0.8 almost ten bits differ, beyond any radius that
# exact sharding can serve. So near copies are found with a wide fingerprint of the same kind. Texts are dealt to shards
# by the smallest hashes of their shingles; in a shard a BK-tree proposes whose fingerprints are close enough, with a
# margin; and the shingle sets themselves decide. A node is a distinct text, by a hash of it.
WIDE_BITS, DIMS = 1024, 1024
#: Shard keys of a text, and smallest hashes in each: a pair at 0.8 shares none of them three times in a million.
BANDS, BAND_HASHES = 24, 4
#: Standard deviations of a pair's distance that the radius allows for.
MARGIN = 5
#: Bits that say which places a text's shingles fall on.
PLACES = 2048
#: Bands that the first round looks at; the others are for what these leave apart.
FIRST_BANDS = 6
#: Texts that a task remembers, so as to tell those it meets again; past these it tells them twice.
SEEN = 1_000_000
#: The node of texts without words; such texts are alike.
NO_WORDS = 0
_MIX = [np.uint64(c) for c in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]


def shingle_set(text: bytes, size: int) -> np.ndarray:
    """Sorted hashes of the distinct shingles, each mixed from its words' hashes; of fewer words than size, all are one."""
    words = text.lower().split()
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    one = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, n)
    wide = min(size, n)
    h = np.full(n - wide + 1, wide, np.uint64)
    for k in range(wide):
        h = (h ^ one[k : n - wide + 1 + k]) * _MIX[0]
        h ^= h >> np.uint64(29)
    h = (h ^ (h >> np.uint64(30))) * _MIX[1]
    h = (h ^ (h >> np.uint64(27))) * _MIX[2]
    return np.unique(h ^ (h >> np.uint64(31)))


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Whether two sorted sets' Jaccard similarity is as high; sets without members are alike."""
    if min(len(a), len(b)) < similarity * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= similarity * (len(a) + len(b) - both)


def _places(h: np.ndarray) -> bytes:
    """The number of shingles and a bit for each place that one falls on."""
    on = np.zeros(PLACES, np.uint8)
    on[(h >> np.uint64(20)) % np.uint64(PLACES)] = 1
    return len(h).to_bytes(8, "big") + np.packbits(on).tobytes()


def _may_be_alike(a: tuple[int, int], b: tuple[int, int], similarity: float) -> bool:
    """From sizes and places: a place that the other lacks has a shingle that it lacks, so no alike pair is refused."""
    both = min(a[0] - (a[1] & ~b[1]).bit_count(), b[0] - (b[1] & ~a[1]).bit_count())
    return both >= similarity * (a[0] + b[0] - both)


def radius_for(similarity: float, bits: int = WIDE_BITS, margin: float = MARGIN) -> int:
    """Bits that differ between two sets of that Jaccard similarity and of equal size, as expected and with so many
    standard deviations more: of the bits, and of the angle as hashing into places changes it."""
    near = min(1.0, 2 * similarity / (1 + similarity))
    share = math.acos(near) / math.pi
    spread = math.hypot(math.sqrt(bits * share * (1 - share)), bits * math.sqrt((1 - near * near) / DIMS) / math.pi)
    return math.ceil(bits * share + margin * spread)


@lru_cache(2)
def _planes(bits: int) -> np.ndarray:
    return np.random.default_rng([SEED, bits]).standard_normal((DIMS, bits)).astype(np.float32)


@lru_cache(4)
def _factors(count: int) -> np.ndarray:
    return np.random.default_rng([SEED, count]).integers(0, 1 << 63, (count, 2), np.uint64) * np.uint64(2) + np.uint64(1)


def _band_keys(h: np.ndarray, bands: int, hashes: int) -> np.ndarray:
    """A key for each band: its number and its smallest hashes, mixed."""
    factors = _factors(bands * hashes)
    low = np.full(bands * hashes, np.iinfo(np.uint64).max, np.uint64)
    for k in range(0, len(h), 256):
        part = (h[None, k : k + 256] ^ factors[:, :1]) * factors[:, 1:]
        np.minimum(low, (part ^ (part >> np.uint64(32))).min(axis=1), out=low)
    low = low.reshape(bands, hashes)
    key = np.arange(1, bands + 1, dtype=np.uint64)
    for k in range(hashes):
        key = (key ^ low[:, k]) * _MIX[0]
        key ^= key >> np.uint64(29)
    return key


def _with_print(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return documents(docs, id_col, text_col).where("doc_id is not null").select("doc_id", F.xxhash64("text").alias("print"), "text")


def wide_fingerprints(docs: DataFrame, size: int, bits: int = WIDE_BITS, bands: int = BANDS, band_hashes: int = BAND_HASHES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, print, node long, fp, keys, places binary): print is the text's hash, node the same or, without words, NO_WORDS;
    fp the signs of random projections of the set of shingles, each hashed to a signed place; keys the shards'. Of a text
    that a task meets again only doc_id, print and node are told, the others are null; so they are for NO_WORDS."""

    def run(batches):
        planes = _planes(bits)
        seen: set[int] = set()
        for b in slices(batches):
            nodes, fresh, keys, places, spots = b.column(1).to_pylist(), [], [], [], []
            for k, t in enumerate(b.column(2).to_pylist()):
                if nodes[k] in seen:
                    nodes[k] = NO_WORDS if not t.split() else nodes[k]
                    continue
                if len(seen) < SEEN:
                    seen.add(nodes[k])
                h = shingle_set(t, size)
                if not len(h):
                    nodes[k] = NO_WORDS
                    continue
                fresh.append(k)
                spots.append(np.bincount((h % np.uint64(DIMS)).astype(np.int64), weights=1.0 - 2.0 * (h >> np.uint64(63)), minlength=DIMS))
                places.append(_places(h))
                keys.append(_band_keys(h, bands, band_hashes).tobytes())
            packed = [r.tobytes() for r in np.packbits(np.array(spots, np.float32).reshape(-1, DIMS) @ planes > 0, axis=1)]
            wide = [[None] * b.num_rows for _ in range(3)]
            for column, own in zip(wide, (packed, keys, places), strict=True):
                for k, x in zip(fresh, own, strict=True):
                    column[k] = x
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(nodes, pa.int64()), *[pa.array(c, pa.binary()) for c in wide]], names=["doc_id", "print", "node", "fp", "keys", "places"])

    return _with_print(docs, id_col, text_col).mapInArrow(run, "doc_id long, print long, node long, fp binary, keys binary, places binary")


def _spread(batches):
    for b in slices(batches, 2000):
        keys = [np.frombuffer(k, np.int64) for k in b.column(1).to_pylist()]
        rep = np.repeat(b.column(0).to_numpy(), [len(k) for k in keys])
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys), pa.int64()), pa.array(rep, pa.int64())], names=["key", "rep"])


def _several(batches):
    """Of rows (key, rep) sorted, the distinct ones whose key has more than one rep. A key may go on in the next batch:
    its first row waits until a second one comes, its latest tells what repeats."""
    at = first = latest = None
    met = False  # whether the key at hand has shown two reps, so that nothing waits
    for b in batches:
        key, rep = b.column(0).to_numpy(), b.column(1).to_numpy()
        if not len(key):
            continue
        new = np.concatenate(([True], (key[1:] != key[:-1]) | (rep[1:] != rep[:-1])))
        if at == key[0] and latest == rep[0]:
            new[0] = False
        key, rep = key[new], rep[new]
        if not len(key):
            continue
        goes_on = at == key[0]
        same = key[1:] == key[:-1]
        keep = np.concatenate((same, [False])) | np.concatenate(([goes_on], same))
        out_key, out_rep = key[keep], rep[keep]
        if goes_on and not met:
            out_key, out_rep = np.concatenate(([at], out_key)), np.concatenate(([first], out_rep))
        yield pa.RecordBatch.from_arrays([pa.array(out_key, pa.int64()), pa.array(out_rep, pa.int64())], names=["key", "rep"])
        at, first, latest, met = key[-1], rep[-1], rep[-1], bool(keep[-1])


def _to_leaders(held: list, radius: int):
    """(member, leader, distance): each member with a leader near enough, or else it is a leader itself."""
    tree, leaders = BkTree(), []
    for rep, fp, *_ in held:
        near = tree.within(fp, radius)
        if near:
            d, k = min(((tree.nodes[k] ^ fp).bit_count(), k) for k in near)
            yield rep, leaders[k], d
        else:
            tree.add(fp)
            leaders.append(rep)


def _across(held: list, radius: int, similarity: float = 0.0):
    """All near pairs of different groups that may be alike: the members of all but the largest group look for others."""
    sizes: dict[int, int] = {}
    for _, _, group, _ in held:
        sizes[group] = sizes.get(group, 0) + 1
    if len(sizes) < 2:
        return
    most = max(sizes, key=sizes.get)
    tree = BkTree(fp for _, fp, *_ in held)
    for rep, fp, group, places in held:
        if group != most:
            for k in tree.within(fp, radius):
                if held[k][2] != group and (places is None or _may_be_alike(places, held[k][3], similarity)):
                    yield rep, held[k][0], (tree.nodes[k] ^ fp).bit_count()


def _nearest_across(held: list, radius: int):
    """Of these pairs the nearest of each member that looks."""
    best: dict[int, tuple[int, int]] = {}
    for rep, other, d in _across(held, radius):
        best[rep] = min(best.get(rep, (d, other)), (d, other))
    for rep, (d, other) in best.items():
        yield rep, other, d


def _proposed(radius: int, choose):
    """Of rows (shard, rep, fp, group, places) sorted by shard: pairs (x, y, d) that choose takes from each shard."""

    def run(batches):
        shard, held, out = None, [], set()

        def packed():
            found = list(out)
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array([p[k] for p in found], pa.int64()) for k in range(3)], names=["x", "y", "d"])

        for b in slices(batches):
            for k, rep, fp, group, places in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if k != shard:
                    for p in choose(held, radius):
                        out.add(p)
                        if len(out) > 100_000:
                            yield packed()
                    shard, held = k, []
                held.append((rep, int.from_bytes(fp, "big"), group, places and (int.from_bytes(places[:8], "big"), int.from_bytes(places[8:], "big"))))
        for p in choose(held, radius):
            out.add(p)
            if len(out) > 100_000:
                yield packed()
        yield packed()

    return run


def _packed_texts(batches):
    squeeze = zstandard.ZstdCompressor(level=1)
    for b in slices(batches):
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([squeeze.compress(t) for t in b.column(2).to_pylist()], pa.binary())], names=["doc_id", "node", "text"])


def _verified(size: int, similarity: float):
    """Of rows (a, b, node, packed text) sorted by a and b, node one of them: the pairs whose sets are as similar."""

    def run(batches):
        unpack, pair, held = zstandard.ZstdDecompressor(), None, {}

        def good():
            return len(held) == 2 and alike(*(shingle_set(unpack.decompress(t), size) for t in held.values()), similarity)

        for b in slices(batches):
            out = []
            for x, y, node, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if (x, y) != pair:
                    if good():
                        out.append(pair)
                    pair, held = (x, y), {}
                held[node] = text
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in range(2)], names=["a", "b"])
        last = [pair] if good() else []
        yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in last], pa.int64()) for k in range(2)], names=["a", "b"])

    return run


def _decided(pairs: DataFrame, texts: DataFrame, size: int, similarity: float) -> DataFrame:
    """The pairs (a, b) whose texts' shingle sets are as similar. texts: (node, packed text)."""
    ends = pairs.select("a", "b", F.col("a").alias("node")).union(pairs.select("a", "b", F.col("b").alias("node")))
    rows = ends.join(texts, "node").select("a", "b", "node", "text")
    return materialize(rows.repartition("a", "b").sortWithinPartitions("a", "b").mapInArrow(_verified(size, similarity), "a long, b long"), "links")


def _named_prints(docs: DataFrame, size: int, similarity: float, bits: int, bands: int, band_hashes: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """(doc_id, print, node) for each row with an id, and (node, root) for nodes that a verified link touches.

    A first round tries each text with the nearest that leads one of its shards, of the first bands alone; a second one
    with its nearest in another group than those links made; the last one tries all near pairs of a shard that are not in
    one group by then, so a large group of copies costs few pairs. From the second round on only shards that hold several
    groups are looked at. Texts with a shard in common with another are shuffled once, packed.
    """
    spark = docs.sparkSession
    prints = materialize(wide_fingerprints(docs, size, bits, bands, band_hashes, id_col, text_col), "prints")
    dealt = prints.where("keys is not null").select("node", "keys").mapInArrow(_spread, "key long, rep long")
    shared = materialize(dealt.repartition("key").sortWithinPartitions("key", "rep").mapInArrow(_several, "key long, rep long"), "shared")
    reps = shared.select(F.col("rep").alias("node")).distinct()
    firsts = prints.where("keys is not null").join(reps, "node", "left_semi").groupBy("node")
    carried = materialize(firsts.agg(F.min("doc_id").alias("doc_id"), F.first("fp").alias("fp"), F.first("places").alias("places"), F.first("keys").alias("keys")), "carried")
    rows = with_maybe(_with_print(docs, id_col, text_col).select("doc_id", F.col("print").alias("node"), "text"), "node", membership(carried.select("node")), "maybe")
    rows = rows.where("maybe").select("doc_id", "node", "text").mapInArrow(_packed_texts, "doc_id long, node long, text binary")
    texts = rows.join(carried.select("node", "doc_id"), ["node", "doc_id"]).groupBy("node").agg(F.first("text").alias("text"))
    texts = materialize(texts, "texts")
    discard(spark)
    radius = radius_for(similarity, bits)

    def propose(entries: DataFrame, choose, nearest: bool) -> DataFrame:
        """entries: (key, rep, group)."""
        wide = carried.select("node", "fp", F.lit(None).cast("binary").alias("places") if nearest else "places")
        own = _shards(entries, SHARD).join(wide, F.col("rep") == F.col("node")).select("shard", "rep", "fp", "group", "places")
        found = own.repartition("shard").sortWithinPartitions("shard", "rep").mapInArrow(_proposed(radius, choose), "x long, y long, d long")
        if nearest:
            found = found.groupBy("x").agg(F.min(F.struct("d", "y")).alias("m")).select("x", F.col("m.y").alias("y"))
        return found.select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct()

    tried = links = joined = None
    for choose, nearest in ((_to_leaders, True), (_nearest_across, True), (partial(_across, similarity=similarity), False)):
        if tried is None:
            some = carried.select("node", F.substring("keys", 1, 8 * FIRST_BANDS).alias("keys")).mapInArrow(_spread, "key long, rep long")
            entries = some.join(shared, ["key", "rep"], "left_semi").withColumn("group", F.col("rep"))
        else:
            grouped = shared if joined is None else shared.join(joined, F.col("rep") == F.col("node"), "left")
            grouped = grouped.select("key", "rep", F.col("rep").alias("group") if joined is None else F.coalesce("root", "rep").alias("group"))
            mixed = grouped.groupBy("key").agg(F.min("group").alias("low"), F.max("group").alias("high")).where("low <> high")
            entries = materialize(grouped.join(mixed, "key", "left_semi"), "open")
        pairs = propose(entries, choose, nearest)
        pairs = materialize(pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti"), "tried")
        found = _decided(pairs, texts, size, similarity)
        if tried is not None:
            discard(spark, entries)
        tried = pairs if tried is None else tried.union(pairs)
        if found.limit(1).count() == 0:
            continue
        links = found if links is None else links.union(found)
        joined = components(links)
        discard(spark)
    if joined is None:
        joined = spark.createDataFrame([], "node long, root long")
    names = materialize(prints.select("doc_id", "print", "node"), "names")
    discard(spark, prints, shared, carried, texts)
    return names, joined


def _members(docs: DataFrame, *args) -> DataFrame:
    """(doc_id, print, component_id, component_print): the row that stands for the component, the one with the smallest
    id and, of these, the smallest print."""
    prints, joined = _named_prints(docs, *args)
    members = materialize(prints.join(joined, "node", "left").select("doc_id", "print", F.coalesce("root", "node").alias("root")), "members")
    lowest = members.groupBy("root").agg(F.min(F.struct("doc_id", "print")).alias("low"))
    return members.join(lowest, "root").select("doc_id", "print", F.col("low.doc_id").alias("component_id"), F.col("low.print").alias("component_print"))


def near_copies(docs: DataFrame, size: int = 5, similarity: float = 0.8, bits: int = WIDE_BITS, bands: int = BANDS, band_hashes: int = BAND_HASHES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, component_id): documents whose shingle sets have that Jaccard similarity or more, verified, and what these
    links reach. Texts without words are alike, a null text is one. Rows with a null id are left out; repeated rows give
    repeated rows, and an id's different texts need not be in one component; an empty table gives none; other columns are
    not read."""
    return _members(docs, size, similarity, bits, bands, band_hashes, id_col, text_col).select("doc_id", "component_id")


def keep_one_of_each(docs: DataFrame, size: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, that stand for their component: smallest id and, of its texts, the smallest hash.
    Of rows that repeat both id and text one stays. Rows with a null id stay: nothing says which of them is another's copy.
    A null text counts as one without words. An empty table gives none; columns may have any names."""
    members = materialize(_members(docs, size, similarity, WIDE_BITS, BANDS, BAND_HASHES, id_col, text_col), "members")
    extra = "_" * (1 + max(map(len, docs.columns)))
    own_id, own_print, own_hash, turn, maybe = (extra + x for x in ("id", "print", "hash", "turn", "maybe"))
    gone = members.where("doc_id <> component_id or print <> component_print").select("doc_id", "print").distinct()
    gone = materialize(gone, "gone")
    again = members.groupBy("doc_id", "print").agg(F.count("*").alias("n")).where("n > 1").select("doc_id", "print")
    # Rows that are surely neither to go nor repeated pass where they are; only the others are shuffled.
    held = membership(gone.union(again).select(F.xxhash64("doc_id", "print").alias("h")))
    text_print = F.xxhash64(F.coalesce(F.col(f"`{text_col}`").cast("string").cast("binary"), F.lit(b"")))
    marked = docs.withColumn(own_id, F.col(f"`{id_col}`").cast("long")).withColumn(own_print, text_print)
    marked = with_maybe(marked.withColumn(own_hash, F.when(F.col(own_id).isNotNull(), F.xxhash64(own_id, own_print))), own_hash, held, maybe)
    columns = [F.col(f"`{c}`") for c in docs.columns]
    named = gone.select(F.col("doc_id").alias(own_id), F.col("print").alias(own_print))
    left = marked.where(F.col(maybe)).join(named, [own_id, own_print], "left_anti")
    first = F.row_number().over(Window.partitionBy(own_id, own_print).orderBy(own_hash))
    left = left.withColumn(turn, first).where(F.col(turn) == 1).select(*columns)
    return marked.where(~F.col(maybe)).select(*columns).union(left)
