"""The corpus operators against brute force, on small fixtures with nulls, ties, repeats, empty and odd texts."""

import math
import random
import zlib
from array import array
from collections import Counter
from hashlib import sha256

import numpy as np
import pytest

from skipblocks.llm import caps, counting, exact_bpe, graph, lattice, licenses, packing, quality, simhash, sstable, suffixes, wordpieces
from skipblocks.llm.common import table

BPE = wordpieces.public("byte_bpe_50k.json")
SCHEMA = "doc_id long, text string, lang string, kid long, part int, payload string"


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(3)
    words = ["the", "Of", "and", "ähnlich", "été", "x1", "12", "!!", "漢字", "thntble", "reou"]
    out = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 120))) for _ in range(40)]
    return [*out, "", "   \n\t ", "<|endoftext|>", "a <|endoftext|> b", "\x85 odd\x0bspace", "y" * 3000, out[3], out[3] + " more", "MIT License.\nApache License", None]


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(k - 3, t, "en", k, 0, "p") for k, t in enumerate(texts)] + [(5, texts[8], "en", 0, 0, "p"), (None, texts[3], None, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def pairs(docs):
    return [(r.doc_id, r.text or "") for r in docs.collect()]


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BPE)


def ids_of(library, text):
    return library.encode(text, add_special_tokens=False).ids


def raw(ids):
    return array("I", ids).tobytes()


def key(row):
    return tuple((x is None, x) for x in row)


def test_wordpieces_and_exact_bpe(docs, pairs, library):
    rng = random.Random(1)
    odd = ["".join(rng.choice("aab  \n\t'sé漢😀the12!\x85\x0b") for _ in range(rng.randint(0, 50))) for _ in range(300)]
    own, lib = exact_bpe.codec(BPE), wordpieces.encoder(BPE)
    for t in [t for _, t in pairs] + odd:
        want = raw(ids_of(library, t))
        assert own.encode(t) == want and lib.encode([t]) == [want]
        assert own.decode(want) == library.decode(list(array("I", want)), skip_special_tokens=False)
    got = sorted(map(tuple, exact_bpe.encode_decode(docs, BPE).collect()), key=key)
    want = [(i, len(ids_of(library, t)), sha256(raw(ids_of(library, t))).hexdigest(), sha256(t.encode()).hexdigest()) for i, t in pairs]
    assert got == sorted(want, key=key)


def test_long_texts_are_cut_at_sure_places(library):
    t = "thon ouer  edre\n" * 40_000
    assert "".join(wordpieces.segments(t)) == t and len(list(wordpieces.segments(t))) > 1
    assert wordpieces.encoder(BPE).encode([t]) == [raw(ids_of(library, t))]


@pytest.mark.parametrize("chunk,overlap", [(16, 4), (64, 16), (300, 20)])
def test_counts(docs, pairs, library, chunk, overlap):
    got = sorted(map(tuple, counting.count_tokens(docs, BPE, 50, chunk, overlap).select("doc_id", "n_bytes", "n_tokens", "over_limit").collect()), key=key)
    assert got == sorted([(i, len(t.encode()), n := len(ids_of(library, t)), n > 50) for i, t in pairs], key=key)


def test_sentencepiece_counts(docs, pairs):
    import sentencepiece

    path = wordpieces.public("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    got = sorted((r.doc_id, r.n_tokens) for r in counting.count_tokens(docs.where("doc_id is not null"), path).collect())
    assert got == sorted((i, len(sp.encode(t))) for i, t in pairs if i is not None)


def test_packing(docs, pairs, library):
    rows = packing.pack_documents(docs, BPE).collect()
    by_sequence = {}
    for r in rows:
        by_sequence.setdefault(r.sequence_id, []).append(r)
    for own in by_sequence.values():
        own.sort(key=lambda r: r.offset)
        assert [r.offset for r in own] == [sum(x.length for x in own[:k]) for k in range(len(own))]
        size = sum(r.length for r in own)
        assert size <= 2048 and size & (size - 1) == 0
    want = Counter(len(ids_of(library, t)) + 1 for _, t in pairs)
    assert sum(r.length for r in rows) == sum(k * n for k, n in want.items())
    unique = {i: t for i, t in pairs if i not in (None, 5)}
    for i, t in unique.items():
        ids, at = [*ids_of(library, t), 1], 0
        for r in sorted((r for r in rows if r.doc_id == i), key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(raw(ids[at : at + r.length]))
            at += r.length
        assert at == len(ids)


def test_packer_fills_windows():
    rng = random.Random(2)
    p, out = packing.Packer(buffer=64), []
    sizes = [rng.choice((5, 100, 300, 700, 2048, 5000)) for _ in range(600)]
    for k, n in enumerate(sizes):
        out += p.add(k, bytes(4 * n))
    full = len(out)
    out += p.finish()
    assert sum(t for t, _ in out) == sum(sizes) and full > 0.9 * len(out)
    assert all(sum(map(len, w)) == t for t, w in out)


def test_sstable(spark, docs, pairs, library, tmp_path):
    path = f"file://{tmp_path}/sst"
    manifest = sstable.write_shards(docs, path, BPE, shards=3)
    got = sstable.read_shards(spark, path, manifest, with_ids=True).collect()
    order = sorted(pairs, key=lambda p: (p[0] is not None, p[0] or 0))
    at = 0
    assert [r.doc_id for r in sorted(got, key=lambda r: r.start)] == [i for i, _ in order]
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at and r.ids_crc32 == zlib.crc32(r.ids) and len(r.ids) == 4 * r.n_tokens
        at += r.n_tokens
    for i, t in pairs[:12]:
        assert raw([*ids_of(library, t), 0]) in sstable.lookup(path, manifest, i)
    assert sstable.lookup(path, manifest, 10**9) == [] and len(sstable.lookup(path, manifest, 5)) == 2
    assert len(sstable.lookup(path, manifest, None)) == 1


def test_sstable_blocks():
    import io

    out = io.BytesIO()
    w = sstable.Writer(out, 4)
    for k in range(3000):
        w.add(sstable.key_of(k * 7), raw(range(k % 200)))
    w.finish()
    r = sstable.Reader(out, len(out.getvalue()))
    assert len(r.index) > 5 and r.entries == 3000 and [k for k, _ in r] == [sstable.key_of(k * 7) for k in range(3000)]
    assert r.get(sstable.key_of(700)) == [raw(range(100))] and r.get(sstable.key_of(701)) == []
    assert sum(r.may_hold(sstable.key_of(k)) for k in range(1, 7000, 7)) < 60


def test_licenses(spark):
    rows = [(1, "x Licensed under the Apache License, Version 2.0."), (2, "mit license mit license"), (3, "Licensed under CC BY-NC 4.0."), (4, "no words of that kind by the way"), (5, None), (6, "All rights reserved."), (7, "the general public\nlicense")]
    got = {r.doc_id: r for r in licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert (got[1].n_base, got[1].base_labels, got[1].labels, got[1].first_word, got[1].score) == (1, "apache", "apache", 4, 1.0)
    assert (got[2].n_base, got[2].first_word, got[2].last_word, got[2].base_labels) == (2, 0, 2, "mit")
    assert got[3].labels == "cc-by-nc" and got[3].base_labels == "" and got[3].first_word is None
    assert (got[4].labels, got[4].score, got[5].n_words, got[5].labels) == ("", 0.0, 0, "")
    assert got[6].labels == "proprietary" and got[7].base_labels == "gpl"


def repeated_by_force(words):
    seen = Counter(tuple(words[k : k + 8]) for k in range(len(words) - 7))
    return sum(any(0 <= s <= len(words) - 8 and seen[tuple(words[s : s + 8])] > 1 for s in range(k - 7, k + 1)) for k in range(len(words)))


def test_quality_counts(spark):
    rng = random.Random(6)
    rows = [(k, "\n".join(" ".join(rng.choice(("a", "b#", "ü", "|")) for _ in range(rng.randint(0, 30))) for _ in range(rng.randint(0, 6)))) for k in range(40)] + [(90, None), (91, ""), (None, "x " * 50)]
    field = quality.fit([])
    got = {r.doc_id: r for r in quality.score_quality(spark.createDataFrame(rows, "doc_id long, text string"), field).collect()}
    for i, t in rows:
        t = t or ""
        words = t.split()
        lines = [x for x in t.split("\n") if x.strip()]
        repeat = repeated_by_force(words)
        failed = len(words) < 20 or 100 * repeat > 30 * len(words)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), repeat, failed)
        assert not (r.kept and failed)


def test_line_field_viterbi_and_accuracy(spark):
    rng = np.random.default_rng(1)
    f = quality.LineField(rng.normal(size=(quality.N_FEATURES, 2)), rng.normal(size=(2, 2)))
    for n in range(1, 7):
        x = rng.integers(0, 2, (n, quality.N_FEATURES)).astype(float)
        score = lambda y: sum((x[k] @ f.weights)[y[k]] for k in range(n)) + sum(f.steps[y[k - 1], y[k]] for k in range(1, n))  # noqa: B023, E731
        best = max(score([b >> k & 1 for k in range(n)]) for b in range(1 << n))
        assert abs(score(list(f.viterbi(x))) - best) < 1e-9
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    field = quality.fit_on_labels(docs, labels, sample=200)
    kept = {r.doc_id: (r.kept, r.base_failed) for r in quality.score_quality(docs, field).collect()}
    rows = [(kept[r.doc_id][0], r.quality) for r in labels.collect() if not kept[r.doc_id][1]]
    assert sum(k == bool(q) for k, q in rows) > 0.97 * len(rows)
    assert quality.keep_documents(docs, field).count() == sum(k for k, _ in kept.values())


def test_line_field_learns_from_whole_texts(spark):
    good = "The house stood by the river and nobody had lived there since the war."
    junk = "BUY | NOW | CHEAP | ### | $$$ | WIN !!!"
    rows = [(k, "\n".join([good] * 100 + [junk] * (100 * (k % 2)))) for k in range(40)]
    rows += [(100 + k, "x" * 300_000 + "\n" + "\n".join([junk] * 3)) for k in range(2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 2 == 0 and i < 100)) for i, _ in rows], "doc_id long, quality int")
    field = quality.fit_on_labels(docs, labels)
    assert field.content_share(junk.encode()) == 0.0 and field.content_share(good.encode()) == 1.0
    lines = np.arange(1000.0)[:, None]
    some = quality.sampled_lines(lines, 64)[:, 0]
    assert len(some) == 64 and (np.diff(some) > 0).all() and some[0] < 100 and some[-1] > 900
    assert (quality.sampled_lines(lines[:64], 64) == lines[:64]).all()


def test_line_field_of_repeated_ids(spark):
    rng = random.Random(13)
    rows = [(k % 4, " ".join(rng.choice(("A", "b#", "c.", "|", "longer")) for _ in range(rng.randint(1, 30)))) for k in range(200)]
    labels = spark.createDataFrame([(k, k % 2) for k in range(4)], "doc_id long, quality int")
    fields = []
    for n in (1, 7):
        rng.shuffle(rows)
        fields.append(quality.fit_on_labels(spark.createDataFrame(rows, "doc_id long, text string").repartition(n), labels, sample=4))
    assert (fields[0].weights == fields[1].weights).all() and (fields[0].steps == fields[1].steps).all()


def test_simhash(docs, pairs, empty):
    got = sorted(map(tuple, simhash.near_duplicates(docs).collect()), key=key)
    fps = [simhash.fingerprint(t.encode()) for _, t in pairs]
    forest = graph.Forest()
    for a in set(fps):
        for b in set(fps):
            if (a ^ b).bit_count() <= 2:
                forest.union(a, b)
    low = {}
    for (i, _), f in zip(pairs, fps):
        if i is not None:
            low[forest.root(f)] = min(i, low.get(forest.root(f), 1 << 60))
    assert got == sorted([(i, f"{f:016x}", low[forest.root(f)]) for (i, _), f in zip(pairs, fps)], key=key)
    assert simhash.near_duplicates(empty).count() == 0


def test_hot_shards_are_cut_again(spark):
    rng = random.Random(8)
    base = rng.getrandbits(64)
    values = {base ^ (1 << a) ^ (1 << b) for a in range(64) for b in range(64)} | {rng.getrandbits(64) for _ in range(200)}
    df = spark.createDataFrame([(simhash._signed(v),) for v in values], "fp long")
    found = graph.components(simhash.links(df, 2, shard=20)).collect()
    forest = graph.Forest()
    ordered = [simhash._signed(v) for v in values]
    for k, a in enumerate(ordered):
        for b in ordered[:k]:
            if ((a ^ b) & simhash.MASK).bit_count() <= 2:
                forest.union(a, b)
    assert {r.node: r.root for r in found} == {v: forest.root(v) for v in forest.up}


def test_bk_tree():
    rng = random.Random(4)
    values = [rng.getrandbits(12) for _ in range(300)]
    tree = simhash.BkTree(values)
    for q in values[:50]:
        assert sorted(tree.within(q, 2)) == [k for k, v in enumerate(values) if (v ^ q).bit_count() <= 2]


def test_near_copies(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    rows, near = [], {}
    for k in range(30):
        own = [word() for _ in range(200)]
        rows.append((10 * k, " ".join(own)))
        own[100] = "zzz"
        rows.append((10 * k + 1, " ".join(own)))
        near[10 * k + 1] = 10 * k
    got = {r.doc_id: r.component_id for r in simhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: near.get(i, i) for i, _ in rows}
    assert simhash.keep_one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).count() == 30


def shingles_of(text, size=5):
    words = text.lower().split()
    return {tuple(words[k : k + size]) for k in range(max(1, len(words) - size + 1))} if words else set()


def alike_by_force(a, b, similarity=0.8):
    a, b = shingles_of(a), shingles_of(b)
    return len(a & b) >= similarity * len(a | b)


def test_near_copies_are_verified(spark):
    rng = random.Random(10)
    rows = [(k, f"one short text {k}") for k in range(300)]
    for k in range(1000, 1200, 2):  # pairs at and below 0.8: a tail of 40 to 60 words of 400 differs
        own, tail = [f"{k}x{rng.getrandbits(40):x}" for _ in range(400)], 40 + k % 20 + rng.randrange(2)
        rows += [(k, " ".join(own)), (k + 1, " ".join(own[:-tail] + [f"{k}other{x}" for x in range(tail)]))]
    want = {i: i for i, _ in rows}
    for k in range(300, len(rows), 2):
        if alike_by_force(rows[k][1], rows[k + 1][1]):
            want[rows[k + 1][0]] = None  # may be linked
    got = {r.doc_id: r.component_id for r in simhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i] == c for i, c in want.items() if c is not None) and sum(c is not None for c in want.values()) > 400


def groups_by_force(rows):
    """Component (smallest id) of each of rows (id, text), ids unique."""
    forest = graph.Forest()
    for k, (i, s) in enumerate(rows):
        for j, t in rows[:k]:
            if alike_by_force(s, t):
                forest.union(i, j)
    return {i: forest.root(i) for i, _ in rows}


def isolated_pairs(rng, n_words=400, sames=range(70, 95)):
    """Pairs alone in their words, whose similarities lie about 0.8; the second differs by its tail, so exactly so many shingles."""
    rows = []
    for same in sames:
        for again in range(8):
            k, at = len(rows), f"{same}x{again}x"
            own = [f"{at}{rng.getrandbits(40):x}" for _ in range(n_words)]
            keep = round(n_words * 2 * (same / 100) / (1 + same / 100))
            rows += [(k, " ".join(own)), (k + 1, " ".join(own[:keep] + [f"{at}other{x}" for x in range(n_words - keep)]))]
    return rows


def test_near_copies_at_the_threshold(spark):
    rows = isolated_pairs(random.Random(11), sames=range(75, 88))
    rows += [(5000 + k, f"one short text {k}") for k in range(300)]  # one shingle each, none another's copy
    want = {}
    for k in range(0, len(rows) - 300, 2):
        (i, s), (j, t) = rows[k], rows[k + 1]
        want[i], want[j] = i, i if alike_by_force(s, t) else j
    want |= {i: i for i, _ in rows[-300:]}
    assert 0 < sum(i != c for i, c in want.items()) < (len(rows) - 300) // 2
    got = {r.doc_id: r.component_id for r in simhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()}
    assert got == want


def test_near_copies_against_brute_force(spark):
    rng = random.Random(12)
    rows = []
    for _ in range(12):  # groups that edits of edits hold together, or not
        own = [f"w{rng.randrange(3000)}" for _ in range(rng.choice((4, 8, 30, 120, 300)))]
        for _ in range(12):
            other = list(own)
            for _ in range(rng.randrange(max(2, len(own) // 20))):
                other[rng.randrange(len(other))] = f"w{rng.randrange(3000)}"
            rows.append((len(rows), " ".join(other)))
            own = rng.choice((own, other))
    rows += [(1000, ""), (1001, " \n"), (1002, None), (1003, "one"), (1004, "One "), (1005, "two")]
    got = {r.doc_id: r.component_id for r in simhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == groups_by_force([(i, t or "") for i, t in rows])


def test_near_copies_of_repeated_ids(spark):
    a, b = (" ".join(f"{x}{k}" for k in range(100)) for x in "ab")
    rows = [(5, a), (5, b), (1, a + " more"), (7, "alone here"), (7, "alone here"), (None, a), (None, a)]
    got = simhash.keep_one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(tuple, got), key=key) == sorted([(5, b), (1, a + " more"), (7, "alone here"), (None, a), (None, a)], key=key)


def by_force(pairs, length=50):
    first = {}
    for i, t in pairs:
        for k in range(len(t) - length + 1):
            if i is not None:
                first[t[k : k + length]] = min(i, first.get(t[k : k + length], 1 << 60))
    out = []
    for i, t in pairs:
        gone = bytearray(len(t))
        for k in range(len(t) - length + 1):
            if i is not None and first[t[k : k + length]] < i:
                gone[k : k + length] = b"\1" * length
        kept = bytes(c for c, g in zip(t, gone) if not g)
        out.append((i, len(t), sum(gone), sum(1 for k, g in enumerate(gone) if g and not (k and gone[k - 1])), sha256(kept).hexdigest()))
    return sorted(out, key=key)


def test_suffixes(spark, docs, pairs, empty):
    assert sorted(map(tuple, suffixes.remove_repeats(docs).collect()), key=key) == by_force([(i, t.encode()) for i, t in pairs])
    rng = random.Random(3)
    base = ["".join(rng.choice("abc d") for _ in range(400)) for _ in range(6)]
    rows = []
    for i in range(150):
        b, k = rng.choice(base), rng.randint(0, 300)
        rows.append((i - 5, "".join(rng.choice("xyz ") for _ in range(rng.randint(0, 200))) + b[k : k + rng.randint(20, 120)] + rng.choice(("", "aaaa" * 30, "ab" * 40)) + "é" * rng.randint(0, 40) + b[max(0, k - 30) : k + 60]))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, suffixes.remove_repeats(df).collect()), key=key) == by_force([(i, t.encode()) for i, t in rows])
    assert suffixes.remove_repeats(empty).count() == 0
    cut = {r.doc_id: r.text for r in suffixes.cut_documents(df.withColumn("spans", df.doc_id)).collect()}
    assert len(cut) == 150 and cut[-5] == rows[0][1]


def test_long_texts_by_segments(monkeypatch):
    rng = random.Random(1)
    t = bytes(rng.choice(b"abcd ") for _ in range(5000))
    whole = suffixes.anchors(t, 50)
    monkeypatch.setattr(suffixes, "SEGMENT", 700)
    parts = suffixes.anchors(t, 50)
    starts = lambda a: sorted((s, p) for p, lo, hi in zip(a.place, a.first, a.last) for s in range(lo, hi + 1))
    assert starts(whole) == starts(parts) and len(starts(whole)) == 5000 - 49


def test_multikey_order():
    rng = np.random.default_rng(2)
    rows = rng.integers(0, 2, (500, 21)).astype(np.uint8)
    order, shared = suffixes.multikey_order(rows)
    own = [bytes(rows[k]) for k in order]
    assert own == sorted(own)
    assert all(s == next((i for i, (a, b) in enumerate(zip(x, y)) if a != b), 21) for s, x, y in zip(shared[1:], own, own[1:]))


def test_lattice(docs, pairs, empty):
    got = sorted((tuple(r) for r in lattice.score_documents(docs, BPE).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score").collect()), key=key)
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 5 == 1
    words = [(i, [*t.encode().lower().split(), None]) for i, t in pairs]
    c = Counter(w for i, ws in words if not held(i) for w in ws)
    n, v = sum(c.values()), len(c)
    want = sorted([(i, held(i), len(ws), sum(c[w] > 0 for w in ws), n, sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)) for i, ws in words], key=key)
    for g, w in zip(got, want, strict=True):
        assert g[:5] == w[:5] and g[5] == pytest.approx(w[5]) and g[6] < 0
    assert lattice.score_documents(empty, BPE).count() == 0


def test_forward_is_the_sum_over_segmentations():
    table_ = lattice.with_prefixes({b" ": -2.0, b" a": -1.0, b"a": -1.5, b"b": -2.5, b"ab": -1.2, b" ab": -3.0})

    def force(s):
        return 1.0 if not s else sum(math.exp(table_[s[:k]]) * force(s[k:]) for k in range(1, len(s) + 1) if table_.get(s[:k]))

    for w in (b"ab", b"aab", b"abab", b"b"):
        assert math.exp(lattice.forward(w, table_)) == pytest.approx(force(b" " + w))
    assert lattice.forward(b"zz", table_) == -math.inf
    into = {}
    lattice.expected(b"abab", 1, table_, into)
    assert sum(len(p) * n for p, n in into.items()) == pytest.approx(5)


def test_plain_lattice_score(spark):
    """The vocabulary's own scores alone: all segmentations of whole small texts, summed."""
    scores = lattice.unigram_scores(BPE)

    def force(s):
        return 1.0 if not s else sum(math.exp(scores[s[:k]]) * force(s[k:]) for k in range(1, len(s) + 1) if s[:k] in scores)

    texts = ["the cat", "A  dog\nsat", "zq", "", None, "the the unseen", "é x1"]
    rows = [(k, t) for k, t in enumerate(texts)] + [(2, "zq"), (None, "cat")]
    got = lattice.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), BPE).collect()
    want = sorted((sum(math.log10(force(b" " + w)) for w in (t or "").encode().lower().split()) for _, t in rows))
    assert sorted(r.lattice_score for r in got) == pytest.approx(want)
    rng = random.Random(19)
    both = {b: (p, rng.uniform(-5, -1)) for b, p in scores.items() if len(b) < 4}
    one, two = (lattice.with_prefixes({b: p[k] for b, p in both.items()}) for k in range(2))
    table_ = {b: both.get(b) for b in one}
    for w in (b"the", b"antidote", b"zebra"):
        assert lattice.both_forward(w, table_) == pytest.approx((lattice.forward(w, one), lattice.forward(w, two)))


def test_code_grows_with_the_table():
    assert caps.code_size(0) == caps.code_size(10_000) == (3, 64)
    for n in (10**5, 10**7, 10**9):
        blocks, directions = caps.code_size(n)
        assert directions**blocks >= caps.EXPECTED * n / 2 and directions <= caps.MOST_DIRECTIONS
    rng = np.random.default_rng(6)
    x = rng.normal(size=(200, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    for n in (10**4, 10**6):
        code = caps.code_for(64, *caps.code_size(n), caps.EXPECTED, caps.LEAST)
        assert 25 < np.mean([len(f) for f in code.decode(x)]) < 75


def test_cut_documents_edges(spark):
    passage = "a passage that is long enough to be found again in some other text here"
    rows = [(1, passage + " one", 7, "a", 0), (2, "two " + passage, 7, "b", 0), (None, passage, 8, "c", 0), (3, None, 9, None, 0), (4, "", 9, "d", 0), (2, "two " + passage, 7, "b", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, kid int, _spans string, `own.x` int")
    cut = suffixes.cut_documents(df)
    assert cut.columns == df.columns
    assert sorted(((r[0], r[1], r[2]) for r in cut.collect()), key=key) == sorted([(1, passage + " one", 7), (2, "two ", 7), (2, "two ", 7), (3, None, 9), (4, "", 9), (None, passage, 8)], key=key)
    assert suffixes.cut_documents(df.limit(0)).collect() == []


def test_pieces_sum_to_one():
    assert math.fsum(math.exp(p) for p in lattice.unigram_scores(BPE).values()) == pytest.approx(1)


def test_caps(spark):
    rng = np.random.default_rng(4)
    rows, base = [], rng.normal(size=(20, 16))
    for k in range(200):
        v = base[k % 20] + 0.05 * rng.normal(size=16) * (k % 3)
        rows.append((k, [float(x) for x in v], k % 2 if k % 11 else None))
    rows += [(300, None, 1), (301, [0.0] * 16, 1), (302, [float("nan")] * 16, 1), (303, [1.0, None], 1), (304, rows[2][1], 0), (304, rows[2][1], 0), (305, [], 0), (306, [1.0, 2.0], 0), (307, [2.0, 4.0], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = sorted(map(tuple, caps.near_vectors(df, tile=8).collect()))
    clean = []
    for i, v, label in rows:
        x = None if v is None or label is None or None in v or not v else np.array(v, np.float32).astype(float)
        clean.append((i, label, x if x is not None and np.isfinite(x).all() and x.any() else None))
    links, forest = Counter(), graph.Forest()
    for a in range(len(clean)):
        for b in range(len(clean)):
            (i, la, x), (j, lb, y) = clean[a], clean[b]
            if a != b and x is not None and y is not None and la == lb and len(x) == len(y) and x @ y / math.sqrt((x @ x) * (y @ y)) >= 0.98:
                links[a] += 1
                forest.union(i, j)
    assert got == sorted((i, links[k], forest.root(i), forest.root(i) == i) for k, (i, _, _) in enumerate(clean))


def test_code_recall():
    """Of pairs at the threshold's cosine, nearly all share a filter."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z = rng.normal(size=(400, 64))
    z -= (z * x).sum(1, keepdims=True) * x
    y = 0.98 * x + math.sqrt(1 - 0.98**2) * z / np.linalg.norm(z, axis=1, keepdims=True)
    code = caps.code_for(64, caps.BLOCKS, caps.DIRECTIONS, caps.EXPECTED, caps.LEAST)
    hit = sum(bool(set(a) & set(b)) for a, b in zip(code.decode(x), code.decode(y)))
    assert hit >= 0.97 * 400


@pytest.mark.parametrize("thin_nodes", [5, 40, 500_000])  # rounds to the end, rounds and a last task, a last task alone
def test_components(spark, thin_nodes):
    rng = random.Random(7)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(1000 + k, 1001 + k) for k in range(60)] + [(5000, k) for k in range(5001, 5300)] + [(None, 3), (4, 4)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(edges, "a long, b long"), thin_nodes=thin_nodes).collect()}
    forest = graph.Forest()
    for a, b in edges:
        if a is not None and a != b:
            forest.union(a, b)
    assert got == {x: forest.root(x) for x in forest.up}


def test_empty_tables(empty, spark):
    for f in (lambda d: packing.pack_documents(d, BPE), lambda d: sstable.write_and_read(d, BPE), lambda d: counting.count_tokens(d, BPE), lambda d: exact_bpe.encode_decode(d, BPE), licenses.scan_licenses, lambda d: quality.score_quality(d, quality.fit([])), simhash.near_copies):
        assert f(empty).count() == 0
    assert caps.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def test_pipeline(spark):
    import corpus_pipeline as C

    sf = "/root/testdata/sf0.001"
    docs = table(spark, sf, "documents")
    clean = C.quality_rules(spark, docs, sf)
    assert clean.columns == docs.columns and 0 < clean.count() < docs.count()
    single = C.near_duplicates(spark, clean, sf)
    assert single.columns == docs.columns and {r.doc_id for r in single.collect()} <= {r.doc_id for r in clean.collect()}
    cut = C.repeated_passages(spark, single, sf)
    assert cut.columns == docs.columns and cut.count() == single.count()
    want = {i: n - gone for i, n, gone, *_ in by_force([(r.doc_id, r.text.encode()) for r in single.collect()])}
    assert all(abs(len(r.text.encode()) - want[r.doc_id]) < 8 for r in cut.collect())
    rows = C.run(spark, sf).collect()
    assert {r.doc_id for r in rows} == {r.doc_id for r in cut.collect()}


def components_by_force(values, radius):
    forest = graph.Forest()
    ordered = [simhash._signed(v) for v in values]
    for k, a in enumerate(ordered):
        for b in ordered[:k]:
            if ((a ^ b) & simhash.MASK).bit_count() <= radius:
                forest.union(a, b)
    return {v: forest.root(v) for v in forest.up}


@pytest.mark.parametrize("radius,cuts", [(4, 1), (5, 1)])
def test_hot_shards_at_wider_radii(spark, radius, cuts):
    """Values within a few bits of each other stay together in every cut, down to shards that the radius spans whole."""
    rng = random.Random(9)
    base = rng.getrandbits(64)
    values = list({base ^ x for x in range(64)} | {base ^ (1 << a) ^ (1 << b) for a in range(8) for b in range(20, 28)} | {rng.getrandbits(64) for _ in range(20)})
    df = spark.createDataFrame([(simhash._signed(v),) for v in values], "fp long")
    found = graph.components(simhash.links(df, radius, shard=8, cuts=cuts)).collect()
    assert {r.node: r.root for r in found} == components_by_force(values, radius)


def test_shards_of_a_hot_key(spark):
    """Any two rows of a key meet in a shard, and none holds many more than a tile's pair."""
    rows = spark.createDataFrame([(1, k) for k in range(300)] + [(2, k) for k in range(5)], "key long, rep long")
    shards = {}
    for r in simhash._shards(rows, 40).collect():
        shards.setdefault(r.shard, set()).add(r.rep)
    assert max(map(len, shards.values())) < 160
    met = {(a, b) for s in shards.values() for a in s for b in s}
    assert all((a, b) in met for a in range(300) for b in range(300))


def test_several_over_batches():
    import pyarrow as pa

    rng = random.Random(14)
    rows = sorted((rng.randrange(40), rng.randrange(6)) for _ in range(200))
    want = sorted({(k, r) for k, r in rows if len({x for j, x in rows if j == k}) > 1})
    for size in (1, 2, 7, 500):
        batches = [pa.RecordBatch.from_arrays([pa.array([x[c] for x in rows[k : k + size]], pa.int64()) for c in range(2)], names=["key", "rep"]) for k in range(0, len(rows), size)]
        assert sorted((a, b) for out in simhash._several(batches) for a, b in zip(*(c.to_pylist() for c in out.columns))) == want


def test_near_copies_edges(spark):
    """Empty table, clashing names, nulls, repeated rows, a very long text."""
    long = " ".join(f"w{k}" for k in range(60_000))
    rows = [(1, long, 0, "a"), (2, long + " more", 1, "b"), (None, long, 2, "c"), (3, None, 3, None), (4, "", 4, "d"), (1, long, 5, "e")]
    df = spark.createDataFrame(rows, "doc_id long, text string, node long, `_own.id` string")
    kept = simhash.keep_one_of_each(df).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in kept) == [(False, 1), (False, 3), (True, 0)] and kept[0].__fields__ == df.columns
    assert simhash.keep_one_of_each(df.limit(0)).collect() == []


def test_step_groups_are_balanced():
    rng = random.Random(15)
    p, steps, groups = packing.Packer(buffer=64), packing.StepGroups(16_384), []
    sizes = [rng.choice((5, 100, 300, 700, 2048, 5000)) for _ in range(900)]
    for k, n in enumerate(sizes):
        for size, window in p.add(k, bytes(4 * n)):
            groups += steps.add(size, window)
    groups += steps.finish(list(p.finish()))
    held = [sum(size for size, _ in g) for g in groups]
    assert sum(held) == sum(sizes) and sorted(held)[1:] == [16_384] * (len(held) - 1)
    assert all(sum(map(len, w)) == size for g in groups for size, w in g)


def test_packing_is_linear_in_a_long_document():
    """Ten million ids: every full window is cut once from the document."""
    p = packing.Packer()
    windows = list(p.add(1, bytes(4 * 10_000_001)))
    assert len(windows) == 10_000_001 // 2048 and [w[0].start for _, w in windows[:3]] == [0, 2048, 4096]
    assert sum(t for t, _ in windows) + sum(t for t, _ in p.finish()) == 10_000_001


def test_padding_against_the_total(spark, library):
    """Sequences are full or powers of two: no more of them than all ids fill, but for the tail of each task."""
    docs = table(spark, "/root/testdata/sf0.001", "documents").repartition(3)
    rows = packing.pack_documents(docs, BPE).collect()
    total = sum(len(ids_of(library, r.text or "")) + 1 for r in docs.collect())
    sequences = {r.sequence_id for r in rows}
    assert sum(r.length for r in rows) == total and len(sequences) <= total / 256 + 3 * 12


def test_long_pieces_without_spaces(library):
    rng = random.Random(16)
    own = exact_bpe.codec(BPE)
    for t in ("".join(rng.choice("abcdefgh") for _ in range(20_000)), "a" * 5000, "漢字" * 800):
        assert own.encode_piece(t.encode()) == raw(ids_of(library, t))


def test_sstable_of_one_id(spark, library, tmp_path):
    """A null id or a repeated one fills more shards than one, and look-up finds all of its rows."""
    path = f"file://{tmp_path}/hot"
    rows = [(None, f"text {k}") for k in range(400)] + [(7, f"other {k}") for k in range(400)] + [(9, "last")]
    manifest = sstable.write_shards(spark.createDataFrame(rows, "doc_id long, text string"), path, BPE, shards=6)
    assert len(manifest) >= 5 and max(m["entries"] for m in manifest) < 400
    for i, n in ((None, 400), (7, 400), (9, 1), (8, 0)):
        assert len(sstable.lookup(path, manifest, i)) == n
    got = sstable.read_shards(spark, path, manifest).orderBy("start").collect()
    assert [r.doc_id for r in got] == [i for i, _ in rows] and [r.start for r in got] == [sum(x.n_tokens for x in got[:k]) for k in range(801)]


def test_lines_get_labels_of_their_own():
    assert list(quality.line_labels(np.array([2.0, -1.0, 3.0, 1.0]), 1)) == [1, 0, 1, 1]
    assert list(quality.line_labels(np.array([-2.0, -1.0, -3.0, 1.0]), 1)) == [0, 1, 0, 1]
    assert list(quality.line_labels(np.array([2.0, 1.0]), 0)) == [1, 0] and list(quality.line_labels(np.array([-2.0, 1.0, -1.0]), 0)) == [0, 1, 0]
    assert quality.label_lines([(np.ones((2, quality.N_FEATURES)), 1)]) == []


def test_line_field_finds_mixed_documents(spark):
    """Of documents whose lines are clean and junk by turns the field marks the very lines, and their share decides."""
    rng = random.Random(17)
    good = lambda: " ".join(rng.choice(("river", "house", "war", "quiet", "people", "lived")) for _ in range(12)).capitalize() + "."
    junk = lambda: " ".join(rng.choice(("buy", "now", "cheap")) + rng.choice(("###", "$$$", "***")) for _ in range(12))
    rows, labels = [], []
    for k in range(120):
        bad = k % 3 == 0
        rows.append((k, "\n".join([good() for _ in range(2 if bad else 8)] + [junk() for _ in range(6 * bad)])))
        labels.append((k, int(not bad)))
    field = quality.fit_on_labels(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int"))
    for n in (0, 3, 7, 10):
        text = "\n".join([good() for _ in range(10 - n)] + [junk() for _ in range(n)])
        assert field.content_share(text.encode()) == pytest.approx(1 - n / 10)


def test_most_documents_have_lines_of_both_kinds_where_they_do(spark):
    """On the labelled documents the field no longer calls whole documents one thing or the other."""
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    field = quality.fit_on_labels(docs, labels)
    rows = quality.score_quality(docs, field).where("n_words >= 20").collect()
    assert sum(0 < r.content_share < 1 for r in rows) > 0.05 * len(rows)


def test_quality_edges(spark):
    field = quality.fit([])
    text = " ".join(f"word{k}" for k in range(30)) + "."
    long = "\n".join(f"Line{k} of{k} text{k} goes{k} on{k}." for k in range(40_000))
    rows = [(1, text, "a", 1), (1, text, "a", 1), (None, text, None, 2), (2, None, "b", 3), (3, "", "c", 4), (4, long, "d", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_words string, `kept.x` int")
    kept = quality.keep_documents(df, field)
    assert kept.columns == df.columns and sorted(r[3] for r in kept.collect()) == [1, 1, 2, 5]
    got = quality.score_quality(df, field).collect()
    assert len(got) == 6 and quality.keep_documents(df.limit(0), field).collect() == []


def licenses_by_force(words, rare):
    """Labels by trying every template at every place."""
    slack, found = rare.slack, {}
    for t, own in enumerate(rare.words):
        ranked = set(rare.rare[t])
        for begin in range(-len(own) - slack, len(words) + slack):
            near = lambda w, p: w in words[max(0, begin + p - slack) : max(0, begin + p + slack + 1)]  # noqa: B023, E731
            agreed = sum(rare.idf[w] for w in ranked if any(v == w and near(w, p) for p, v in enumerate(own)))
            if agreed < rare.need[t] - 1e-9 or not any(v in ranked and 0 <= begin + p < len(words) and words[begin + p] == v for p, v in enumerate(own)):
                continue
            keys = [next((k for d in range(slack + 1) for k in (begin + p - d, begin + p + d) if k >= 0 and words[k : k + len(f)] == f), None) for p, f in rare.keys[t]]
            score = sum(rare.idf[w] for p, w in enumerate(own) if near(w, p)) / rare.weight[t]
            if None not in keys and score >= rare.threshold:
                found[rare.labels[t], keys[0]] = score
    return {label for label, at in found if not any((o, k) in found for o in licenses.SPECIAL.get(label, ()) for k in (at - 1, at))}


def test_licenses_against_brute_force():
    rng = random.Random(18)
    rare = licenses.index()
    filler = ["the", "of", "license", "public", "software", "zebra", "copy", "under", "gnu", "general"]
    missed = extra = hits = 0
    for _ in range(400):
        words = [rng.choice(filler) for _ in range(rng.randrange(20))]
        for _ in range(rng.randrange(3)):
            notice = list(rng.choice(licenses.TEMPLATES)[1].split())
            for _ in range(rng.choice((0, 0, 1, 3, 8))):  # words lost, added or changed
                k = rng.randrange(len(notice))
                rng.choice((lambda: notice.pop(k) if len(notice) > 2 else None, lambda: notice.insert(k, "zebra"), lambda: notice.__setitem__(k, "zebra")))()
            words += notice + [rng.choice(filler) for _ in range(rng.randrange(8))]
        words = [w.encode() for w in words]
        got = {label for label, *_ in rare.scan(words, rare.known.intersection(words))}
        want = licenses_by_force(words, rare)
        hits += len(want)
        missed += len(want - got)
        extra += len(got - want)
    assert hits > 250 and missed == 0 and extra == 0


def test_licenses_edges(spark):
    long = "zebra " * 200_000 + "Released under the MIT License."
    rows = [(1, long, "a"), (1, long, "a"), (None, "All rights reserved", None), (2, None, "b"), (3, "Permission to use, copy, modify", "c")]
    df = spark.createDataFrame(rows, "doc_id long, text string, labels string")
    got = sorted(((r.doc_id, r.n_words, r.n_base, r.first_word, r.labels) for r in licenses.scan_licenses(df).collect()), key=key)
    assert got == [(1, 200_005, 1, 200_003, "mit"), (1, 200_005, 1, 200_003, "mit"), (2, 0, 0, None, ""), (3, 5, 0, None, ""), (None, 3, 0, None, "proprietary")]


def test_every_notice_is_found():
    rare = licenses.index()
    for label, notice, _ in licenses.TEMPLATES:
        words = ["zebra", *notice.split(), "zebra"]
        got = rare.scan([w.encode() for w in words], rare.known.intersection(w.encode() for w in words))
        assert label in {x for x, *_ in got}
        assert max(s for x, _, s in got if x == label) == pytest.approx(1)


def test_membership(spark):
    from skipblocks.llm import common

    rng = random.Random(20)
    inside = [rng.getrandbits(64) - (1 << 63) for _ in range(500)]
    members = common.membership(spark.createDataFrame([(x,) for x in inside], "h long"))
    rows = inside + [rng.getrandbits(64) - (1 << 63) for _ in range(2000)] + [None]
    got = common.with_maybe(spark.createDataFrame([(x,) for x in rows], "x long"), "x", members, "maybe").collect()
    assert {r.x for r in got if r.maybe} >= set(inside) and sum(r.maybe for r in got) < 520 and not any(r.maybe for r in got if r.x is None)
