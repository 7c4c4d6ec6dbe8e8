"""Operators on documents against brute force, exact round trips and held-out accuracy."""

import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
from bitpyramid import _tokenizer_assets
import pyarrow as pa
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from bitpyramid.llm import bytebpe, components, digest, langid, linededup, lmscore, packing, simhash, toxicity
from bitpyramid.llm.common import read

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, fp string"
RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
ODD = "aab  \n\n\t e\x1c 　'sté漢字😀🏽1१.!!-=__ ̈ー가ΣİIß<|endoftext|>"


def docs_of(spark, *texts, first=1):
    """Documents with two more columns whose names clash with columns that operators add."""
    return spark.createDataFrame([(i + first, t, "en", "s", len(t or ""), 0.5, "x") for i, t in enumerate(texts)], SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    """Null, empty, blank, very long, repeated rows, a null id."""
    long = " ".join(f"word{i % 977} is here" for i in range(30_000))
    rows = [(1, None), (2, ""), (3, " \n\n "), (4, long), (5, "one line\nand two"), (5, "one line\nand two"), (None, "one line\nand three"), (7, "x"), (8, "12 34 !!")]
    return spark.createDataFrame([(i, t, None, None, None, 1.0, "x") for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def small(spark, sf):
    return read(spark, sf, "documents")


def random_texts(n, seed=1):
    r = random.Random(seed)
    return ["".join(r.choice(ODD) for _ in range(r.randint(0, 60))) for _ in range(n)] + ["a" * k for k in range(60)] + [" " * k + "x" for k in range(30)]


# Byte-level BPE.
def test_ids_equal_the_reference_library(spark, small):
    reference = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bytebpe.read_ranks(RANKS), special_tokens={})
    encoder, library = bytebpe.Encoder(RANKS, _tokenizer_assets.PATTERN), bytebpe.tokenizer_from_ranks(RANKS, _tokenizer_assets.PATTERN)
    texts = random_texts(1500) + [r.text for r in small.limit(60).collect()]
    for t in texts:
        want, own = reference.encode_ordinary(t), library.encode(t, add_special_tokens=False)
        ids, shown = encoder.encode(t)
        assert ids.tolist() == want == own.ids and shown == ",".join(map(str, want)).encode() and encoder.decode(ids) == t.encode()
        first, last, _ = encoder.offsets(t, ids)
        assert list(zip(first.tolist(), last.tolist(), strict=True)) == own.offsets


def test_encode_offsets_and_decode(spark, odd):
    coded = bytebpe.encode(odd.unionByName(docs_of(spark, "naïve 😀 漢字 end", first=100)), RANKS)
    for r in bytebpe.decode(coded, RANKS).collect():
        text = r.text or ""
        assert r.decoded == text and r.decoded_bytes == text.encode()
        joined = text.encode()
        for i, (a, b, s) in enumerate(zip(r.char_start, r.char_end, r.byte_start, strict=True)):
            e = r.byte_start[i + 1] if i + 1 < len(r.ids) else len(joined)
            assert len(text[:a].encode()) <= s and e <= len(text[:b].encode())
    assert coded.columns[:7] == SCHEMA.replace(" ", ",").split(",")[0:1] + odd.columns[1:]
    one = bytebpe.decode(spark.createDataFrame([([bytebpe.read_ranks(RANKS)["é".encode()[:1]]],), (None,)], "ids array<int>"), RANKS).collect()
    assert [r.decoded for r in one] == ["�", ""]


def test_coded_digests_of_odd_rows(odd, none):
    got = bytebpe.coded_digests(odd, RANKS).collect()
    long = next(r for r in odd.collect() if r.doc_id == 4).text
    own = bytebpe.tokenizer_from_ranks(RANKS, _tokenizer_assets.PATTERN).encode(long, add_special_tokens=False)
    want = (len(own.ids), hashlib.sha256(",".join(map(str, own.ids)).encode()).hexdigest(), hashlib.sha256(long.encode()).hexdigest(), zlib.crc32(np.array([*zip(*own.offsets, strict=True)], "<i8").tobytes()))
    assert [tuple(r)[1:] for r in got if r.doc_id == 4] == [want]
    assert len(got) == 9 and sorted(r.n_tokens for r in got)[:2] == [0, 0]
    assert bytebpe.coded_digests(none, RANKS).count() == 0


# Packing.
def test_word_ids_equal_the_tokenizer():
    ids, whole = packing.WordIds(WORDS), packing.word_tokenizer(WORDS)
    for t in random_texts(1500, 2):
        assert ids.coded(t) == np.array(whole.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), repr(t)


def test_characters_of_newer_unicode_take_the_library():
    ids, whole = packing.WordIds(WORDS), packing.word_tokenizer(WORDS)
    sample = [*range(0x80, 0x3000, 7), 0x1C89, 0xA7DA, 0x558, 0x88F, 0x130, 0x3A3, 0x1E9E, 0xFB01, 0x1D160, 0x16D40, 0x1E5D0, 0x2FA1D, 0x323B0, 0xE0001, 0x10D50]
    for c in map(chr, sample):
        for t in (f"a{c}b", f"x {c} y", f"A{c}B {c}{c}1"):
            assert ids.coded(t) == np.array(whole.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), hex(ord(c))


def test_plan_is_gapless_and_tight():
    for seed in range(60):
        r = random.Random(seed)
        capacity = r.choice([10, 50, 4096])
        histogram = {r.randint(1, capacity): r.randint(1, 300) for _ in range(r.randint(1, 50))}
        filled, placed = {}, Counter()
        for length, _, count, each, first, offset in packing.plan_best_fit(histogram, capacity):
            for k in range(count):
                filled.setdefault(first + k // each, []).append((offset + k % each * length, length))
                placed[length] += 1
        assert placed == histogram
        for items in filled.values():
            at = 0
            for o, n in sorted(items):
                assert o == at
                at += n
            assert at <= capacity
        # No two sequences that are half empty or less.
        assert sum(sum(n for _, n in v) * 2 <= capacity for v in filled.values()) <= 1


@pytest.mark.parametrize("group", [50_000, 3])
def test_packed_documents(spark, small, odd, none, monkeypatch, group):
    monkeypatch.setattr(packing, "RANK_GROUP", group)
    docs = small.select("doc_id", "text").unionByName(odd.select((F.col("doc_id") + 10**6).alias("doc_id"), "text"))
    got = packing.pack_documents(docs, WORDS, 256, 1).collect()
    filled = {}
    for r in got:
        filled.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for items in filled.values():
        at = 0
        for o, n in sorted(items):
            assert o == at and n > 0
            at += n
        assert at <= 256
    whole, want = packing.word_tokenizer(WORDS), Counter()
    for r in docs.collect():
        ids = np.array([*whole.encode(r.text or "", add_special_tokens=False).ids, 1], "<u4")
        for k, at in enumerate(range(0, len(ids), 256)):
            want[r.doc_id, k, at, len(ids[at : at + 256]), zlib.crc32(ids[at : at + 256].tobytes())] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want
    assert len(filled) <= 1.02 * sum(r.length for r in got) / 256 + 1
    assert packing.pack_documents(none, WORDS).count() == 0


# SimHash.
def plain_fingerprint(text, k):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
    shingles = [" ".join(words[i : i + k]) for i in range(max(1, len(words) - k + 1))] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints(spark):
    for t in ["", "  ", "One", "a b c", "A b\tC d e f", "x " * 500 + "É ß", *random_texts(100, 3)]:
        assert simhash.fingerprint(t, 4) == plain_fingerprint(t, 4)


def plain_components(values, distance):
    values = np.array(values, np.uint64)
    a, b = np.nonzero(np.bitwise_count(values[:, None] ^ values[None, :]) <= distance)
    return dict(zip(*(x.tolist() for x in components.union_find(a, b)), strict=True))


@pytest.mark.parametrize(("distance", "up_to", "at_once"), [(4, 16_384, 1 << 20), (4, 40, 1 << 20), (4, 40, 60), (3, 16_384, 1 << 20), (3, 40, 60)])
def test_near_links_join_what_all_pairs_join(spark, distance, up_to, at_once, monkeypatch):
    monkeypatch.setattr(simhash, "ROWS_AT_ONCE", at_once)
    links = simhash._block_links(distance, up_to)  # the function itself, since workers don't see the patch
    keys = np.sort(np.random.default_rng(0).integers(0, 4, 500))
    fps = np.random.default_rng(1).integers(0, 1 << 12, 500)
    batches = [pa.RecordBatch.from_arrays([pa.array(keys[i : i + 50]), pa.array(fps[i : i + 50])], names=["key", "fp"]) for i in range(0, 500, 50)]
    found = [tuple(x) for b in links(iter(batches)) for x in zip(*(c.to_pylist() for c in b.columns), strict=True)]
    if up_to == 40:  # all members of the four large blocks stand for themselves
        assert Counter(a for a, b in found if a == b) == Counter(fps.tolist())
    else:
        same = (keys[:, None] == keys[None, :]) & (np.bitwise_count(fps[:, None] ^ fps[None, :]) <= distance)
        want, got = (dict(zip(*(x.tolist() for x in components.union_find(*np.array(e).reshape(-1, 2).T)), strict=True)) for e in (np.stack([fps[same.nonzero()[0]], fps[same.nonzero()[1]]], axis=1), found))
        assert all(got.get(f, f) == want[f] for f in fps.tolist())
    r = random.Random(4)
    base = [r.getrandbits(64) for _ in range(4)]
    values = sorted({b ^ sum({1 << r.randrange(64) for _ in range(r.randint(0, 8))}) for b in base for _ in range(120)})
    frame = spark.createDataFrame([(v - (1 << 64) if v >> 63 else v,) for v in values], "fp long")
    label = {r.node: r.component for r in components.components(simhash.near_links(frame, distance, up_to)).collect()}
    want = plain_components(values, distance)
    signed = np.array(values, np.uint64).view(np.int64).tolist()
    groups = {}
    for i, s in enumerate(signed):
        groups.setdefault(label.get(s, s), set()).add(want[i])
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len(set(want.values()))


def test_near_duplicates(spark, small, odd, none):
    got = simhash.near_duplicates(small).collect()
    want = plain_components([r.fp & (1 << 64) - 1 for r in got], 4)
    least = {}
    for i, r in enumerate(got):
        least[want[i]] = min(least.get(want[i], r.doc_id), r.doc_id)
    assert all(r.component_id == least[want[i]] for i, r in enumerate(got)) and len(got) == small.count()
    strange = simhash.near_duplicates(odd).collect()
    assert len(strange) == 9 and {r.component_id for r in strange if r.fp == 0} == {1}
    assert simhash.near_duplicates(none).count() == 0 and simhash.keep_one(none).count() == 0
    kept = simhash.keep_one(odd)
    assert kept.columns == odd.columns and sorted((r.doc_id or 0, r.text) for r in kept.where("text like 'one%'").collect()) in ([(5, "one line\nand two")], [(0, "one line\nand three"), (5, "one line\nand two")])


def test_components_of_chains_and_rounds(spark, monkeypatch):
    r = random.Random(6)
    edges = [(i, i + 1) for i in range(100)] + [(r.randrange(200, 400), r.randrange(200, 400)) for _ in range(150)] + [(7, 7)]
    frame = spark.createDataFrame(edges, "a long, b long").repartition(7)
    nodes, least = components.union_find(*np.array(edges).T)
    want = {n: c for n, c in zip(nodes.tolist(), least.tolist(), strict=True)}
    for links in (1_000_000, 10):
        monkeypatch.setattr(components, "LINKS_IN_TASK", links)
        got = {x.node: x.component for x in components.components(frame).collect()}
        assert all(got.get(n, n) == c for n, c in want.items())
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


# Lines.
def test_line_classes_equal_brute_force(spark):
    r = random.Random(8)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(300)]
    base = [" ".join(r.choice(words) for _ in range(30)) for _ in range(12)]
    lines = [*base]
    for b in base:
        for _ in range(8):
            w = b.split()
            for _ in range(r.randint(0, 3)):
                w[r.randrange(len(w))] = r.choice(words)
            lines.append(" ".join(w))
    r.shuffle(lines)
    docs = docs_of(spark, *["\n".join(lines[i : i + 4]) for i in range(0, len(lines), 4)])
    got = linededup.line_classes(docs).collect()
    sets = {t: linededup.shingles(t) for t in set(lines)}
    links = [(a, b) for a, b in itertools.combinations(sets, 2) if linededup.jaccard(sets[a], sets[b]) >= 0.8]
    named = {}
    for x in got:
        named.setdefault(lines[(x.doc_id - 1) * 4 + x.line_no], set()).add((x.class_doc_id, x.class_line_no))
    assert all(len(v) == 1 for v in named.values())
    joined = sum(named[a] == named[b] for a, b in links)
    assert joined >= 0.97 * len(links) > 0
    index = {t: i for i, t in enumerate(sets)}
    nodes, least = components.union_find(*np.array([(index[a], index[b]) for a, b in links]).T)
    root = dict(zip(nodes.tolist(), least.tolist(), strict=True))
    for group in set(map(frozenset, named.values())):
        assert len({root.get(index[t], index[t]) for t, v in named.items() if v == group}) == 1
    assert sum(x.kept for x in got) == len(set(map(frozenset, named.values())))


def test_lines_with_one_other_character_are_alike(spark):
    """Away from the ends one character touches as many shingles as one has characters."""
    line = "the parcel left the depot on friday and came back on monday"
    other = line.replace("depot", "depet")
    got = {r.doc_id: r.kept for r in linededup.line_classes(docs_of(spark, line, other, "an entirely different line about the weather of last week")).collect()}
    assert got == {1: True, 2: False, 3: True}


@pytest.mark.parametrize("pair_by_pair", [48, 0])
def test_groups_compared_at_once_equal_pairs(monkeypatch, pair_by_pair):
    monkeypatch.setattr(linededup, "PAIR_BY_PAIR", pair_by_pair)
    texts = ["the quick brown fox jumps over the lazy dog today", "the quick brown fox jumps over the lazy dog today!", "short", "short", "nothing like the others at all, really"]
    lines, roots = np.arange(5) * 10, np.arange(5)
    sets, every = linededup.sets_of(texts, linededup.shingle_hashes), np.ones(5, bool)
    assert [len(x) for x in sets] == [len(linededup.shingles(t)) for t in texts]
    a, b = linededup.joined_within(lines, roots, every, sets, 0.8)
    assert sorted(zip(a.tolist(), b.tolist(), strict=True)) == [(10, 0), (30, 20)]
    assert not len(linededup.joined_within(lines, np.zeros(5, int), every, sets, 0.8)[0])
    assert linededup.joined_within(lines, roots, np.arange(5) == 3, sets, 0.8)[0].tolist() == [30]


def test_bins_agree_as_often_as_sets_do():
    """One-permutation sketches of short and long lines at similarity 0.8, also where most bins are filled from others."""
    r = np.random.default_rng(3)
    for n in (9, 45, 900):
        shares = []
        for _ in range(300):
            common = r.integers(0, 1 << 63, n * 8 // 9, dtype=np.uint64)
            a, b = (np.r_[common, r.integers(0, 1 << 63, n // 9, dtype=np.uint64)] for _ in range(2))
            x, y = linededup.sketches(np.r_[a, b], np.array([0, len(a)]), linededup.BANDS * linededup.ROWS)
            shares.append(np.mean(x == y))
        assert abs(np.mean(shares) - 0.8) < 0.02
    found = [bool(set(x) & set(y)) for x, y in (linededup.signature_keys(np.r_[c, r.integers(0, 1 << 63, 5, dtype=np.uint64), c, r.integers(0, 1 << 63, 5, dtype=np.uint64)], np.array([0, 45]), 18, 6) for c in r.integers(0, 1 << 63, (1000, 40), dtype=np.uint64))]
    assert np.mean(found) > 0.98


def test_dropping_lines(spark, odd, none, monkeypatch):
    monkeypatch.setattr(linededup, "GROUP_IN_TASK", 2)
    a, b, c = "a first line that stands in several texts", "a second line that is found here only, once", "a third line that is found elsewhere, alone"
    docs = docs_of(spark, f"{a}\n\n{b}", f"{c}\n  {a} ", a, None, "")
    got = {r.doc_id: (r.text, r.n_chars) for r in linededup.drop_repeated_lines(docs).collect()}
    assert got == {1: (f"{a}\n\n{b}", len(a) + len(b) + 2), 2: (c, len(c)), 4: (None, 0), 5: ("", 0)}
    out = linededup.drop_repeated_lines(odd)
    assert out.columns == odd.columns and {r.text for r in out.where("doc_id = 5").collect()} == {"one line\nand two"}
    assert [r.text for r in out.where("doc_id is null").collect()] == ["and three"]
    assert linededup.line_classes(none).count() == 0 and linededup.drop_repeated_lines(none).count() == 0


# Digests.
def test_entropy_slides_exactly():
    x = np.random.default_rng(0).integers(0, 5, 300).astype(np.uint8)
    most = round(digest.WINDOW * math.log2(digest.WINDOW) * digest._UNIT)
    want = [(most - int(digest._CLOGC[np.bincount(x[i : i + digest.WINDOW])].sum())) * digest.LEVELS // most for i in range(len(x) - digest.WINDOW + 1)]
    assert digest.entropy_levels(x).tolist() == want


@pytest.mark.parametrize("part", [4000, 15])
def test_digests_with_next(spark, small, odd, none, monkeypatch, part):
    monkeypatch.setattr(digest.in_order, "__defaults__", (part,))
    got = {r.doc_id: r for r in digest.digests_with_next(small).collect()}
    rows = sorted(((r.doc_id, r.text) for r in small.select("doc_id", "text").collect()), reverse=True)
    for (doc, text), (_, following) in zip(rows, rows[1:] + rows[:1], strict=True):
        edited = digest.edited_text(text, following)
        assert got[doc].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and got[doc].n_chars == len(text)
    assert np.mean([r.near_edited > r.near_next for r in got.values()]) > 0.95
    by_text = {}
    for doc, text in rows:
        by_text.setdefault(text, set()).add(got[doc].fingerprint)
    assert all(len(v) == 1 for v in by_text.values())
    assert len(digest.digests_with_next(odd).collect()) == 9 and digest.digests_with_next(none).count() == 0
    one = digest.digests_with_next(docs_of(spark, "only one text here")).first()
    assert one.near_next == 1.0


def plain_digest(text, counts):
    """Features by windows, filters by sets of bits."""
    raw = text.encode()
    entropies = []
    for i in range(len(raw) - 15):
        c = Counter(raw[i : i + 16])
        unit = sum(round(n * math.log2(n) * digest._UNIT) for n in c.values())
        most = round(16 * 4 * digest._UNIT)
        entropies.append((most - unit) * digest.LEVELS // most)
    order = sorted(range(digest.LEVELS + 1), key=lambda e: (math.inf if counts[e] == 0 or e == 0 else counts[e], e))
    rank = {e: i for i, e in enumerate(order)}
    n = len(entropies)
    span = min(16, max(1, n // 8))
    points = Counter(min(range(i, i + span), key=lambda j: (rank[entropies[j]], j)) for i in range(n - span + 1))
    kept = [raw[i : i + 16] for i in range(n) if points[i] >= max(1, span // 4)] or [raw] * bool(raw)
    kept = list(dict.fromkeys(kept))
    filters = []
    for at in range(0, len(kept), digest.PER_FILTER):
        bits = set()
        for f in kept[at : at + digest.PER_FILTER]:
            d = xxhash.xxh3_128_digest(f)
            bits |= {int.from_bytes(d[2 * h : 2 * h + 2], "little") % digest.BITS for h in range(digest.HASHES)}
        filters.append(bits)
    return filters


def plain_likeness(a, b):
    if len(a) > len(b):
        a, b = b, a
    if not a:
        return float(not b)
    total = 0.0
    for x in a:
        shares = [(len(x & y) - len(x) * len(y) / digest.BITS) / max(min(len(x), len(y)) - len(x) * len(y) / digest.BITS, 1e-9) for y in b]
        total += len(x) * min(1.0, max(0.0, max(shares)))
    return min(1.0, total / sum(map(len, a)))


def test_digests_equal_plain_ones(small):
    texts = [r.text for r in small.limit(25).collect()] + ["", "a", "short text here", "sixteen bytes ok", "x" * 300, "seventeen bytes k", "ünï cödé " * 40]
    counts = np.zeros(digest.LEVELS + 1, np.int64)
    for t in texts:
        counts += np.bincount(digest.entropy_levels(digest._bytes(t)), minlength=digest.LEVELS + 1)
    rank = digest.ranks_by_rarity(counts)
    own, plain = [digest.digest(t, rank) for t in texts], [plain_digest(t, counts.tolist()) for t in texts]
    for d, f in zip(own, plain, strict=True):
        assert [set(np.flatnonzero(np.unpackbits(x)).tolist()) for x in d.filters] == f
    for (a, p), (b, q) in itertools.combinations(zip(own, plain, strict=True), 2):
        assert math.isclose(digest.likeness(a, b), plain_likeness(p, q), abs_tol=1e-5)


def test_likeness_has_no_jump_by_length(small):
    """A text that keeps its first half is like the whole at every length."""
    rank = digest.ranks_by_rarity(digest.level_counts(small))
    r = random.Random(5)
    words = [w for x in small.limit(50).collect() for w in x.text.split()]
    for n in (60, 80, 90, 100, 110, 130, 150, 180, 250, 400):
        near, far = [], []
        for _ in range(20):
            a, b = (" ".join(r.choice(words) for _ in range(200))[:n] for _ in range(2))
            edited = digest.edited_text(a, b[: n // 2 + 3])
            near.append(digest.likeness(digest.digest(a, rank), digest.digest(edited, rank)))
            far.append(digest.likeness(digest.digest(a, rank), digest.digest(b, rank)))
        assert np.mean(near) > 0.25 > 0.1 > np.mean(far), n


def test_likeness_bounds():
    rank = digest.ranks_by_rarity(np.arange(digest.LEVELS + 1))
    r = random.Random(1)
    text = "".join(r.choice("abcdefghijklmnop qrstuvwxyz") for _ in range(20_000))
    d = digest.digest(text, rank)
    assert len(d.filters) > 3 and digest.likeness(d, d) == 1.0
    assert digest.likeness(d, digest.digest("", rank)) == 0.0 and digest.likeness(digest.digest("", rank), digest.digest("", rank)) == 1.0
    assert 0.35 < digest.likeness(d, digest.digest(text[:10_000] + text[:10_000][::-1], rank)) < 0.7


# Language-model scores.
def plain_model(texts, train, order):
    """Counts of all n-grams of training texts; a start stands before each text."""
    counts, own = Counter(), {}
    for d, words in texts.items():
        grams = [tuple((["<s>"] + words)[max(0, i - k + 2) : i + 2]) for i in range(len(words)) for k in range(1, order + 1) if i + 2 >= k]
        own[d] = Counter(grams)
        if d in train:
            counts.update(grams)
    counts[("<s>",)] = len(train)
    return counts, own


def plain_chance(gram, counts, weights, total, kinds, order, less=Counter(), tokens_less=0):
    """The mixed probability of the last token of ``gram`` after the others."""
    p = (counts[gram[-1:]] - less[gram[-1:]] + 0.1) / (total - tokens_less + 0.1 * (kinds + 1))
    for k in range(2, min(order, len(gram)) + 1):
        history = counts[gram[-k:-1]] - less[gram[-k:-1]]
        if history > 0:
            w = weights[k][min(int(math.log2(history)), lmscore.BUCKETS - 1)]
            p = w * (counts[gram[-k:]] - less[gram[-k:]]) / history + (1 - w) * p
    return p


@pytest.mark.parametrize("order", [1, 2, 3])
def test_scores_equal_a_plain_model(spark, small, order, monkeypatch):
    docs = small.limit(40)
    monkeypatch.setattr(lmscore, "LANE", 37)
    model = lmscore.learn(docs, order, tokens_in_block=2000, keys_in_shard=700, fan_bits=2)
    got = {r.doc_id: r for r in lmscore.score(model).collect()}
    texts = {r.doc_id: re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), r.text)) + [None] for r in docs.collect()}
    train = {d for d in texts if zlib.crc32(str(d).encode()) % 10}
    counts, own = plain_model(texts, train, order)
    total, kinds = sum(len(texts[d]) for d in train), sum(len(g) == 1 for g in counts) - 1
    # Weights: every training token predicted from the other texts.
    weights = np.zeros((order + 1, lmscore.BUCKETS))
    for k in range(2, order + 1):
        histogram = np.zeros((lmscore.BUCKETS, lmscore._BINS))
        for d in train:
            less = own[d] + Counter({("<s>",): 1})
            for i in range(len(texts[d])):
                gram = tuple((["<s>"] + texts[d])[max(0, i - k + 2) : i + 2])
                if len(gram) == k and (history := counts[gram[:-1]] - less[gram[:-1]]) > 0:
                    ratio = (counts[gram] - less[gram]) / history / plain_chance(gram[1:], counts, weights, total, kinds, k - 1, less, len(texts[d]))
                    cell = 1 + int(min(max((math.log2(ratio) - lmscore.LOW) / lmscore.STEP, 0), lmscore._BINS - 2)) if ratio > 0 else 0
                    histogram[int(math.log2(history)), cell] += 1
        weights[k] = lmscore.fit_weights(histogram)
    assert np.allclose(model.weights, weights, atol=1e-3) and (order == 1 or weights[2].max() > 0)
    for d, words in texts.items():
        base = sum(math.log10((counts[w,] + 0.1) / (total + 0.1 * (kinds + 1))) for w in words)
        grams = [tuple((["<s>"] + words)[max(0, i - order + 2) : i + 2]) for i in range(len(words))]
        score = sum(math.log10(plain_chance(g, counts, model.weights, total, kinds, order)) for g in grams)
        r = got[d]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(words), sum(counts[w,] > 0 for w in words), total)
        assert math.isclose(r.base_score, base, rel_tol=1e-9) and math.isclose(r.score, score, rel_tol=1e-9) and r.held_out == (d not in train)
    again = {r.doc_id: r.score for r in lmscore.scores(docs, order).collect()}
    assert all(math.isclose(again[d], got[d].score, rel_tol=1e-9) for d in got)


def test_registered_score_sees_two_words_back(spark, tmp_path):
    """What follows the middle word depends on the word before it alone."""
    from bitpyramid.llm import queries

    r = random.Random(5)
    pairs = [("red", "apple"), ("blue", "stone")]
    texts = [" ".join(w for _ in range(20) for a, b in [r.choice(pairs)] for w in (a, "big", b)) for _ in range(100)]
    ids = [i for i in range(10_000) if zlib.crc32(str(i).encode()) % 10][:100] + [i for i in range(10_000) if not zlib.crc32(str(i).encode()) % 10][:2]
    rows = list(zip(ids, [*texts, "red big apple blue big stone", "red big stone blue big apple"], strict=True))
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {x.doc_id: x.score for x in queries.QUERIES["op6_lm_score"](spark, str(tmp_path)).collect()}
    assert got[ids[-2]] > got[ids[-1]] + 1


def test_arcs_of_a_state_sum_to_one():
    """Over all known tokens and the unknown one, from any state that texts lead to."""
    texts = [[0, 1, 2], [0, 1, 1], [2, 0, 1]]
    n_words, train = np.array([3, 3, 3, 4]), np.array([True, True, True, False])
    hashes = (np.arange(10, 14) * 1_000_003).astype(np.uint64)
    block = lmscore.Block(n_words, train, hashes, np.concatenate([*texts, [2, 3, 0, 1]]), 3)
    totals = lmscore.Totals(12, 3, 4)
    weights = np.full((4, lmscore.BUCKETS), 0.4)
    automaton = lmscore.Automaton(block, block.own, totals, weights)
    state = np.array([automaton.start])
    for token in (2, 3, 0, 1, 1, 2):
        chances = [10 ** automaton.step(state, np.array([t]))[0][0] for t in (0, 1, 2, 4)]  # 3 was never learned, 4 is the end
        unknown = 10 ** automaton.step(state, np.array([3]))[0][0]
        assert math.isclose(sum(chances) + unknown, 1), token
        state = automaton.step(state, np.array([token]))[1]


@pytest.mark.parametrize(("shard_bits", "fan_bits"), [(0, 9), (3, 9), (5, 2), (6, 1)])
def test_exchange_adds_up_over_all_requests(spark, shard_bits, fan_bits):
    r = np.random.default_rng(1)
    pool = np.sort(r.integers(0, 1 << 63, 300, dtype=np.uint64) << np.uint64(2))
    asked = {}
    for i in range(20):
        keys = np.sort(r.choice(pool, 60, replace=False))
        asked[i << 32 | 1] = (keys, 2 * r.integers(0, 5, 60).astype(np.uint64))
    coded = {i: lmscore._coded(k, n) for i, (k, n) in asked.items()}
    frame = spark.createDataFrame([(i, bytearray(c[0]), bytearray(c[1])) for i, c in coded.items()], "id long, keys binary, n binary")
    assert all((lmscore._keys(c[0]) == asked[i][0]).all() for i, c in coded.items())
    for x in (np.empty(0, np.uint64), np.zeros(3, np.uint64), np.array([0, 255, 256, (1 << 64) - 1], np.uint64)):
        assert lmscore._numbers(lmscore._planed(x)).tolist() == x.tolist()
    want = Counter()
    for keys, n in asked.values():
        for k, x in zip(keys.tolist(), n.tolist(), strict=True):
            want[k] += x
    times = Counter(k for keys, _ in asked.values() for k in keys.tolist())
    got = lmscore.exchanged(frame, lmscore._requests, shard_bits, fan_bits).collect()
    assert len(got) == 20
    for x in got:
        assert lmscore._numbers(bytes(x.counts)).tolist() == [want[k] + (times[k] > 1) for k in asked[x.id][0].tolist()]


def test_scores_of_odd_rows(odd, none, small):
    got = {r.doc_id: r for r in lmscore.scores(odd.where("doc_id != 5 or doc_id is null")).collect()}
    assert got[1].n_tokens == got[2].n_tokens == got[3].n_tokens == 1 and got[None].held_out is False and len(got) == 7
    assert lmscore.scores(none).count() == 0
    held = [r for r in lmscore.scores(small).collect() if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


# Languages.
def test_language_models(spark, small, odd, none):
    models = langid.learn(small)
    got = langid.predicted(small, models).join(small.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r.lang == r.lang_pred for r in got]) >= 0.97 and all(0 <= r.score <= 1 for r in got)
    assert models.judge(None)[0] == models.judge("12 !")[0] == "und" and models.judge("zqxj vvkw qqzz jjxx wwkk zzqq xxjj")[3]
    strange = langid.identify(odd, models).collect()
    assert len(strange) == 9 and {r.lang_pred for r in strange if not re.search("[a-z]", r.text or "")} == {"und"}
    assert langid.predicted(none).count() == 0
    assert langid.predicted(odd).where("lang_pred != 'und'").count() == 0  # nothing to learn from
    # The probabilities of all letters after a history add up to at most one, and nearly to one.
    texts = [langid.codes(t) for t in ("abc abd abe", "abc bcd")]
    counts = langid._Counts(texts, 3)
    alphabet = np.unique(np.concatenate(texts))
    for history in ([97, 98], [98, 99], [120, 121]):
        rows = np.array([[*history, c] for c in alphabet], np.uint32)
        assert 0.9 < counts.probability(rows).sum() <= 1 + 1e-9


def plain_kneser_ney(texts, order, letters):
    """Interpolated Kneser-Ney by dictionaries of tuples."""
    grams = {order: Counter(tuple(([32] * (order - 1) + t[1:])[i : i + order]) for t in texts for i in range(len(t) - 1))}
    for k in range(order - 1, 0, -1):
        grams[k] = Counter(g[1:] for g in grams[k + 1])

    def chance(g):
        if not g:
            return 1 / (letters + 1)
        c = grams[len(g)]
        ones, twos = (sum(n == m for n in c.values()) for m in (1, 2))
        d = ones / (ones + 2 * twos) if ones and twos else 0.5
        after = [n for h, n in c.items() if h[:-1] == g[:-1]]
        if not after:
            return chance(g[1:])
        return max(c[g] - d, 0) / sum(after) + d * len(after) / sum(after) * chance(g[1:])

    return chance


def test_cross_entropy_equals_plain_kneser_ney():
    own = {"a": ["the cat sat on the mat", "a cat and a hat", "on that mat"], "b": ["le chat est là", "la tête du chat", "été"]}
    coded = {k: [langid.codes(t) for t in v] for k, v in own.items()}
    models = langid.LanguageModels.train(coded, 3)
    letters = len({c for v in coded.values() for t in v for c in t.tolist()})
    plain = [plain_kneser_ney([t.tolist() for t in coded[k]], 3, letters) for k in ("a", "b")]
    for text in ("the hat", "la tête", "xyz thé", "cat chat", "q"):
        x = [32, 32, *langid.codes(text).tolist()[1:]]
        want = [-sum(math.log2(p(tuple(x[i : i + 3]))) for i in range(len(x) - 2)) / (len(x) - 2) for p in plain]
        got, n = models.cross_entropies(text)
        assert n == len(x) - 2 and np.allclose(got, want, atol=1e-4), text


def test_very_long_text_is_judged_whole():
    models = langid.LanguageModels.train({"a": [langid.codes("aba " * 50)], "b": [langid.codes("bcb " * 50)]})
    assert models.judge("aba " * 20_000 + "bcb " * 200_000)[0] == "b"


# Toxicity.
def test_disguised_words_are_restored():
    model = toxicity.CharacterModel(Counter())
    made = Counter()
    for w in ("idiot", "stupid", "moron", "trash", "worthless", "the", "and", "other"):
        toxicity.CharacterModel.events(w, 50, made)
    model.counts = dict(made)
    restorer = toxicity.Restorer(model)
    for shown, meant in {"1d10t": "idiot", "$tup1d": "stupid", "s t u p i d": "stupid", "m.o.r.o.n": "moron", "tr@sh!": "trash", "w0rthl3ss": "worthless", "idiiiot": "idiot", "st*pid": "stupid", "STUPID": "stupid"}.items():
        assert meant in restorer.words(f"so {shown} there"), shown


def test_viterbi_finds_the_cheapest_of_all_readings():
    made = Counter()
    for w in ("idiot", "stupid", "trash", "tea", "tee", "it", "so"):
        toxicity.CharacterModel.events(w, 9, made)
    model = toxicity.CharacterModel(dict(made))
    for token in ("1d10t", "t3a", "$t*p1d", "t.r.4.s.h", "tttea", "1t!", "5o", "t-e-3", "*", "((", "7"):
        best = math.inf
        for arcs in itertools.product(*toxicity.lattice(token)):
            word, cost = "".join(x for x, _ in arcs), sum(c for _, c in arcs)
            padded = f"^^{word}$"
            cost += sum(model.bits(padded[i - 2 : i], padded[i]) for i in range(2, len(padded)))
            best = min(best, cost)
        word = toxicity.restore(token, model)
        padded = f"^^{word}$"
        own = sum(model.bits(padded[i - 2 : i], padded[i]) for i in range(2, len(padded)))
        extra = min((sum(c for _, c in arcs) for arcs in itertools.product(*toxicity.lattice(token)) if "".join(x for x, _ in arcs) == word), default=0.0)
        assert math.isclose(own + extra, best), token


def test_copies_of_labelled_rows_count_once(spark):
    base = " ".join(f"w{i}" for i in range(60))
    rows = [(1, base, 1), (2, base + " more", 1), (3, base, 0), (4, " ".join(f"w{i}" for i in range(10)) + " " + " ".join(f"v{i}" for i in range(50)), 1), (5, None, 0), (6, "", 0)]
    kept = toxicity._without_copies(spark.createDataFrame(rows, "doc_id long, text string, toxic int")).collect()
    assert sorted(r.doc_id for r in kept) == [1, 3, 4, 5]


def test_toxicity(spark, odd, none):
    r = random.Random(3)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(400)]
    rows, labels = [], []
    for i in range(600):
        toxic = i % 5 == 1
        text = [r.choice(words) for _ in range(40)]
        if toxic:
            text[r.randrange(40)] = "grumble" if r.random() < 0.7 else "vexqu" + r.choice(words)
        rows.append((i, " ".join(text)))
        labels.append((i, 1, int(toxic)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = toxicity.scored(docs, marks).collect()
    held = [x for x in got if x.held_out]
    assert np.mean([x.predicted == int(x.doc_id % 5 == 1) for x in held]) > 0.97 and all(0 <= x.score <= 1 for x in got) and len(got) == 600
    model = toxicity.learn(docs, marks)
    assert "=grumble" in model.evidence and model.score(toxicity.Restorer(model.characters).words("you gr7mble, g r u m b l e")) > 0.5
    assert toxicity.scored(odd, marks).count() == 9 and toxicity.scored(none, marks.limit(0)).count() == 0


def test_toxicity_learns_from_every_labelled_row(spark, monkeypatch):
    """Evidence that ten of 26 000 labelled rows hold: a part of the rows, however chosen, misses some of it."""
    seen = [i for i in range(32_500) if zlib.crc32(str(i).encode()) % 5]
    r = random.Random(8)
    picked = [seen[j] for j in r.sample(range(len(seen)), 300)]
    bad = {i: f"grumble{'abcdefghijklmnopqrstuvwxyzäöüß'[j // 10]}" for j, i in enumerate(picked)}
    rows = [(i, f"{bad.get(i, 'calm')} nr {np.base_repr(i, 26).translate(str.maketrans('0123456789', 'qrstuvwxyz')).lower()}") for i in range(32_500)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(i, int(i in bad)) for i in range(32_500)], "doc_id long, toxic int")
    model = toxicity.learn(docs, marks)
    assert {k for k in model.evidence if k[0] == "="} == {"=" + w for w in bad.values()}
    assert model.base == pytest.approx(300 / len(seen) / 4)


def test_trigrams_equal_those_of_each_word(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "HELD", 50)
    texts = ["It is, so it IS 1t", "", None, "İstanbul straße 漢字 a", "12 !!"]
    batches = [pa.RecordBatch.from_arrays([pa.array(t, pa.string())], names=["text"]) for t in (texts[:2], texts[2:], ["12"], [])]
    found = Counter()
    for b in toxicity._trigrams(iter(batches)):
        for k, n in zip(*(c.to_pylist() for c in b.columns), strict=True):
            found[k] += n
    want = Counter()
    for t in texts:
        for w in toxicity._WORD.findall((t or "").lower()):
            toxicity.CharacterModel.events(w, 1, want)
    assert toxicity.CharacterModel.of(found.items()).counts == dict(want)


def test_wide_fingerprints_join_sets_at_similarity(monkeypatch):
    """Sets at exactly 0.8 meet through fingerprints, in small buckets and over blocks; unlike ones don't."""
    r = np.random.default_rng(2)
    pair = lambda shared, own: [r.permutation(np.r_[base, r.integers(0, 1 << 63, own, dtype=np.uint64)]) for base in [r.integers(0, 1 << 63, shared, dtype=np.uint64)] for _ in range(2)]
    fp = np.array([simhash.wide_fingerprint(x) for _ in range(300) for x in pair(80, 10)])
    routes = simhash._choices(1, simhash.ROUTES, simhash.ROUTE_BITS)
    keys = simhash._keys(fp, routes)
    assert (keys[:, ::2] == keys[:, 1::2]).any(axis=0).mean() > 0.995
    for all_pairs in (1000, 0):
        labels = np.array([simhash.near_labels(fp, k, all_pairs) for k in range(6)])
        assert (labels[:, ::2] == labels[:, 1::2]).any(axis=0).all() and all(len(set(x[::2].tolist())) == 300 for x in labels)
    batch = pa.RecordBatch.from_arrays([pa.array(range(600), pa.int64()), pa.array([x.tobytes() for x in fp], pa.binary())], names=["line", "fp"])
    dealt = sorted((tuple(x) for b in simhash._routed(iter([batch, batch.slice(0, 0)])) for x in zip(*(c.to_pylist() for c in b.columns), strict=True)), key=lambda x: x[0])
    sent = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*dealt, strict=True), (pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["bucket", "lines", "fps"])
    met = {(p, x) for b in simhash._near_groups(iter([sent])) for p, x in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)}
    assert all(x == p + 1 and p % 2 == 0 for p, x in met) and len(met) > 297


def test_crowded_blocks_are_joined_whole():
    r = np.random.default_rng(3)
    base = r.integers(0, 1 << 63, (2, simhash.WIDE), dtype=np.uint64)
    fp = base[np.arange(3000) % 2] ^ (np.uint64(1) << r.integers(0, 64, (3000, simhash.WIDE)).astype(np.uint64))
    label = simhash.near_labels(fp)
    assert len(set(label[::2].tolist())) == 1 and len(set(label[1::2].tolist())) == 1 and label[0] != label[1]


def test_near_copies_are_candidates_once(spark, monkeypatch):
    """A group of near copies meets in many buckets; what leaves them is a row a text, and no link is lost."""
    r = random.Random(5)
    word = lambda: f"w{r.randrange(5000)}"
    texts = []
    for _ in range(3):
        base = [word() for _ in range(120)]
        texts += [" ".join(base[:p] + [word()] + base[p + 1 :]) for p in (r.randrange(120) for _ in range(40))]
    texts += [" ".join(word() for _ in range(60)) for _ in range(30)]
    seen = []
    monkeypatch.setattr(linededup, "linked", lambda groups, *a, f=linededup.linked: seen.append(groups.collect()) or f(groups, *a))
    kept = sorted(x.doc_id for x in simhash.keep_one(docs_of(spark, *texts)).collect())
    assert 100 < len(seen[0]) == len({x.line for x in seen[0]}) < len(texts)
    sets = [frozenset(simhash.shingle_set(t, 5).tolist()) for t in texts]
    pairs = [(i, j) for i, j in itertools.combinations(range(len(texts)), 2) if linededup.jaccard(sets[i], sets[j]) >= 0.8]
    nodes, least = components.union_find(*np.array(pairs).T)
    assert kept == sorted({i + 1 for i in range(len(texts))} - set((nodes[nodes != least] + 1).tolist()))


def test_links_of_tasks_are_joined_in_parts():
    r = np.random.default_rng(7)
    links = [r.integers(0, 400, (2, 30)) for _ in range(12)]
    want = dict(zip(*(x.tolist() for x in components.union_find(*np.concatenate(links, axis=1))), strict=True))
    for at_once in (10, 100, 10_000):
        found = list(simhash._forests(iter(links), at_once))
        got = dict(zip(*(x.tolist() for x in components.union_find(*np.concatenate(found, axis=1))), strict=True))
        assert all(got.get(n, n) == c for n, c in want.items()) and (at_once < 400 or sum(x.shape[1] for x in found) < len(want))
    assert not list(simhash._forests(iter([]), 10))


def test_words_of_tokens_equal_those_of_the_whole_text():
    """Words are read token by token and looked up by how they begin; the plain forms below read the whole text."""
    apart = re.compile(r"(?:(?<=\s)|^)(?:[^\W_](?:[.\-_*~ ]{1,2})){2,}[^\W_](?=[\s.,!?;:]|$)")
    restorer = toxicity.Restorer(toxicity.CharacterModel(Counter()))
    model = toxicity.ToxicityModel(restorer.model, {"=abb": 0.9, "abba": 0.6, "=baab": 0.7, "ab1": 0.5, "babab": 0.8}, 0.1)
    r = random.Random(9)
    for signs in ("ab ", "ab .-!\n", "a1_ .*\t, é", "aİß²٣ .'"):
        for _ in range(1500):
            text = "".join(r.choice(signs) for _ in range(r.randint(0, 24)))
            low = text.lower()
            assert toxicity.spaced(low) == [m.group() for m in apart.finditer(low)], text
            found = set(toxicity._WORD.findall(low))
            strange = [t for t in set(low.split()) if not t.isalpha() and (not (core := t.strip(".,;:!?\"'()|")).isalpha() or toxicity._RUN.search(core))]
            for t in [*strange, *[w for w in found if toxicity._RUN.search(w)], *toxicity.spaced(low)]:
                if any(c.isalpha() or c in toxicity.STANDS_FOR for c in t):
                    for x in {t, t.strip(".,;:!?\"'()|")}:
                        found.update(toxicity.restore(x, restorer.model).split())
            assert restorer.words(text) == found, text
            told = toxicity.evidence_of(found) & set(model.evidence)
            assert toxicity.evidence_of(toxicity.spoken(found, model.heads)) & set(model.evidence) == told and (model.score(found) != 0.1) == bool(told)


def test_learning_gives_memory_of_the_driver_back(spark, monkeypatch):
    """What models are learned from is let go of before the next stage, and counts come as columns rather than rows."""
    told = []
    for module in (langid, toxicity):
        monkeypatch.setattr(module, "release", lambda name=module.__name__: told.append(name))
    docs = docs_of(spark, *[f"some grumble words {i}" if i % 2 else f"other calm words {i}" for i in range(200)])
    langid.learn(docs)
    model = toxicity.learn(docs, docs.selectExpr("doc_id", "cast(doc_id % 2 = 0 as int) as toxic"))
    assert [x.rsplit(".", 1)[1] for x in told] == ["langid", "toxicity"] and "=grumble" in model.evidence
