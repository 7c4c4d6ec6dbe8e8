"""Near-duplicates by word shingles: SimHash within a Hamming distance, or exact Jaccard similarity.

``near_duplicates`` links fingerprints that differ in few bits: pigeonhole blocks, Hamming check, components.
``keep_one`` links texts by the Jaccard similarity of their shingles. Two texts at 0.8 differ in about 15 of
100 bits of a SimHash fingerprint, so its candidates come from wide fingerprints: those that agree on one of
many blocks of bits meet, pass a Hamming check, and each is verified by exact similarity.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm import linededup
from bitpyramid.llm.common import drop_shuffles, free_names, map_rows, release, staged, text_hash_of, texts_of
from bitpyramid.llm.components import LINKS_IN_TASK, components, union_find

SEED = 42
#: A block's fingerprints are compared with each other up to this many; beyond it they meet over midpoints.
COMPARE_UP_TO = 16_384
#: Rows of a task's sorted blocks that are handled at once.
ROWS_AT_ONCE = 1 << 20
#: 64-bit words of the fingerprints of ``keep_one``, and the bits in which texts at similarity 0.8 or more may
#: differ: 39 on average (48 if they have 4 and 5 shingles), with a deviation of 6; unrelated texts differ in 128.
WIDE, NEAR = 4, 76
#: A fingerprint is dealt to a bucket for each of ``ROUTES`` choices of bits; in a bucket of over ``ALL_PAIRS``
#: those meet that also agree on one of ``BLOCKS`` further choices.
ROUTES, ROUTE_BITS, BLOCKS, BLOCK_BITS, ALL_PAIRS = 48, 8, 24, 10, 1000
#: Fingerprints that a task deals at once.
DEALT_AT_ONCE = 20_000
#: Links that a task joins before it hands them on, all in one row.
LINKS_IN_ROW = 200_000
#: Texts of one group of candidates that a task compares with each other.
TEXTS_IN_TASK = 500


def shingle_hashes(text: str, words_in_shingle: int) -> Iterator[np.ndarray]:
    """The hashes of a text's shingles, some at once; a text of fewer words is its own shingle, one without words has none."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return
    joined, ends = b" ".join(words), np.cumsum([len(w) + 1 for w in words])
    k = min(words_in_shingle, len(words))
    first, last = [0, *ends[: len(words) - k].tolist()], (ends[k - 1 :] - 1).tolist()
    digest = xxhash.xxh64_intdigest
    for at in range(0, len(first), 65536):
        yield np.array([digest(joined[s:e], SEED) for s, e in zip(first[at : at + 65536], last[at : at + 65536], strict=True)], "<u8")


def fingerprint(text: str, words_in_shingle: int = 4) -> int:
    """64 bits, each the majority of that bit over all shingles' hashes; 0 if there is no word."""
    votes, n = np.zeros(64, np.int64), 0
    for h in shingle_hashes(text, words_in_shingle):
        votes += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        n += len(h)
    return int(np.packbits(votes * 2 > n, bitorder="little").view("<u8")[0])


def shingle_set(text: str, words_in_shingle: int) -> np.ndarray:
    """The different hashes of a text's shingles, in rising order."""
    return np.unique(np.concatenate([np.empty(0, "<u8"), *shingle_hashes(text, words_in_shingle)]))


def fingerprints(docs: DataFrame, words_in_shingle: int = 4) -> DataFrame:
    """``doc_id, text_hash, fp`` (the fingerprint as a signed long) of every row; null texts are empty."""

    def work(rows: dict) -> dict:
        found = np.array([fingerprint(t, words_in_shingle) for t in texts_of(rows["text"])], np.uint64)
        return {"doc_id": rows["doc_id"], "text_hash": rows["text_hash"], "fp": pa.array(found.view(np.int64))}

    return map_rows(docs.select("doc_id", text_hash_of("text").alias("text_hash"), "text"), lambda: work, "doc_id long, text_hash long, fp long")


def block_keys(fp: str, distance: int):
    """Two fingerprints within ``distance`` bits agree on two of ``distance + 2`` blocks: one key per choice of two."""
    n = distance + 2
    cuts = [64 * i // n for i in range(n + 1)]
    masks = [((1 << b) - (1 << a)) for a, b in zip(cuts, cuts[1:], strict=False)]
    signed = [m - (1 << 64) if m >> 63 else m for m in (masks[i] | masks[j] for i, j in combinations(range(n), 2))]
    return F.array(*[F.xxhash64(F.lit(k), F.col(fp).bitwiseAND(F.lit(m).cast("long"))) for k, m in enumerate(signed)])


def _links_in_blocks(key: np.ndarray, fp: np.ndarray, distance: int, compare_up_to: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Links of whole blocks, sorted by key: (fp, fp) pairs; (fp, itself) for the members of blocks too large to compare."""
    starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    size = np.diff(np.r_[starts, len(key)])
    small = np.repeat(size <= 64, size)
    at = np.flatnonzero(small)
    for lag in range(1, int(size[size <= 64].max(initial=1))):
        at = at[at + lag < len(key)]
        at = at[key[at] == key[at + lag]]
        near = at[np.bitwise_count(fp[at] ^ fp[at + lag]) <= distance]
        if len(near):
            yield fp[near], fp[near + lag]
    for s, n in zip(starts[size > 64], size[size > 64], strict=True):
        own = fp[s : s + n]
        if n > compare_up_to:
            yield own, own
            continue
        label, seen = np.arange(n), []
        for i in range(n):
            near = np.flatnonzero(np.bitwise_count(own[i:] ^ own[i]) <= distance) + i
            if (label[near] != label[i]).any():
                joined = np.unique(label[near])
                label[np.isin(label, joined)] = joined[0]
        for root in np.unique(label):
            seen.append((np.flatnonzero(label == root), root))
        for members, root in seen:
            others = members[members != root]
            if len(others):
                yield own[others], np.full(len(others), own[root])


def _block_links(distance: int, compare_up_to: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        rows, large = 0, None  # large: the key of a block that is too large to compare, whose members go on as they come

        def links(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(np.minimum(a.view(np.int64), b.view(np.int64))), pa.array(np.maximum(a.view(np.int64), b.view(np.int64)))], names=["a", "b"])

        def take(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, rows, large
            if not held:
                return
            both = np.concatenate(held, axis=1)
            end = both.shape[1] if last else int(np.searchsorted(both[0], both[0, -1]))
            held, rows = ([both[:, end:]] if end < both.shape[1] else []), both.shape[1] - end
            for a, b in _links_in_blocks(both[0, :end], both[1, :end].view(np.uint64), distance, compare_up_to) if end else ():
                yield links(a, b)
            if rows > compare_up_to:
                large, (own,) = both[0, -1], held
                held, rows = [], 0
                yield links(own[1], own[1])

        more = ROWS_AT_ONCE
        for batch in batches:
            if not batch.num_rows:
                continue
            own = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)])
            if large is not None:
                n = int(np.searchsorted(own[0], large, side="right"))
                yield links(own[1, :n], own[1, :n])
                own = own[:, n:]
                if not own.shape[1]:
                    continue
                large = None
            held.append(own)
            rows += own.shape[1]
            if rows >= more:
                yield from take(False)
                more = max(ROWS_AT_ONCE, 2 * rows)
        yield from take(True)

    return run


def _midpoints(distance: int):
    """Every point within half the distance of a fingerprint: two that are within it share one."""
    flips = np.array([0] + [sum(1 << b for b in c) for k in range(1, (distance + 1) // 2 + 1) for c in combinations(range(64), k)], np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for fp in batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64):
                yield pa.RecordBatch.from_arrays([pa.array((fp ^ flips).view(np.int64)), pa.array(np.full(len(flips), fp).view(np.int64))], names=["m", "fp"])

    return run


def near_links(fps: DataFrame, distance: int = 4, compare_up_to: int = COMPARE_UP_TO) -> DataFrame:
    """``a, b``: links that join the same components as all pairs of ``fps.fp`` within ``distance`` bits do.

    Blocks of up to ``compare_up_to`` fingerprints are compared within a task, and give a spanning forest
    rather than all pairs. Members of larger blocks are linked over midpoints, in time proportional to
    their number; for an odd distance, which has no middle, blocks of any size are compared.
    """
    if distance % 2:
        compare_up_to = 1 << 62
    blocks = fps.select("fp").distinct().select(F.explode(block_keys("fp", distance)).alias("key"), "fp")
    blocks = blocks.repartition("key").sortWithinPartitions("key", "fp")
    found = staged(blocks.mapInArrow(_block_links(distance, compare_up_to), "a long, b long").distinct(), "links")
    large = found.where("a = b").select(F.col("a").alias("fp")).distinct()
    if large.head(1):
        meet = large.repartition("fp").mapInArrow(_midpoints(distance), "m long, fp long")
        least = meet.groupBy("m").agg(F.min("fp").alias("a"), F.max("fp").alias("z"), F.count("*").alias("n")).where("n > 1")
        over = meet.join(least.select("m", "a"), "m").where("fp != a").select("a", F.col("fp").alias("b")).distinct()
        return found.where("a != b").union(over)
    return found.where("a != b")


def _grouped(docs: DataFrame, words_in_shingle: int, distance: int) -> tuple[DataFrame, DataFrame]:
    """Rows with their fingerprints; and per fingerprint ``fp, least`` (id) and ``root`` (a fingerprint that names the component)."""
    marked = staged(fingerprints(docs, words_in_shingle), "fingerprints")
    least = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    joined = components(near_links(least.select("fp"), distance))
    return marked, least.join(joined, least.fp == joined.node, "left").select("fp", "least", F.coalesce("component", "fp").alias("root"))


def near_duplicates(docs: DataFrame, words_in_shingle: int = 4, distance: int = 4) -> DataFrame:
    """``doc_id, fp, component_id`` of every row of ``docs``; rows link at ``distance`` or fewer differing bits.

    A text without words has fingerprint 0 and links like any other; null texts are empty. ``component_id``
    is the smallest id in the component (null ids are ignored). Equal rows stay equal rows.
    """
    marked, of_fp = _grouped(docs, words_in_shingle, distance)
    top = of_fp.groupBy("root").agg(F.min("least").alias("component_id"))
    named = of_fp.join(top, "root").select("fp", "component_id")
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


def wide_fingerprint(hashes: np.ndarray) -> np.ndarray:
    """``WIDE`` words of majority bits over a set's hashes; the first is a fingerprint like ``fingerprint``'s, of the set."""
    h = np.stack([hashes] + [linededup._mixed(hashes + np.uint64(k)) for k in range(1, WIDE)], axis=1)
    votes = np.zeros(64 * WIDE, np.int64)
    for at in range(0, len(h), 4096):
        votes += np.unpackbits(h[at : at + 4096].view(np.uint8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint16)
    return np.packbits(votes * 2 > len(h), bitorder="little").view("<u8")


def _shingled(docs: DataFrame, words_in_shingle: int, own_hash: str, apart) -> DataFrame:  # noqa: ANN001
    """``doc_id, text_hash, line, fp`` of every row: ``line`` names the set of the text's shingles; without words ``fp`` is null.

    Rows that differ in ``apart`` (a long column) share no names, and their fingerprints are unlike.
    """

    def work(rows: dict) -> dict:
        sets = [shingle_set(t, words_in_shingle) for t in texts_of(rows["text"])]
        salt = rows["apart"].to_numpy().view(np.uint64)
        line = np.array([xxhash.xxh3_64_intdigest(x.tobytes(), k) for x, k in zip(sets, salt.tolist(), strict=True)], np.uint64).view(np.int64)
        masks = {k: linededup._mixed(np.uint64(k) * np.arange(1, WIDE + 1, dtype=np.uint64)) for k in set(salt.tolist())}
        fp = [(wide_fingerprint(x) ^ masks[k]).tobytes() if len(x) else None for x, k in zip(sets, salt.tolist(), strict=True)]
        return {"doc_id": rows["doc_id"], "text_hash": rows["text_hash"], "line": line, "fp": fp}

    return map_rows(docs.select("doc_id", F.col(own_hash).alias("text_hash"), apart.alias("apart"), "text"), lambda: work, "doc_id long, text_hash long, line long, fp binary")


def _choices(seed: int, n: int, bits: int) -> np.ndarray:
    """``n`` choices of ``bits`` different places in a wide fingerprint."""
    r = np.random.default_rng(seed)
    return np.stack([r.permutation(64 * WIDE)[:bits] for _ in range(n)])


def _keys(fp: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Per choice of places (row) the bits of each fingerprint there, as a number."""
    bits = np.unpackbits(fp.view(np.uint8).reshape(len(fp), -1), axis=1, bitorder="little")
    return np.stack([bits[:, p].astype(np.int32) @ (1 << np.arange(len(p), dtype=np.int32)) for p in places])


def _routed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``bucket, lines, fps`` from ``line, fp``: each fingerprint once a route, those of one bucket together."""
    places = _choices(1, ROUTES, ROUTE_BITS)
    for whole in batches:
        for at in range(0, whole.num_rows, DEALT_AT_ONCE):
            batch = whole.slice(at, DEALT_AT_ONCE)
            line = batch.column(0).to_numpy()
            fp = np.frombuffer(b"".join(batch.column(1).to_pylist()), "<u8").reshape(-1, WIDE)
            bucket = (_keys(fp, places) + (np.arange(ROUTES, dtype=np.int32) << ROUTE_BITS)[:, None]).ravel()
            order = np.argsort(bucket, kind="stable")
            names, starts = np.unique(bucket[order], return_index=True)
            of = [x % len(line) for x in np.split(order, starts[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array([line[x].tobytes() for x in of], pa.binary()), pa.array([fp[x].tobytes() for x in of], pa.binary())], names=["bucket", "lines", "fps"])


def near_labels(fp: np.ndarray, route: int = 0, all_pairs: int = ALL_PAIRS) -> np.ndarray:
    """A label per wide fingerprint, equal for those that steps of at most ``NEAR`` bits join (of over ``all_pairs``: between those that share a block)."""
    label, words = np.arange(len(fp)), np.ascontiguousarray(fp.T)

    def join(i: np.ndarray, j: np.ndarray) -> None:
        nodes, least = union_find(label[i], label[j])
        to = np.arange(len(fp))
        to[nodes] = least
        label[:] = to[label]

    def near(i: np.ndarray, j: np.ndarray) -> np.ndarray:
        return sum(np.bitwise_count(w[i] ^ w[j]).astype(np.uint16) for w in words) <= NEAR

    if len(fp) <= all_pairs:
        links = []
        for at in range(0, len(fp), 256):  # each pair once
            differ = sum(np.bitwise_count(w[at : at + 256, None] ^ w[None, at:]).astype(np.uint16) for w in words)
            i, j = np.divmod(np.flatnonzero(differ <= NEAR), len(fp) - at)
            links.append(np.stack([i, j])[:, i < j] + at)
        i, j = np.concatenate(links, axis=1) if links else np.empty((2, 0), np.int64)
        if len(i):
            join(i, j)
        return label
    for key in _keys(fp, _choices(2 + route, BLOCKS, BLOCK_BITS)):  # other blocks in each route
        order = np.argsort(key, kind="stable")
        k = key[order]
        starts = np.flatnonzero(np.r_[True, k[1:] != k[:-1]])
        size = np.diff(np.r_[starts, len(k)])
        at = np.flatnonzero(np.repeat(size <= 64, size))
        for lag in range(1, int(size[size <= 64].max(initial=1))):
            at = at[at + lag < len(k)]
            at = at[k[at] == k[at + lag]]
            i, j = order[at], order[at + lag]
            new = label[i] != label[j]
            new[new] = near(i[new], j[new])
            if new.any():
                join(i[new], j[new])
        for s, n in zip(starts[size > 64].tolist(), size[size > 64].tolist(), strict=True):
            own = order[s : s + n]
            names, count = np.unique(label[own], return_counts=True)
            for i in own[label[own] != names[count.argmax()]]:  # pairs of one label need no look
                other = own[label[own] != label[i]]
                other = other[near(other, i)]
                if len(other):
                    label[np.isin(label, label[other])] = label[i]
    return label


def _near_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``bucket, pivot, line`` from rows ``bucket, lines, fps`` sorted by bucket: the pivot is the least line that steps of few bits join a line with in a bucket."""
    held: list[tuple[bytes, bytes]] = []

    def out(bucket: int) -> pa.RecordBatch:
        line = np.frombuffer(b"".join([x for x, _ in held]), np.int64)
        fp = np.frombuffer(b"".join([x for _, x in held]), "<u8").reshape(-1, WIDE)
        order = np.argsort(line)
        line, label = line[order], near_labels(fp[order], bucket >> ROUTE_BITS)
        _, first, of = np.unique(label, return_index=True, return_inverse=True)
        pivot = line[first][of]
        other = pivot != line
        return pa.RecordBatch.from_arrays([pa.array(np.full(other.sum(), bucket, np.int32)), pa.array(pivot[other]), pa.array(line[other])], names=["bucket", "pivot", "line"])

    last = None
    for batch in batches:
        for bucket, lines, fps in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if held and bucket != last:
                yield out(last)
                held.clear()
            held.append((lines, fps))
            last = bucket
    if held:
        yield out(last)
    held.clear()
    release()


def _forests(links: Iterator[np.ndarray], at_once: int) -> Iterator[np.ndarray]:
    """Links (two rows of lines) that join what the given ones do, a forest of every ``at_once`` of them."""
    held: list[np.ndarray] = []
    n = 0

    def forest() -> np.ndarray:
        nodes, least = union_find(*np.concatenate(held, axis=1))
        off = nodes != least
        return np.stack([least[off], nodes[off]])

    for own in links:
        held.append(own)
        n += own.shape[1]
        if n > at_once:
            held = [forest()]
            n = held[0].shape[1]
            if n > at_once // 2:
                yield held.pop()
                n = 0
    if n:
        yield forest()


def _near_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``links, n`` from rows ``bucket, lines, fps`` sorted by bucket: the forest of all buckets of a task, many links to a row."""
    found = (np.stack([b.column(i).to_numpy() for i in (1, 2)]) for b in _near_groups(batches) if b.num_rows)
    for own in _forests(found, LINKS_IN_ROW):
        yield pa.RecordBatch.from_arrays([pa.array([own.tobytes()], pa.binary()), pa.array([own.shape[1]], pa.int64())], names=["links", "n"])


def _joined_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``u, v`` from rows ``links``: a forest of a task's links."""
    found = (np.frombuffer(x, np.int64).reshape(2, -1) for b in batches for x in b.column(0).to_pylist())
    for own in _forests(found, LINKS_IN_TASK):
        yield pa.RecordBatch.from_arrays([pa.array(own[1]), pa.array(own[0])], names=["u", "v"])


def near_groups(fps: DataFrame) -> DataFrame:
    """``band, pivot, line`` of ``line, fp`` (wide fingerprints): candidates, once each; the pivot is the least line of a band.

    A band is what steps of few bits join over all buckets. A fingerprint is in ``ROUTES`` buckets, and near copies meet in
    many of them, so tasks join the links of their buckets before any leaves them.
    """
    dealt = fps.mapInArrow(_routed, "bucket int, lines binary, fps binary").repartition("bucket").sortWithinPartitions("bucket")
    links = staged(dealt.mapInArrow(_near_links, "links binary, n long"), "near")
    tasks = (links.agg(F.sum("n")).first()[0] or 0) // LINKS_IN_TASK + 1
    joined = components(links.select("links").coalesce(tasks).mapInArrow(_joined_links, "u long, v long"))
    return staged(joined.where("node != component").select(F.col("component").alias("band"), F.col("component").alias("pivot"), F.col("node").alias("line")), "groups")


def keep_one(docs: DataFrame, words_in_shingle: int = 5, similarity: float = 0.8, within: str | None = None) -> DataFrame:
    """One row of ``docs`` for each component of near copies: that of the smallest id (null last), then text hash.

    Rows link if the sets of their shingles have a Jaccard similarity of ``similarity`` or more and, where a column
    ``within`` is named, they agree in it; texts without words are near copies of each other, and null texts are
    empty. Rows that equal each other in id and text (and ``within``) are one row. All columns stay.
    """
    own_hash = free_names(docs, "hash")[0]
    apart = F.xxhash64(F.col(f"`{within}`").cast("string")) if within else F.lit(0).cast("long")
    keyed = docs.withColumn(own_hash, F.xxhash64(F.coalesce("text", F.lit("")), apart) if within else text_hash_of("text"))
    marked = staged(_shingled(keyed, words_in_shingle, own_hash, apart), "shingled")
    own = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id").alias("id"), F.col("text_hash").alias("hash"))
    firsts = staged(marked.groupBy("line").agg(F.min(own).alias("first"), F.first("fp").alias("fp")), "firsts")
    groups = near_groups(firsts.where("fp is not null").select("line", "fp"))
    drop_shuffles(docs.sparkSession)

    def sets_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        sets = [shingle_set(t, words_in_shingle) for t in texts]
        size = np.array([len(x) for x in sets])
        return np.concatenate(sets), np.cumsum(size) - size

    # Sieves tell which texts may be asked for or may go, so few others travel.
    wanted = firsts.join(groups.select("line").union(groups.select("pivot")).distinct(), "line", "left_semi")
    wanted = staged(wanted.select(F.col("first.hash").alias("line"), F.col("line").alias("name")), "wanted")
    asked = linededup.sifted(keyed.select(F.col(own_hash).alias("line"), "text"), "line", linededup.sieve_of(wanted), once=True)
    texts = staged(asked.join(wanted.hint("merge"), "line").select(F.col("name").alias("line"), "text").dropDuplicates(["line"]), "texts")
    joined = linededup.linked(groups, texts, similarity, sets_of, TEXTS_IN_TASK)

    rooted = firsts.join(joined, firsts.line == joined.node, "left").select("line", "first", F.coalesce("component", "line").alias("root"))
    kept = rooted.groupBy("root").agg(F.min("first").alias("kept"))
    named = marked.select("line", "doc_id", "text_hash").join(rooted.select("line", "root"), "line").join(kept, "root")
    stays = F.col("doc_id").eqNullSafe(F.col("kept.id")) & (F.col("text_hash") == F.col("kept.hash"))
    goes = named.where(~stays).select("doc_id", F.col("text_hash").alias(own_hash)).distinct()
    twice = marked.groupBy("doc_id", F.col("text_hash").alias(own_hash)).count().where("count > 1")
    odd = staged(goes.withColumn("goes", F.lit(True)).unionByName(twice.select("doc_id", own_hash, F.lit(False).alias("goes"))), "odd")
    sieve = linededup.sieve_of(odd.select(F.col(own_hash).alias("line")).distinct())
    if sieve is None:
        sieve = np.full(1, -1)
    maybe, o = linededup.sifted(keyed, own_hash, sieve).alias("d"), odd.where("goes").alias("o")
    maybe = maybe.join(o.hint("merge"), F.col("d.doc_id").eqNullSafe(F.col("o.doc_id")) & (F.col(f"d.`{own_hash}`") == F.col(f"o.`{own_hash}`")), "left_anti")
    left = linededup.sifted(keyed, own_hash, sieve, inside=False).union(maybe.dropDuplicates(["doc_id", own_hash]))
    return left.select(*[F.col(f"`{c}`") for c in docs.columns])
