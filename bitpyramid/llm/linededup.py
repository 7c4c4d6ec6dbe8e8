"""Fuzzy deduplication of lines: MinHash over character shingles, bands, exact Jaccard, components.

A line is what stands between line feeds, without white space at its ends; blank lines take no part.
Equal lines are one line from the start. Lines are alike if their sets of character shingles (a shorter
line is its own shingle) have a Jaccard similarity of ``similarity`` or more. The first line of a
component, by document id (null last), then text hash, then line number, stays.
"""

from __future__ import annotations

from collections.abc import Callable, Collection, Iterable, Iterator, Sequence
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import drop_shuffles, free_names, map_rows, parts_of, release, staged, text_hash_of, texts_of
from bitpyramid.llm.components import components, union_find

SHINGLE = 5
#: Lines at similarity 0.8 share a band with probability 0.996. Unrelated long lines of one language have about
#: 0.1, which four rows in a band would let through too often: such candidates grow with the square of the table.
BANDS, ROWS = 18, 6
#: Characters of lines whose signatures are computed at once.
CHARS_AT_ONCE = 1 << 16
#: Lines of one group that a task compares with each other.
GROUP_IN_TASK = 4000
#: Lines of a group up to which pairs are compared one by one rather than by a matrix of common shingles.
PAIR_BY_PAIR = 48
#: Pairs of band and line that a task deals out at once, and that a bucket holds on average.
PAIRS_AT_ONCE, PAIRS_IN_BUCKET = 2_000_000, 1_000_000
#: Lines of one band in a task from which it sends one of them in the others' place.
CROWD = 8
#: Bits of the sieve for texts of wanted lines: 16 MB, which every task reads.
SIEVE_BITS = 1 << 27
_EMPTY = np.uint32(0xFFFFFFFF)
_FILL = "\x1c"
_POWERS = np.array([pow(0x9E3779B97F4A7C15, k, 1 << 64) for k in range(SHINGLE)], np.uint64)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def shingle_hashes(lines: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all lines' shingles one after the other, and where each line's begin."""
    # What fills a short line up is white space, which no line ends with.
    codes = np.frombuffer("".join([x if len(x) >= SHINGLE else x.ljust(SHINGLE, _FILL) for x in lines]).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    size = np.maximum(np.array([len(x) for x in lines]), SHINGLE)
    h = np.zeros(len(codes) - SHINGLE + 1, np.uint64)
    for k in range(SHINGLE):
        h += codes[k : k + len(h)] * _POWERS[k]
    ends = np.cumsum(size)
    whole = np.ones(len(codes), bool)
    whole[(ends[:, None] - np.arange(1, SHINGLE)).ravel()] = False
    count = size - SHINGLE + 1
    return _mixed(h[whole[: len(h)]]), np.cumsum(count) - count


def slices(sizes: Sequence[int], at_once: int) -> Iterator[slice]:
    """Neighbours whose sizes add up to ``at_once`` at most, or a single larger one."""
    at = 0
    while at < len(sizes):
        to, held = at + 1, sizes[at]
        while to < len(sizes) and held + sizes[to] <= at_once:
            held, to = held + sizes[to], to + 1
        yield slice(at, to)
        at = to


def band_keys(lines: list[str]) -> np.ndarray:
    """For each line ``BANDS`` 64-bit keys; alike lines probably share one."""
    keys = np.empty((len(lines), BANDS), np.uint64)
    for s in slices([max(SHINGLE, len(x)) for x in lines], CHARS_AT_ONCE):
        keys[s] = signature_keys(*shingle_hashes(lines[s]), BANDS, ROWS)
    return keys


@lru_cache(maxsize=8)
def _elsewhere(bins: int) -> np.ndarray:
    """For each bin (column) the other bins in an order of its own, which it looks into while it is empty."""
    r = np.random.default_rng(bins)
    return np.stack([r.permutation(bins) for _ in range(bins)], axis=1)


def sketches(h: np.ndarray, begin: np.ndarray, bins: int) -> np.ndarray:
    """One-permutation MinHash: the least hash in each of ``bins`` bins, a row per line, from the hashes of its shingles.

    A bin that no shingle falls into takes the value of the first bin of its own order that isn't empty, so
    bins of two lines agree with the probability of their similarity, as minima of so many functions do.
    """
    owner = np.repeat(np.arange(len(begin)) * bins, np.diff(np.r_[begin, len(h)]))
    least = np.full(len(begin) * bins, _EMPTY, np.uint32)
    own = ((h >> np.uint64(40)) * np.uint64(bins) >> np.uint64(24)).astype(np.int64)
    np.minimum.at(least, owner + own, np.minimum(h.astype(np.uint32), _EMPTY - np.uint32(1)))
    filled = least != _EMPTY
    todo = np.flatnonzero(~filled)
    for other in _elsewhere(bins):
        if not len(todo):
            break
        column = todo % bins
        source = todo - column + other[column]
        found = filled[source]
        least[todo[found]] = least[source[found]]
        todo = todo[~found]
    return least.reshape(-1, bins)


def signature_keys(h: np.ndarray, begin: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """A key per line and band from the hashes of each line's shingles (one at least)."""
    sketch = sketches(h, begin, bands * rows).reshape(-1, bands, rows).astype(np.uint64)
    key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), sketch.shape[:2])
    for k in range(rows):
        key = _mixed(key * np.uint64(0x9E3779B97F4A7C15) + sketch[:, :, k])
    return key


def line_hashes(lines: Iterable[str]) -> np.ndarray:
    """Two 64-bit hashes of each line, as a row of signed numbers."""
    return np.frombuffer(b"".join([xxhash.xxh3_128_digest(x.encode("utf-8", "surrogatepass")) for x in lines]), np.int64).reshape(-1, 2)


def lines_of(docs: DataFrame) -> DataFrame:
    """``doc_id, doc_hash, line_no, h1, h2, n_chars`` of every line that isn't blank; two hashes name its text."""

    def work(rows: dict) -> dict:
        texts, kept, number, size = texts_of(rows["text"]), [], [], []
        for text in texts:
            lines = [x.strip() for x in text.split("\n")]
            at = [i for i, x in enumerate(lines) if x]
            kept += [lines[i] for i in at]
            number += at
            size.append(len(at))
        of = pa.array(np.repeat(np.arange(len(texts)), size))
        h = line_hashes(kept)
        return {"doc_id": rows["doc_id"].take(of), "doc_hash": pa.array([text_hash(t) for t in texts], pa.int64()).take(of), "line_no": number, "h1": h[:, 0], "h2": h[:, 1], "n_chars": [len(x) for x in kept]}

    return map_rows(docs.select("doc_id", "text"), lambda: work, "doc_id long, doc_hash long, line_no int, h1 long, h2 long, n_chars int")


def _different_lines(batches: Iterator[pa.RecordBatch]) -> Iterator[list[str]]:
    """From batches of a column ``text``: lines that aren't blank; equal lines that are read together come once."""
    for whole in batches:
        for batch in parts_of(whole, ("text",)):
            yield list(dict.fromkeys(line for text in texts_of(batch.column(0)) for x in text.split("\n") if (line := x.strip())))


def _keyed_lines(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Hashes of lines and their band keys."""
    for lines in _different_lines(batches):
        yield line_hashes(lines)[:, 0], band_keys(lines)


def text_hash(text: str) -> int:
    """What ``F.xxhash64`` gives for the text, as a signed number."""
    return int(np.uint64(xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass"), 42)).view(np.int64))


def shingles(line: str) -> frozenset[str]:
    return frozenset([line[i : i + SHINGLE] for i in range(max(1, len(line) - SHINGLE + 1))])


def jaccard(a: Collection, b: Collection) -> float:
    common = len(a & b)
    return common / (len(a) + len(b) - common)


def sets_of(texts: list[str], hashes: Callable) -> list[np.ndarray]:
    """Each text's different shingle hashes in rising order."""
    h, begin = hashes(texts)
    ends = [*begin[1:].tolist(), len(h)]
    for s, e in zip(begin.tolist(), ends, strict=True):
        h[s:e].sort()
    keep = np.r_[True, h[1:] != h[:-1]]
    keep[begin] = True
    return np.split(h[keep], np.cumsum(np.add.reduceat(keep, begin, dtype=np.int64))[:-1])


def alike(x: np.ndarray, y: np.ndarray, similarity: float) -> bool:
    """Whether the exact Jaccard similarity of two sorted sets reaches the threshold; sizes alone may rule it out."""
    if len(x) > len(y):
        x, y = y, x
    if len(x) < similarity * len(y):
        return False
    both = np.concatenate((x, y))
    both.sort()
    common = int(np.count_nonzero(both[1:] == both[:-1]))
    return common / (len(x) + len(y) - common) >= similarity


def _alike(pairs: DataFrame, texts: DataFrame, similarity: float, hashes: Callable) -> DataFrame:
    """The pairs (a, b) whose lines' exact similarity reaches the threshold."""

    def work(rows: dict) -> dict:
        a, b, a_text, b_text = (rows[n].to_pylist() for n in ("a", "b", "a_text", "b_text"))
        yes = np.zeros(len(a), bool)
        for s in slices([len(x) + len(y) for x, y in zip(a_text, b_text, strict=True)], 16 * CHARS_AT_ONCE):
            own = dict(zip(a[s], a_text[s], strict=True)) | dict(zip(b[s], b_text[s], strict=True))
            known = dict(zip(own, sets_of(list(own.values()), hashes), strict=True))
            yes[s] = [alike(known[i], known[j], similarity) for i, j in zip(a[s], b[s], strict=True)]
        return {n: rows[n].filter(pa.array(yes)) for n in ("a", "b")}

    both = pairs.join(texts.select(F.col("line").alias("b"), F.col("text").alias("b_text")), "b").join(texts.select(F.col("line").alias("a"), F.col("text").alias("a_text")), "a")
    return map_rows(both.select("a", "b", "a_text", "b_text"), lambda: work, "a long, b long", sized=("a_text", "b_text"))


def joined_within(lines: np.ndarray, roots: np.ndarray, odd: np.ndarray, sets: list[np.ndarray], similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """Links of the ``odd`` lines with lines of other components, exact; one link a line at most is given."""
    label = np.unique(roots, return_inverse=True)[1]
    if len(lines) <= PAIR_BY_PAIR:
        links = []
        for i in np.flatnonzero(odd).tolist():
            for j in np.flatnonzero(label != label[i]).tolist():
                if label[i] != label[j] and alike(sets[i], sets[j], similarity):
                    label[label == label[j]] = label[i]
                    links.append((i, j))
        i, j = np.array(links or np.empty((0, 2)), np.int64).T
    else:
        i, j = _by_matrix(np.flatnonzero(odd), label, sets, similarity)
    nodes, least = union_find(i, j)
    off = nodes != least
    return lines[nodes[off]], lines[least[off]]


def _by_matrix(odd: np.ndarray, label: np.ndarray, sets: list[np.ndarray], similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """All links of the odd lines, by counting common shingles."""
    size = np.array([len(x) for x in sets])
    owner = np.repeat(np.arange(len(sets)), size)
    _, column, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = times[column] > 1
    owner, (kept, column) = owner[shared], np.unique(column[shared], return_inverse=True)
    step, links = 4096, []
    for at in range(0, len(odd), 1024):
        rows = odd[at : at + 1024]
        common = np.zeros((len(rows), len(sets)), np.float32)
        for c in range(0, len(kept), step):
            here = (column >= c) & (column < c + step)
            m = np.zeros((len(sets), min(step, len(kept) - c)), np.float32)
            m[owner[here], column[here] - c] = 1
            common += m[rows] @ m.T
        near = common >= similarity * (size[rows, None] + size[None, :] - common) - 1e-4
        i, j = np.nonzero(near & (label[rows, None] != label[None, :]))
        both = common[i, j].astype(np.int64)
        exact = both / (size[rows[i]] + size[j] - both) >= similarity
        links.append((rows[i[exact]], j[exact]))
    return tuple(np.concatenate(x) for x in zip(*links, strict=True)) if links else (np.empty(0, np.int64),) * 2


def _joined_in_groups(batches: Iterator[pa.RecordBatch], similarity: float, hashes: Callable) -> Iterator[pa.RecordBatch]:
    """Rows ``band, i, j, line, root, odd, text``, sorted by the first three, group by group."""
    held: list[tuple] = []

    def out() -> pa.RecordBatch:
        _, _, _, lines, roots, odd, texts = zip(*held, strict=True)
        sets = [x for s in slices([len(t) for t in texts], 16 * CHARS_AT_ONCE) for x in sets_of(list(texts[s]), hashes)]
        a, b = joined_within(np.array(lines), np.array(roots), np.array(odd), sets, similarity)
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if held and held[-1][:3] != row[:3]:
                yield out()
                held.clear()
            held.append(row)
    if held:
        yield out()


def line_classes(docs: DataFrame, similarity: float = 0.8) -> DataFrame:
    """``doc_id, doc_hash, line_no, n_chars, class_doc_id, class_line_no, kept`` of every line that isn't blank.

    The class is named by its first line, the only one kept (in rows that equal each other in id and text,
    the same line is kept in each). Candidates share a band; each is linked by exact similarity with its
    band's first line or, where that leaves members of a band in different components, with members of
    the others, so no link that joins components is lost. Null texts are empty.
    """
    lines = staged(lines_of(docs), "lines")
    place = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "doc_hash", "line_no")
    firsts = staged(lines.groupBy(F.col("h1").alias("line"), "h2").agg(F.min(place).alias("first")), "firsts")
    groups = banded(docs.select("text"), _keyed_lines, lines.count())
    drop_shuffles(docs.sparkSession)

    wanted = groups.select("line").union(groups.select("pivot")).distinct()
    texts = staged(_texts(docs, staged(wanted, "wanted")), "texts")
    joined = linked(groups, texts, similarity)

    # Most lines are alike to no other and are their own class; only the others learn its name.
    rooted = firsts.join(joined, firsts.line == joined.node).select("line", "h2", "first", "component")
    named = rooted.groupBy("component").agg(F.min("first").alias("class"))
    moved = rooted.join(named, "component").select(F.col("line").alias("h1"), "h2", "class")
    # One row a line on the sides that are held in memory, so no line is too common for them.
    at = lines.join(firsts.withColumnRenamed("line", "h1").hint("shuffle_hash"), ["h1", "h2"]).join(moved.hint("shuffle_hash"), ["h1", "h2"], "left").withColumn("class", F.coalesce("class", "first"))
    return at.select("doc_id", "doc_hash", "line_no", "n_chars", F.col("class.doc_id").alias("class_doc_id"), F.col("class.line_no").alias("class_line_no"), place.eqNullSafe(F.col("class")).alias("kept"))


def banded(table: DataFrame, keyed: Callable, n_lines: int) -> DataFrame:
    """``band, pivot, line`` of each line that shares a band with a smaller one, the pivot; a band's rows make it one tree.

    ``keyed`` yields line hashes and their band keys from batches of ``table``. Pairs of band and line travel many
    to a row, in buckets of band keys, never in more rows than there are pairs; within a bucket 32 bits of the key
    tell bands apart, so that a few pairs meet by chance, and fail the exact check. Where a task has many lines of one
    band, it sends one of them and their rows as they are, so a band that most lines have is no burden on its bucket.
    """
    buckets = n_lines * BANDS // PAIRS_IN_BUCKET + 1
    sent = table.mapInArrow(lambda b: _dealt(keyed(b), buckets), "bucket int, pairs binary, rows binary")
    sent = sent.repartition("bucket").sortWithinPartitions("bucket")
    return staged(sent.mapInArrow(_grouped, "band long, pivot long, line long"), "groups")


def _runs(band: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sorted by band: band, line, where each band starts, and its least line."""
    at = np.argsort(band)
    band, line = band[at], line[at]
    starts = np.flatnonzero(np.r_[True, band[1:] != band[:-1]])
    return band, line, starts, np.minimum.reduceat(line, starts)


def _triples(band: np.ndarray, line: np.ndarray, starts: np.ndarray, least: np.ndarray) -> np.ndarray:
    """Rows ``band, pivot, line`` of the lines that aren't their band's least, each once."""
    pivot = np.repeat(least, np.diff(np.r_[starts, len(band)]))
    other = line != pivot
    rows = np.stack([band[other], pivot[other], line[other]])
    rows = rows[:, np.lexsort((rows[2], rows[0]))]
    return rows[:, np.r_[True, (rows[:, 1:] != rows[:, :-1]).any(axis=0)]] if rows.size else rows


def _dealt(keyed: Iterator[tuple[np.ndarray, np.ndarray]], buckets: int) -> Iterator[pa.RecordBatch]:
    held: list[tuple[np.ndarray, np.ndarray]] = []
    n = 0

    def out() -> pa.RecordBatch:
        band, line, starts, least = _runs(np.concatenate([k.ravel() for _, k in held]).view(np.int64), np.concatenate([np.repeat(x, k.shape[1]) for x, k in held]))
        size = np.diff(np.r_[starts, len(band)])
        crowd = np.repeat(size > CROWD, size)
        bucket = ((band.view(np.uint64) >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)
        named = bucket << 32 | band & 0xFFFFFFFF
        known = _triples(named[crowd], line[crowd], np.cumsum(size[size > CROWD]) - size[size > CROWD], least[size > CROWD]) if crowd.any() else np.empty((3, 0), np.int64)
        stay = ~crowd
        stay[starts[size > CROWD]] = True
        line[starts[size > CROWD]] = least[size > CROWD]
        band, line, bucket = band[stay], line[stay], bucket[stay]
        at = np.argsort(bucket, kind="stable")
        band, line = band[at], line[at]
        cut = np.searchsorted(bucket[at], np.arange(buckets + 1))
        full = np.flatnonzero(cut[1:] > cut[:-1]).tolist()
        low = band.astype(np.uint32)
        pairs = [low[cut[b] : cut[b + 1]].tobytes() + line[cut[b] : cut[b + 1]].tobytes() for b in full]
        rows = [b""] * len(full)
        if known.size:  # they go anywhere but are not all of one bucket
            full.append(int(known[1, 0] % buckets))
            pairs.append(b"")
            rows.append(known.tobytes())
        return pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array(pairs, pa.binary()), pa.array(rows, pa.binary())], names=["bucket", "pairs", "rows"])

    for lines, keys in keyed:
        if keys.size:
            held.append((lines, keys))
            n += keys.size
        if n >= PAIRS_AT_ONCE:
            yield out()
            held, n = [], 0
    if held:
        yield out()
    held.clear()
    release()


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of buckets in their order; a large one in parts, of which each band's least line is carried on."""
    held: list[np.ndarray] = []
    n, last = 0, None

    def batch_of(rows: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c) for c in rows], names=["band", "pivot", "line"])

    def take(carry: bool) -> Iterator[pa.RecordBatch]:
        nonlocal held, n
        runs = _runs(*np.concatenate(held, axis=1))
        if (rows := _triples(*runs)).size:
            yield batch_of(rows)
        held = [np.stack([runs[0][runs[2]], runs[3]])] if carry else []
        n = held[0].shape[1] if carry else 0

    for batch in batches:
        for bucket, pairs, rows in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if rows:
                yield batch_of(np.frombuffer(rows, np.int64).reshape(3, -1))
            if held and (bucket != last or n > 4 * PAIRS_IN_BUCKET):
                yield from take(bucket == last)
            last = bucket
            if pairs:
                m = len(pairs) // 12
                held.append(np.stack([np.frombuffer(pairs, np.uint32, m) | np.int64(bucket << 32), np.frombuffer(pairs, np.int64, m, 4 * m)]))
                n += m
    if held:
        yield from take(False)
    release()


def linked(groups: DataFrame, texts: DataFrame, similarity: float, hashes: Callable = shingle_hashes, in_task: int | None = None) -> DataFrame:
    """``node, component`` of the candidates in ``groups`` that exact similarity joins; ``hashes`` says of what sets."""
    pairs = groups.select(F.col("pivot").alias("a"), F.col("line").alias("b")).distinct()
    links = staged(_alike(pairs, texts, similarity, hashes), "links")
    joined = components(links)
    more = _between_components(groups, joined, texts, similarity, hashes, in_task or GROUP_IN_TASK)
    return joined if more is None else components(links.union(more))


def _between_components(groups: DataFrame, joined: DataFrame, texts: DataFrame, similarity: float, hashes: Callable, in_task: int) -> DataFrame | None:
    """Links between lines that share a band but aren't joined yet; None if there is no such band.

    A band's pivot has met all its lines. Lines outside the band's largest component are the odd ones; they meet
    all lines of the band but those of their own component. Bands of the same lines are compared once. A task
    compares up to ``in_task`` odd lines with as many others; larger groups are dealt to more tasks, so the
    work is the product of the odd ones and all.
    """
    many = groups.groupBy("band").agg(F.count("*").alias("n"), (F.min("pivot") != F.max("pivot")).alias("pivots")).where("n > 1").select("band", "pivots")
    own = groups.join(many, "band")
    members = own.select("band", F.explode(F.when(F.col("pivots"), F.array("line", "pivot")).otherwise(F.array("line"))).alias("line")).distinct()
    at = members.join(joined, F.col("line") == F.col("node"), "left").select("band", "line", F.coalesce("component", "line").alias("root"))
    apart = at.groupBy("band").agg(F.min("root").alias("least"), F.max("root").alias("most")).where("least != most").select("band")
    roots = staged(at.join(apart, "band", "left_semi"), "members")
    main = roots.groupBy("band", "root").agg(F.count("*").alias("n")).groupBy("band").agg(F.max(F.struct("n", "root")).alias("m")).select("band", F.col("m.root").alias("main"))
    at = roots.join(main, "band").select("band", "line", "root", (F.col("root") != F.col("main")).alias("odd"))
    split = at.groupBy("band").agg(F.count("*").alias("n"), F.sum(F.col("odd").cast("long")).alias("n_odd"), F.sum(F.xxhash64("line").cast("decimal(38,0)")).alias("lines"))
    once = split.groupBy("n", "n_odd", "lines").agg(F.min("band").alias("band")).select("band", "n", "n_odd")
    once = staged(once, "split")
    if not once.head(1):
        return None
    ways = [F.ceil(F.col(c) / in_task).cast("int") for c in ("n_odd", "n")]
    dealt = at.join(once, "band").withColumn("ways_i", ways[0]).withColumn("ways_j", ways[1])
    for k, c in ((3, "i"), (5, "j")):
        dealt = dealt.withColumn(f"own_{c}", F.pmod(F.xxhash64("line", F.lit(k)), F.col(f"ways_{c}")).cast("int")).withColumn(c, F.explode(F.sequence(F.lit(0), F.col(f"ways_{c}") - 1)))
    asks = F.col("odd") & (F.col("i") == F.col("own_i"))
    dealt = dealt.select("band", "i", "j", "line", "root", asks.alias("odd"), (F.col("j") == F.col("own_j")).alias("here")).where("odd or here").drop("here").join(texts, "line")
    dealt = dealt.select("band", "i", "j", "line", "root", "odd", "text").repartition("band", "i", "j").sortWithinPartitions("band", "i", "j", "line")
    return dealt.mapInArrow(lambda b: _joined_in_groups(b, similarity, hashes), "a long, b long")


def sieve_of(wanted: DataFrame) -> np.ndarray | None:
    """A bit per low end of a wanted line's hash, so that most others can be told without being sent; None if they are too many.

    At most ``SIEVE_BITS`` bits, however many lines there are.
    """
    n = wanted.count()
    if n > SIEVE_BITS // 4:
        return None
    bits = max(64, 1 << (8 * n).bit_length())
    place = F.col("line").bitwiseAND(F.lit(min(bits, SIEVE_BITS) - 1))
    words = wanted.groupBy(F.shiftright(place, 6).alias("word")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), place.bitwiseAND(F.lit(63)).cast("int"))).alias("bits"))
    sieve = np.zeros(min(bits, SIEVE_BITS) // 64, np.int64)
    got = words.toArrow()  # no more rows than the sieve has words
    sieve[got.column("word").to_numpy()] = got.column("bits").to_numpy()
    return sieve


def sifted(rows: DataFrame, key: str, sieve: np.ndarray | None, inside: bool = True, once: bool = False) -> DataFrame:
    """The rows whose ``key``, a hash, is in the sieve (all if there is none), or the others; ``once``: of equal keys read together one."""

    def work(columns: dict) -> dict:
        h = columns[key].to_numpy()
        there = np.ones(len(h), bool) if sieve is None else (sieve[(h & (64 * len(sieve) - 1)) >> 6] >> (h & 63) & 1).astype(bool)
        there = there if inside else ~there
        if once:
            first = np.zeros(len(h), bool)
            first[np.unique(h, return_index=True)[1]] = True
            there &= first
        return {n: c.filter(pa.array(there)) for n, c in columns.items()}

    return map_rows(rows, lambda: work, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema))


def _texts(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """``line, text`` of the wanted lines, found by their hash; texts of few others travel."""
    sieve = sieve_of(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lines in _different_lines(batches):
            h = line_hashes(lines)[:, 0]
            if sieve is not None:
                place = h & (64 * len(sieve) - 1)
                there = np.flatnonzero(sieve[place >> 6] >> (place & 63) & 1)
                h, lines = h[there], [lines[i] for i in there.tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(h), pa.array([x.encode("utf-8", "surrogatepass").decode("utf-8", "replace") for x in lines], pa.string())], names=["line", "text"])
        release()

    return docs.select("text").mapInArrow(run, "line long, text string").join(wanted, "line", "left_semi").dropDuplicates(["line"])


def drop_repeated_lines(docs: DataFrame, similarity: float = 0.8) -> DataFrame:
    """``docs`` without the lines that ``line_classes`` doesn't keep; ``n_chars``, where there is one, counts anew.

    A document all of whose lines went is left out: each of them stands elsewhere. Documents that had no
    line but blank ones, or a null text, stay as they are. Other columns are untouched.
    """
    classes = line_classes(docs, similarity)
    columns, (own, went) = docs.columns, free_names(docs, "hash", "gone")
    gone = classes.where(~F.col("kept")).groupBy("doc_id", "doc_hash").agg(F.sort_array(F.collect_set("line_no")).alias(went))

    def work(rows: dict) -> dict:
        text, keep = [], []
        for t, drop in zip(rows["text"].to_pylist(), rows[went].to_pylist(), strict=True):
            out = set(drop or ())
            stay = [x for i, x in enumerate(t.split("\n")) if i not in out] if out else []
            text.append("\n".join(stay) if out else t)
            keep.append(not out or any(x.strip() for x in stay))
        mask = pa.array(keep, pa.bool_())
        made = {n: rows[n].filter(mask) for n in columns} | {"text": pa.array(text, pa.string()).filter(mask)}
        if "n_chars" in columns:
            made["n_chars"] = [len(t) if g is not None else n for n, t, g, k in zip(rows["n_chars"].to_pylist(), text, rows[went].to_pylist(), keep, strict=True) if k]
        return made

    d, g = docs.withColumn(own, text_hash_of("text")).alias("d"), gone.alias("g")
    both = d.join(g, F.col("d.doc_id").eqNullSafe(F.col("g.doc_id")) & (F.col(f"d.`{own}`") == F.col("g.doc_hash")), "left")
    joined = both.select(*[F.col(f"d.`{c}`") for c in columns], F.col(f"g.`{went}`"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return map_rows(joined, lambda: work, schema)
