"""Similarity digests of documents from improbable features in chained Bloom filters.

Every window of ``WINDOW`` bytes has an entropy. How rare an entropy is, over all windows of all texts,
ranks the window; among some windows in a row the rarest (the first of equals) scores a point, and windows with
a quarter as many points or more are the features. There are ``NEIGHBOURS`` windows in a row, fewer in a short
text: an eighth of its windows, so the share of windows that are features falls gradually. Features go into Bloom filters of
``BITS`` bits, ``PER_FILTER`` features each, one filter after the other. Two digests compare by the bits
that filters share beyond chance, each filter of the shorter digest with its best partner.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import map_rows, texts_of

WINDOW, NEIGHBOURS = 16, 16
BITS, HASHES, PER_FILTER = 2048, 5, 160
#: Fixed point of c * log2(c), so that sums along a text are exact.
_UNIT = 1 << 12
_CLOGC = np.array([0] + [round(c * np.log2(c) * _UNIT) for c in range(1, WINDOW + 1)], np.int32)
#: Classes of entropy: 0 (one byte value only) to this.
LEVELS = 1000
#: Bytes of a text that are ranked at once; longer texts go in overlapping pieces with the same result.
BYTES_AT_ONCE = 1 << 20
#: Parts of the id order.
PARTS = 20_000


def entropy_levels(data: np.ndarray) -> np.ndarray:
    """The entropy class of every window, from counts that slide along the text."""
    n = len(data)
    if n < WINDOW:
        return np.empty(0, np.int32)
    before = np.zeros(n, np.int8)
    after = np.zeros(n, np.int8)
    for lag in range(1, WINDOW):
        same = (data[lag:] == data[:-lag]).view(np.int8)
        before[lag:] += same
        after[:-lag] += same
    gain, loss = _CLOGC[before + 1] - _CLOGC[before], _CLOGC[after + 1] - _CLOGC[after]
    total = np.empty(n - WINDOW + 1, np.int64)
    total[0] = _CLOGC[np.bincount(data[:WINDOW], minlength=256)].sum()
    np.cumsum(gain[WINDOW:].astype(np.int64) - loss[: n - WINDOW], out=total[1:])
    total[1:] += total[0]
    most = round(WINDOW * np.log2(WINDOW) * _UNIT)
    return ((most - total) * LEVELS // most).astype(np.int32)


def level_counts(docs: DataFrame) -> np.ndarray:
    """How many windows of all texts have each entropy class: ``LEVELS + 1`` numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(LEVELS + 1, np.int64)
        for batch in batches:
            for text in texts_of(batch.column(0)):
                counts += np.bincount(entropy_levels(_bytes(text)), minlength=LEVELS + 1)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(LEVELS + 1), pa.int32()), pa.array(counts)], names=["level", "n"])

    found = np.zeros(LEVELS + 1, np.int64)
    for r in docs.select("text").mapInArrow(run, "level int, n long").groupBy("level").agg(F.sum("n").alias("n")).collect():  # LEVELS + 1 rows
        found[r.level] = r.n
    return found


def ranks_by_rarity(counts: np.ndarray) -> np.ndarray:
    """Rank of each class, the rarest first; classes without a window come last, and so does entropy 0, which is filler."""
    shown = np.where(counts == 0, np.iinfo(np.int64).max, counts)
    shown[0] = np.iinfo(np.int64).max
    rank = np.empty(len(counts), np.int64)
    rank[np.argsort(shown, kind="stable")] = np.arange(len(counts))
    return rank


def _bytes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)


def feature_starts(data: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Where the popular windows begin."""
    levels = entropy_levels(data)
    n = len(levels)
    if not n:
        return np.empty(0, np.int64)
    span = min(NEIGHBOURS, max(1, n // 8))
    points = np.zeros(n, np.int64)
    for at in range(0, n - span + 1, BYTES_AT_ONCE):
        part = levels[at : at + BYTES_AT_ONCE + span - 1]
        best, wide = rank[part] * (len(part) + 1) + np.arange(len(part)), 1
        while wide < span:
            step = min(wide, span - wide)
            best, wide = np.minimum(best[:-step], best[step:]), wide + step
        points[at : at + len(part)] += np.bincount(best % (len(part) + 1), minlength=len(part))
    return np.flatnonzero(points >= max(1, span // 4))


@dataclass
class Digest:
    """Chained filters, as rows of packed bits; none for an empty text."""

    filters: np.ndarray

    def text(self) -> str:
        return ":".join(base64.b64encode(f.tobytes()).decode().rstrip("=") for f in self.filters)


def digest(text: str, rank: np.ndarray) -> Digest:
    """The digest of a whole text; one too short for any window is one feature, an empty one has none."""
    data = _bytes(text)
    raw = data.tobytes()
    hashed = [xxhash.xxh3_128_digest(raw[s : s + WINDOW]) for s in feature_starts(data, rank).tolist()] or [xxhash.xxh3_128_digest(raw)] * bool(raw)
    seen = list(dict.fromkeys(hashed))
    if not seen:
        return Digest(np.empty((0, BITS // 8), np.uint8))
    where = np.frombuffer(b"".join(seen), "<u2").reshape(-1, 8)[:, :HASHES] % BITS
    bits = np.zeros((-(-len(seen) // PER_FILTER), BITS), np.uint8)
    bits[np.repeat(np.arange(len(seen)) // PER_FILTER, HASHES), where.ravel()] = 1
    return Digest(np.packbits(bits, axis=1))


def likeness(x: Digest, y: Digest) -> float:
    """0 to 1: the mean over the shorter digest's filters of the best normalised overlap; 1 for two empty digests, 0 for one."""
    a, b = (x.filters, y.filters) if len(x.filters) <= len(y.filters) else (y.filters, x.filters)
    if not len(a):
        return float(not len(b))
    p, q = (np.unpackbits(f, axis=1).astype(np.float32) for f in (a, b))
    in_p, in_q = p.sum(axis=1)[:, None], q.sum(axis=1)[None, :]
    chance, most = in_p * in_q / BITS, np.minimum(in_p, in_q)
    overlap = np.clip((p @ q.T - chance) / np.maximum(most - chance, 1e-9), 0, 1)
    weight = in_p.ravel()
    return float(min(1.0, (overlap.max(axis=1) * weight).sum() / weight.sum()))


def edited_text(text: str, following: str) -> str:
    """The last half of the code points replaced by as many of the following text, or all it has."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def in_order(docs: DataFrame, rows_in_part: int = 4000) -> DataFrame:
    """Rows in parts by falling ``doc_id`` (null last; equal ids by text); each part also has the first row after it, as a guest.

    Columns: ``part, guest, doc_id, text``. Parts end at quantiles of the ids, so they are of even size;
    equal ids are never split. There are ``PARTS`` parts at most, since their ends are kept by every task; beyond
    that many parts of ``rows_in_part`` they hold more rows, which are sorted with spilling and streamed.
    """
    key = F.coalesce("doc_id", F.lit(-(1 << 63)))
    keyed = docs.select(key.alias("key"), "doc_id", F.coalesce("text", F.lit("")).alias("text"))
    n = docs.count()
    parts = min(PARTS, n // rows_in_part + 1)
    at = F.percentile_approx("key", F.array(*[F.lit(i / parts) for i in range(1, parts)]), F.lit(10_000)) if parts > 1 else F.array().cast("array<long>")
    ends = sorted({int(x) for x in (keyed.agg(at.alias("ends")).first().ends or [])}) if n else []
    part = F.expr(f"aggregate(array({','.join(f'{e}L' for e in ends)}), 0, (n, e) -> n + int(key > e))") if 0 < len(ends) <= 16 else None
    if part is None:
        table = np.array(ends, np.int64)

        @F.pandas_udf("int")
        def part_of(keys):  # noqa: ANN001, ANN202
            import pandas as pd

            return pd.Series(np.searchsorted(table, keys.to_numpy(), side="left").astype(np.int32))

        part = part_of("key")
    dealt = keyed.withColumn("part", part)
    # In falling order part p is followed by the part below it; after the lowest comes the highest.
    top = sorted((r.part, r.key) for r in dealt.groupBy("part").agg(F.max("key").alias("key")).collect())  # one row a part
    host = [(p, k, top[(i + 1) % len(top)][0]) for i, (p, k) in enumerate(top)]
    hosts = F.broadcast(docs.sparkSession.createDataFrame(host or [(0, 0, 0)], "part int, key long, host int"))
    own = dealt.select("part", F.lit(False).alias("guest"), "key", "doc_id", "text")
    guests = dealt.join(hosts, ["part", "key"]).select(F.col("host").alias("part"), F.lit(True).alias("guest"), "key", "doc_id", "text")
    guests = guests.groupBy("part", "guest", "key").agg(F.min(F.struct("text", "doc_id")).alias("x")).select("part", "guest", "key", "x.doc_id", "x.text")
    return own.union(guests).repartition(F.col("part")).sortWithinPartitions("part", "guest", F.desc("key"), "text").select("part", "guest", "doc_id", "text")


def digests_with_next(docs: DataFrame, counts: np.ndarray | None = None) -> DataFrame:
    """Per row: its digest, its edited text's, and their likeness, and that to the next row's digest.

    Columns: ``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next``.
    The next row is the one with the next smaller id, equal ids in the order of their texts, and the first
    row after the last; a single row is its own next. Null texts are empty. No rows give none.
    """
    import hashlib

    rank = ranks_by_rarity(level_counts(docs) if counts is None else counts)
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None
        for batch in batches:
            out: list[tuple] = []
            for part, guest, doc, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                own = digest(text, rank)
                if held and held[0] == part:
                    _, last_doc, last, last_digest = held
                    edited = edited_text(last, text)
                    changed = digest(edited, rank)
                    sha = hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest()
                    out.append((last_doc, len(last), sha, last_digest.text(), changed.text(), likeness(last_digest, changed), likeness(last_digest, own)))
                held = None if guest else (part, doc, text, own)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=names)

    return in_order(docs).mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
