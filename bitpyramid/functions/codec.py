"""Compressed bitmaps: 64-bit words, run-length coded by markers.

A marker is a run bit, a 32-bit number of equal words and a 31-bit number of literal words that follow
it. A trailing run of zeros is not stored. So a bitmap takes as many words as it has literals, gaps of
zeros before a set word, runs of ones, and one more if its first word is a literal.

Operations work on spans: a literal is a span of one word, a run of ones a span of any length, zeros
are no span. Runs are never spelled out, so the work goes with the compressed size. Spans of many
bitmaps lie on one axis, each bitmap's words at its own multiple of 2^32, and are worked on at once.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from typing import NamedTuple

import numpy as np

ONES = np.uint64(0xFFFFFFFFFFFFFFFF)
#: Words that a bitmap may have; the bitmap numbered n has its first word at n times this.
ROOM = 1 << 32


class Spans(NamedTuple):
    """Disjoint spans of words that aren't zero, in rising order; touching runs of ones are one."""

    start: np.ndarray
    length: np.ndarray
    value: np.ndarray

    def at(self, place: np.ndarray) -> np.ndarray:
        """The word at each place, 0 outside all spans."""
        if not len(self.start):
            return np.zeros(len(place), np.uint64)
        i = np.searchsorted(self.start, place, side="right") - 1
        inside = (i >= 0) & (place < self.start[i] + self.length[i])
        return np.where(inside, self.value[i], np.uint64(0))

    def moved(self, by: np.ndarray | int) -> Spans:
        return Spans(self.start + by, self.length, self.value)

    def owner(self) -> np.ndarray:
        return self.start >> 32


EMPTY = Spans(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.uint64))


def _tidy(start: np.ndarray, length: np.ndarray, value: np.ndarray) -> Spans:
    """Join touching runs of ones among sorted disjoint spans."""
    if not len(start):
        return EMPTY
    full = value == ONES
    goes_on = np.r_[False, full[1:] & full[:-1] & (start[1:] == start[:-1] + length[:-1])]
    at = np.flatnonzero(~goes_on)
    return Spans(start[at], np.add.reduceat(length, at), value[at])


def spans_of(owner: np.ndarray, position: np.ndarray) -> Spans:
    """From bits sorted by owner and position."""
    if not len(position):
        return EMPTY
    place = owner.astype(np.int64) * ROOM + (position >> 6)
    at = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
    value = np.bitwise_or.reduceat(np.uint64(1) << (position & 63).astype(np.uint64), at)
    return _tidy(place[at], np.ones(len(at), np.int64), value)


def concatenated(many: Iterable[Spans]) -> Spans:
    """All spans one after the other, in any order: for ``union``."""
    many = [s for s in many if len(s.start)]
    return Spans(*(np.concatenate(c) for c in zip(*many, strict=True))) if many else EMPTY


def union(spans: Spans) -> Spans:
    """OR of spans that may overlap, in any order: of any number of bitmaps in one merge."""
    if not len(spans.start):
        return EMPTY
    full = spans.value == ONES
    start, end, value = spans.start[full], (spans.start + spans.length)[full], spans.value[~full]
    if len(start):
        at = np.argsort(start, kind="stable")
        start, end = start[at], np.maximum.accumulate(end[at])
        first = np.flatnonzero(np.r_[True, start[1:] > end[:-1]])
        start, end = start[first], end[np.r_[first[1:], len(end)] - 1]
    word = spans.start[~full]
    at = np.argsort(word, kind="stable")
    word, value = word[at], value[at]
    if len(start) and len(word):
        i = np.searchsorted(start, word, side="right") - 1
        out = (i < 0) | (word >= end[i])
        word, value = word[out], value[out]
    if len(word):
        first = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
        word, value = word[first], np.bitwise_or.reduceat(value, first)
    whole = np.r_[start, word]
    at = np.argsort(whole, kind="stable")
    return _tidy(whole[at], np.r_[end - start, np.ones(len(word), np.int64)][at], np.r_[np.full(len(start), ONES), value][at])


def combined(a: Spans, b: Spans, f: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Spans:
    """``f`` of the words of two bitmaps (or of many pairs of them), stretch by stretch between the ends of spans."""
    cuts = np.unique(np.concatenate([a.start, a.start + a.length, b.start, b.start + b.length]))
    if len(cuts) < 2:
        return EMPTY
    low = cuts[:-1]
    value = f(a.at(low), b.at(low))
    keep = value != 0
    return _tidy(low[keep], np.diff(cuts)[keep], value[keep])


def minus(a: Spans, b: Spans) -> Spans:
    return combined(a, b, lambda x, y: x & ~y)


def coded(spans: Spans) -> tuple[np.ndarray, list[bytes], np.ndarray]:
    """Owners, their bitmaps and cardinalities."""
    if not len(spans.start):
        return np.empty(0, np.int64), [], np.empty(0, np.int64)
    owner, word = spans.start >> 32, spans.start & (ROOM - 1)
    full = spans.value == ONES
    first = np.r_[True, owner[1:] != owner[:-1]]
    gap = word - np.where(first, 0, np.r_[0, (word + spans.length)[:-1]])
    # A marker stands before each run of ones, each gap and each bitmap's first word; literals that follow are counted in it.
    marks = full | first | (gap > 0)
    at = np.flatnonzero(marks)
    follow = np.zeros(len(word), np.int64)
    follow[at] = np.diff(np.r_[at, len(word)]) - full[at]
    zero, bare = gap > 0, first & (gap == 0) & ~full
    size = zero.astype(np.int64) + bare + 1
    end = np.cumsum(size)
    begin = end - size
    out = np.zeros(int(end[-1]), np.uint64)

    def marker(bit: int, runs: np.ndarray, literals: np.ndarray) -> np.ndarray:
        return np.uint64(bit) | (runs.astype(np.uint64) << np.uint64(1)) | (literals.astype(np.uint64) << np.uint64(33))

    out[begin[zero]] = marker(0, gap[zero], np.where(full, 0, follow)[zero])
    out[begin[bare]] = marker(0, np.zeros(int(bare.sum()), np.int64), follow[bare])
    out[(end - 1)[full]] = marker(1, spans.length[full], follow[full])
    out[(end - 1)[~full]] = spans.value[~full]
    starts = np.flatnonzero(first)
    edges = 8 * np.r_[begin[starts], len(out)]
    raw = out.tobytes()
    bits = np.add.reduceat(np.bitwise_count(spans.value).astype(np.int64) * spans.length, starts)
    return owner[starts], [raw[a:b] for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)], bits


def edges(spans: Spans, words: int) -> tuple[np.ndarray, np.ndarray]:
    """For each owner what its first and its last one of so many words are: 0 for zeros, 1 for a literal, 2 for ones."""
    if not len(spans.start):
        return np.empty(0, np.int32), np.empty(0, np.int32)
    owner, word = spans.start >> 32, spans.start & (ROOM - 1)
    first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
    last = np.r_[first[1:], len(owner)] - 1
    kind = np.where(spans.value == ONES, 2, 1).astype(np.int32)
    return np.where(word[first] == 0, kind[first], 0).astype(np.int32), np.where((word + spans.length)[last] == words, kind[last], 0).astype(np.int32)


def decoded(bitmaps: Sequence[bytes], owners: np.ndarray | None = None) -> Spans:
    """Spans of many bitmaps, each under its owner's number (rising; by default its place).

    Where markers stand follows from the markers before them; all of them are found at once by jumps that
    double in length.
    """
    sizes = np.array([len(b) >> 3 for b in bitmaps], np.int64)
    raw = np.frombuffer(b"".join(bitmaps), "<u8")
    n = len(raw)
    if not n:
        return EMPTY
    base = np.cumsum(sizes) - sizes
    literals = (raw >> np.uint64(33)).astype(np.int64)
    jump = np.r_[np.minimum(np.arange(1, n + 1) + literals, n), n]
    marked = np.zeros(n + 1, bool)
    marked[base[sizes > 0]] = True
    while True:
        more = jump[np.flatnonzero(marked)]
        if marked[more].all():
            break
        marked[more] = True
        jump = jump[jump]
    at = np.flatnonzero(marked[:n])
    run, literals = (raw[at] >> np.uint64(1) & np.uint64(0xFFFFFFFF)).astype(np.int64), literals[at]
    some = np.flatnonzero(sizes)
    own = some[np.searchsorted(base[some], at, side="right") - 1]
    passed = np.cumsum(run + literals) - run - literals
    new = np.r_[True, own[1:] != own[:-1]]
    passed -= np.repeat(passed[new], np.diff(np.r_[np.flatnonzero(new), len(own)]))
    place = (own if owners is None else np.asarray(owners, np.int64)[own]) * ROOM + passed
    ones = (raw[at] & np.uint64(1) == 1) & (run > 0)
    step = np.arange(int(literals.sum())) - np.repeat(np.cumsum(literals) - literals, literals)
    start = np.r_[place[ones], np.repeat(place + run, literals) + step]
    order = np.argsort(start, kind="stable")
    length = np.r_[run[ones], np.ones(len(step), np.int64)]
    value = np.r_[np.full(int(ones.sum()), ONES), raw[np.repeat(at + 1, literals) + step]]
    return Spans(start[order], length[order], value[order].astype(np.uint64))


def one(spans: Spans) -> bytes:
    """The single bitmap of spans that have one owner."""
    found = coded(spans)[1]
    return found[0] if found else b""


def encode(positions: Sequence[int]) -> bytes:
    p = np.unique(np.asarray(positions, np.int64))
    if len(p) and p[0] < 0:
        raise ValueError("positions must not be negative")
    return one(spans_of(np.zeros(len(p), np.int64), p))


def bit_or(a: bytes, b: bytes) -> bytes:
    return or_many([a, b])


def or_many(bitmaps: Iterable[bytes]) -> bytes:
    spans = decoded(list(bitmaps))
    return one(union(spans.moved(-spans.owner() * ROOM)))


def bit_and(a: bytes, b: bytes) -> bytes:
    return one(combined(decoded([a]), decoded([b]), lambda x, y: x & y))


def bit_xor(a: bytes, b: bytes) -> bytes:
    return one(combined(decoded([a]), decoded([b]), lambda x, y: x ^ y))


def andnot(a: bytes, b: bytes) -> bytes:
    return one(minus(decoded([a]), decoded([b])))


def complement(bitmap: bytes, bits: int) -> bytes:
    """All positions below ``bits`` that aren't set."""
    words, rest = divmod(bits, 64)
    start, length, value = [0] * (words > 0) + [words] * (rest > 0), [words] * (words > 0) + [1] * (rest > 0), [int(ONES)] * (words > 0) + [(1 << rest) - 1] * (rest > 0)
    return one(minus(Spans(np.array(start, np.int64), np.array(length, np.int64), np.array(value, np.uint64)), decoded([bitmap])))


def spelled(spans: Spans) -> tuple[np.ndarray, np.ndarray]:
    """Owner and position of every bit."""
    place = np.repeat(spans.start, spans.length) + np.arange(int(spans.length.sum())) - np.repeat(np.cumsum(spans.length) - spans.length, spans.length)
    bits = np.unpackbits(np.repeat(spans.value, spans.length).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    row, bit = np.nonzero(bits)
    return place[row] >> 32, (place[row] & (ROOM - 1)) * 64 + bit


def positions(bitmap: bytes) -> np.ndarray:
    return spelled(decoded([bitmap]))[1]


def cards(spans: Spans, owners: int) -> np.ndarray:
    """Number of set bits of each of so many owners."""
    return np.bincount(spans.owner(), np.bitwise_count(spans.value) * spans.length, owners).astype(np.int64)


def card(bitmap: bytes) -> int:
    return int(cards(decoded([bitmap]), 1)[0])


def size_rule(position: Sequence[int]) -> int:
    """Bytes that a bitmap takes, by the closed rule: literals, gaps, runs of ones, and a leading literal."""
    p = np.unique(np.asarray(position, np.int64))
    if not len(p):
        return 0
    word, first = np.unique(p >> 6, return_index=True)
    value = np.bitwise_or.reduceat(np.uint64(1) << (p & 63).astype(np.uint64), first)
    full = value == ONES
    before = np.r_[-1, word[:-1]]
    run_starts = full & ~(np.r_[False, full[:-1]] & (word == before + 1))
    return 8 * int((~full).sum() + (word > before + 1).sum() + run_starts.sum() + (word[0] == 0 and not full[0]))
