"""Language-model scores by a weighted backoff automaton whose n-gram counts are gathered from the whole corpus.

Texts are cut into blocks of so many tokens. A block knows the n-grams that it needs; shards of the n-gram
hashes add up their training counts over all blocks and send each block its own counts back, so no task
ever holds the model, only the part that its texts can reach. Higher orders go one after the other: an n-gram
stands only where its first and its last tokens stand, so one whose part no other block has needs no asking.

From these counts a block builds its automaton: a state for each history that training has seen, an arc for
each n-gram that it has seen, and from each state a failure arc to its shorter history. The texts are read
from left to right once, and the state is carried along: a token takes the state's arc, or as many failure
arcs as lead to a state that has one, and what the arcs weigh adds up.

Smoothing: each order mixes relative frequency with the order below, so an arc weighs the mixture and a
failure arc the share that is left to the order below. The shares depend on how often the history was seen
(by powers of two) and are fitted order by order by deleted interpolation: every training text is predicted
from all the others.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import doc_bucket, drop_shuffles, drop_staged, release, staged, texts_of

ORDER = 3
TOKENS_IN_BLOCK = 500_000
KEYS_IN_SHARD = 4_000_000
#: A request is cut into 2^this parts at most at a time; where there are more shards, requests are joined in between.
FAN_BITS = 9
#: Bits of an n-gram's hash beyond those that number all tokens: one n-gram in so many meets another's hash.
SPARE_BITS = 22
#: Bits of a single token's hash.
WORD_BITS = 62
#: Tokens that one lane of the traversal reads.
LANE = 64
ADDED = 0.1
#: Bins of log2 of relative frequency over the lower order's probability, for fitting the weights.
LOW, HIGH, STEP = -16.0, 40.0, 0.5
BUCKETS = 40
_BINS = int((HIGH - LOW) / STEP) + 2
_END, _START = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)
#: A key's lowest bit: it is a single token's.
_SINGLE = np.uint64(1)
#: Orders that are asked for at once; the number of a block's request is the block's times this and the order.
TOGETHER, ORDERS = 2, 8
#: Numbers of requests from here on are those of histograms; blocks' numbers are below.
_HISTOGRAM = 1 << 61
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _joined(context: np.ndarray, token: np.ndarray, k: int) -> np.ndarray:
    context = context + np.uint64(k)
    x = (context ^ (context >> np.uint64(32))) * _A + (token ^ (token >> np.uint64(29))) * _B
    x = (x ^ (x >> np.uint64(31))) * _A
    return x ^ (x >> np.uint64(33))


def _grouped(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A number for each different key (not negative), in rising order of keys; and one place where each of them stands."""
    bits = len(key).bit_length()
    if len(key) and int(key.max()).bit_length() + bits < 64:  # places fit beside the keys
        key = key.astype(np.uint64) << np.uint64(bits) | np.arange(len(key), dtype=np.uint64)
        key.sort()
        at = (key & np.uint64((1 << bits) - 1)).astype(np.int64)
        key >>= np.uint64(bits)
    else:
        at = np.argsort(key)
        key = key[at]
    new = np.r_[True, key[1:] != key[:-1]][: len(key)]
    number = np.empty(len(key), np.int64)
    number[at] = np.cumsum(new) - 1
    return number, at[new]


class Block:
    """Texts of one block as numbers: words, then an end; and their n-grams up to an order.

    ``number[k]`` numbers the n-gram of order k that ends at each token, ``stands[k]`` gives a token that ends
    each of them, ``own[k]`` counts them in the block's training texts. A text's start counts as a token before its
    first, so the first token ends n-grams of orders 1 and 2; ``has[k]`` says which tokens end one of order k.
    """

    def __init__(self, n_words: np.ndarray, train: np.ndarray, vocabulary: np.ndarray, words: np.ndarray, order: int):
        size = n_words + 1
        self.order, self.size, self.vocabulary = order, size, vocabulary
        self.doc = np.repeat(np.arange(len(size)), size)
        self.first = np.cumsum(size) - size
        self.token = np.full(int(size.sum()), len(vocabulary), np.int64)
        inner = np.ones(len(self.token), bool)
        inner[self.first + n_words] = False
        self.token[inner] = words
        self.in_train = train[self.doc]
        self.is_first = np.zeros(len(self.token), bool)
        self.is_first[self.first] = True
        kinds = len(vocabulary) + 1
        self.number, self.has = {1: self.token}, {1: np.ones(len(self.token), bool)}
        self.stands = {1: np.empty(kinds, np.int64)}
        self.stands[1][self.token] = np.arange(len(self.token))
        has = self.has[1]
        for k in range(2, order + 1):
            has = self.has[1] if k == 2 else np.r_[False, has[:-1]] & ~self.is_first
            before = self.before(self.number[k - 1], kinds)  # stands for a start only in order 2
            number, at = _grouped(before[has] * (kinds + 1) + self.token[has])
            where = np.flatnonzero(has)
            self.number[k], self.has[k], self.stands[k] = np.full(len(self.token), -1), has, where[at]
            self.number[k][where] = number
        self.own = {k: np.bincount(self.number[k][self.in_train & self.has[k]], minlength=len(self.stands[k])) for k in self.number}

    @staticmethod
    def of(row: dict, order: int) -> Block:
        words = _numbers(row["words"]).astype(np.int64)
        return Block(np.array(row["n_words"], np.int64), np.array(row["train"], bool), np.frombuffer(row["vocabulary"], "<u8"), words, order)

    def hashes(self, k: int, which: np.ndarray) -> np.ndarray:
        """Of some n-grams of order k."""
        own = np.r_[self.vocabulary, _END]
        if k == 1:
            return own[which]
        at = self.stands[k][which]
        if k > 2:
            return _joined(self.hashes(k - 1, self.number[k - 1][at - 1]), own[self.token[at]], k)
        context = np.full(len(at), _START)
        later = ~self.is_first[at]
        context[later] = own[self.token[at[later] - 1]]
        return _joined(context, own[self.token[at]], k)

    def asked(self, k: int, shared: np.ndarray | None, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The n-grams of order k to ask about, by rising key: their numbers, keys, and own counts; the others' counts are the block's own.

        Other blocks may have those whose first and whose last k - 1 tokens they have; ``shared`` says of which they
        do (without it all are asked about).
        """
        at = self.stands[k]
        if shared is None:
            may = np.arange(len(at))
        else:
            both, inner = shared[self.number[k - 1][at]], ~self.is_first[at]
            both[inner] &= shared[self.number[k - 1][at[inner] - 1]]
            may = np.flatnonzero(both)
        bits = WORD_BITS if k == 1 else bits
        key = self.hashes(k, may) >> np.uint64(64 - bits) << np.uint64(64 - bits) | (_SINGLE if k == 1 else np.uint64(0))
        by = np.argsort(key)
        return may[by], key[by], self.own[k][may[by]]

    def before(self, values: np.ndarray, at_start: int) -> np.ndarray:
        """For each token what the token before it has."""
        out = np.r_[values[:1], values[:-1]]
        out[self.first] = at_start
        return out


@dataclass
class Totals:
    tokens: int
    texts: int
    types: int

    def base(self, count: np.ndarray, tokens_less: np.ndarray | int = 0) -> np.ndarray:
        return (count + ADDED) / (self.tokens - tokens_less + ADDED * (self.types + 1))


_SMALL_BUCKETS = np.log2(np.maximum(np.arange(1 << 16), 1)).astype(np.int64)


def _bucket(count: np.ndarray) -> np.ndarray:
    """By powers of two; most counts are small and looked up."""
    out = _SMALL_BUCKETS[np.clip(count, 0, len(_SMALL_BUCKETS) - 1)]
    large = np.flatnonzero(count >= len(_SMALL_BUCKETS))
    out[large] = np.minimum(np.log2(count[large]).astype(np.int64), BUCKETS - 1)
    return out


class Automaton:
    """States, arcs and failure arcs of the n-grams of a block that training has seen.

    State 0 is the empty history; then come the n-grams of order 1, a text's start, the n-grams of order 2, and
    so on. Arcs lie by state and token, which is how n-grams are numbered.
    """

    def __init__(self, block: Block, counts: dict[int, np.ndarray], totals: Totals, weights: np.ndarray):
        histories, kinds = block.order - 1, len(counts[1])
        start = 1 + kinds
        begin = {1: 1} | {k: start + 1 + sum(len(counts[j]) for j in range(2, k)) for k in range(2, block.order + 1)}
        states = begin[block.order] if histories else start + 1
        self.unseen = float(np.log10(totals.base(np.zeros(1)))[0])
        self.fail_to, self.fail = np.zeros(states, np.int64), np.zeros(states)
        if histories:
            self.fail[start] = np.log10(1 - weights[2][_bucket(np.array([totals.texts]))][0])
        source, token, to, weight, chance = [], [], [], [], {}
        for k, count in counts.items():
            at, seen = block.stands[k], np.flatnonzero(count > 0)
            if k == 1:
                chance[k], own = totals.base(count), np.zeros(len(at), np.int64)
            else:
                inner = ~block.is_first[at]
                history, own = np.full(len(at), totals.texts), np.full(len(at), start)
                number = block.number[k - 1][at[inner] - 1]
                history[inner], own[inner] = counts[k - 1][number], begin[k - 1] + number
                share = weights[k][_bucket(history)] * (history > 0)
                chance[k] = share * count / np.maximum(np.maximum(history, count), 1) + (1 - share) * chance[k - 1][block.number[k - 1][at]]
            m = min(k, histories)
            source.append(own[seen])
            token.append(block.token[at[seen]])
            to.append(begin[m] + block.number[m][at[seen]] if m else np.zeros(len(seen), np.int64))
            weight.append(np.log10(chance[k][seen]))
            if k <= histories:
                place = slice(begin[k], begin[k] + len(count))
                self.fail_to[place] = begin[k - 1] + block.number[k - 1][at] if k > 1 else 0
                self.fail[place] = np.log10(1 - weights[k + 1][_bucket(count)])
        self.token, self.to, self.weight = np.concatenate(token), np.concatenate(to), np.concatenate(weight)
        self.begin = np.r_[0, np.cumsum(np.bincount(np.concatenate(source), minlength=states))]
        self.single = np.full(kinds, -1)
        self.single[self.token[: self.begin[1]]] = np.arange(self.begin[1])

    def arcs(self, state: np.ndarray, token: np.ndarray) -> np.ndarray:
        """The arc that each state has for its token, -1 without one."""
        first, n = self.begin[state], self.begin[state + 1] - self.begin[state]
        out = np.where(state == 0, self.single[token], -1)
        todo = np.flatnonzero((state > 0) & (n > 0))
        at, n, own = first[todo], n[todo], token[todo]
        wide = np.flatnonzero(n > 1)
        low, size, sought = at[wide], n[wide], own[wide]
        while len(size) and size.max() > 1:
            half = size >> 1
            low += np.where(self.token[low + half] <= sought, half, 0)
            size -= half
        at[wide] = low
        there = self.token[at] == own
        out[todo[there]] = at[there]
        return out

    def step(self, state: np.ndarray, token: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Read one token in each of many states: the weights on the way, and the next states."""
        total, to, todo, state = np.zeros(len(state)), np.zeros(len(state), np.int64), np.arange(len(state)), state.copy()
        while len(todo):
            arc = self.arcs(state[todo], token[todo])
            found = arc >= 0
            arc, done = arc[found], todo[found]
            total[done] += self.weight[arc]
            to[done] = self.to[arc]
            todo = todo[~found]
            lost = state[todo] == 0
            total[todo[lost]] += self.unseen
            todo = todo[~lost]
            total[todo] += self.fail[state[todo]]
            state[todo] = self.fail_to[state[todo]]
        return total, to

    @property
    def start(self) -> int:
        return 1 + len(self.single)

    def read(self, block: Block) -> np.ndarray:
        """log10 of each token's probability, texts from left to right.

        A long text is read by several lanes; all but the first read the tokens of a whole history before
        their own, which leads any state to the one that the text would have carried.
        """
        begin = np.concatenate([np.arange(f, f + n, LANE) for f, n in zip(block.first.tolist(), block.size.tolist(), strict=True)])
        text = block.doc[begin]
        length = np.minimum(LANE, block.first[text] + block.size[text] - begin)
        by = np.argsort(-length, kind="stable")
        begin, length = begin[by], length[by]
        whole = begin == block.first[text[by]]
        state = np.where(whole, self.start, 0)
        late = np.flatnonzero(~whole)
        for back in range(block.order - 1, 0, -1):
            state[late] = self.step(state[late], block.token[begin[late] - back])[1]
        out = np.zeros(len(block.token))
        for t in range(int(length.max(initial=0))):
            n = int(np.searchsorted(-length, -t, side="left"))  # lanes that have a token t
            at = begin[:n] + t
            out[at], state[:n] = self.step(state[:n], block.token[at])
        return out


def deleted_histogram(block: Block, counts: dict[int, np.ndarray], totals: Totals, weights: np.ndarray, k: int) -> np.ndarray:
    """By bucket and bin: training tokens, each predicted without its own text, by how much likelier order k makes them than the orders below."""
    tokens = np.bincount(block.doc)[block.doc]
    chance, history = None, None
    for j in range(1, k + 1):
        others = np.zeros(len(block.token), np.int64)
        others[block.has[j]] = counts[j][block.number[j][block.has[j]]]
        others -= _in_own_text(block.doc, block.number[j])
        if j == 1:
            chance = totals.base(others, tokens)
        else:
            known = block.has[j] & (history > 0)
            ratio = np.where(known, others / np.maximum(history, 1), 0.0)
            if j == k:
                use = known & block.in_train
                ratio, left = ratio[use] / chance[use], history[use]
                bins = np.where(ratio > 0, 1 + np.clip((np.log2(np.maximum(ratio, 1e-30)) - LOW) / STEP, 0, _BINS - 2).astype(int), 0)
                return np.bincount(_bucket(left) * _BINS + bins, minlength=BUCKETS * _BINS).reshape(BUCKETS, _BINS)
            weight = np.where(known, weights[j][_bucket(history)], 0.0)
            chance = weight * ratio + (1 - weight) * chance
        history = block.before(others, totals.texts - 1)


def _in_own_text(doc: np.ndarray, number: np.ndarray) -> np.ndarray:
    """How often each token's n-gram stands in its own text."""
    group = _grouped(doc * np.int64(number.max(initial=0) + 2) + number + 1)[0]
    return np.bincount(group)[group]


def fit_weights(histogram: np.ndarray) -> np.ndarray:
    """Per bucket the mixing weight that makes the deleted texts likeliest; 0 without evidence."""
    ratio = np.r_[0.0, np.exp2(LOW + STEP * (np.arange(_BINS - 1) + 0.5))]
    weights = np.full(histogram.shape[:-1], 0.5)
    n = histogram.sum(axis=-1)
    for _ in range(200):
        share = weights[..., None] * ratio / np.maximum(weights[..., None] * ratio + 1 - weights[..., None], 1e-300)
        weights = np.where(n > 0, (histogram * share).sum(axis=-1) / np.maximum(n, 1), 0.0)
    return np.clip(weights, 0.0, 0.999)


def _planed(x: np.ndarray, level: int = 1) -> bytes:
    """Numbers that aren't negative, compressed with their bytes of equal place together, as many as the greatest needs."""
    x = x.astype(np.uint64)
    planes = (int(x.max(initial=0)).bit_length() + 7) // 8
    return bytes([planes]) + zstandard.compress(b"".join([(x >> np.uint64(8 * i)).astype(np.uint8).tobytes() for i in range(planes)]) or bytes(len(x)), level)


def _numbers(packed: bytes) -> np.ndarray:
    """The numbers again."""
    planes = packed[0]
    raw = np.frombuffer(zstandard.decompress(packed[1:]), np.uint8).reshape(max(1, planes), -1)
    out = raw[0].astype(np.uint64)
    for i in range(1, planes):
        out |= raw[i].astype(np.uint64) << np.uint64(8 * i)
    return out


def blocks(docs: DataFrame, tokens_in_block: int = TOKENS_IN_BLOCK) -> DataFrame:
    """Rows of whole texts as numbers, a block each; a text longer than a block is one of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = 0

        def empty() -> dict:
            return {"doc": [], "role": [], "n": [], "words": [], "known": {}}

        def out(b: dict) -> pa.RecordBatch:
            nonlocal made
            made += 1
            hashes = np.array([xxhash.xxh3_64_intdigest(w) for w in b["known"]], "<u8")
            words = np.concatenate([*b["words"], np.empty(0, "<u4")]).astype("<u4")
            train = [r == 1 for r in b["role"]]
            return pa.RecordBatch.from_pydict({
                "block": pa.array([(TaskContext.get().partitionId() << 32) + made]), "doc_id": pa.array([b["doc"]], pa.list_(pa.int64())), "held_out": pa.array([[r == 0 for r in b["role"]]], pa.list_(pa.bool_())),
                "train": pa.array([train], pa.list_(pa.bool_())), "n_words": pa.array([b["n"]], pa.list_(pa.int64())), "vocabulary": pa.array([hashes.tobytes()], pa.binary()),
                "words": pa.array([_planed(words, 3)], pa.binary()), "n_tokens": pa.array([sum(b["n"]) + len(b["n"])]),
                "train_tokens": pa.array([sum(n + 1 for n, t in zip(b["n"], train, strict=True) if t)]), "train_texts": pa.array([sum(train)]),
            })

        b, tokens = empty(), 0
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                for doc, role, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), texts_of(part.column(2)), strict=True):
                    words, known = text.encode("utf-8", "surrogatepass").lower().split(), b["known"]
                    b["doc"].append(doc)
                    b["role"].append(role)
                    b["n"].append(len(words))
                    b["words"].append(np.array([known.setdefault(w, len(known)) for w in words], "<u4"))
                    tokens += len(words) + 1
                    if tokens >= tokens_in_block:
                        yield out(b)
                        b, tokens = empty(), 0
        if tokens:
            yield out(b)
        b = None
        release()

    place = doc_bucket("doc_id", 10)
    role = F.when(place == 0, 0).when(place > 0, 1).otherwise(2)
    return docs.select("doc_id", role.alias("role"), "text").mapInArrow(
        run, "block long, doc_id array<long>, held_out array<boolean>, train array<boolean>, n_words array<long>, vocabulary binary, words binary, n_tokens long, train_tokens long, train_texts long"
    )


_TEXTS = ["n_words", "train", "vocabulary", "words"]


def _each(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield batch.slice(i, 1).to_pylist()[0]
    release()


def _coded(keys: np.ndarray, n: np.ndarray) -> tuple[bytes, bytes]:
    """Sorted keys by their differences, without low bits that none of them has; and their numbers."""
    low = int(np.bitwise_or.reduce(keys)) if len(keys) else 0
    shift = max(0, (low & -low).bit_length() - 1)
    return bytes([shift]) + _planed(np.diff(keys >> np.uint64(shift), prepend=np.uint64(0))), _planed(n)


def _keys(packed: bytes) -> np.ndarray:
    return np.cumsum(_numbers(packed[1:]), dtype=np.uint64) << np.uint64(packed[0])


def _requests(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Requests as they lie in a table ``id, keys, n``."""
    for row in _each(batches):
        yield row["id"], _keys(row["keys"]), _numbers(row["n"])


def _split(requests: Iterator[tuple[int, np.ndarray, np.ndarray]], above: int, width: int) -> Iterator[pa.RecordBatch]:
    """Requests cut by the next ``width`` bits of their keys after the first ``above``, which are alike in each."""
    for id_, keys, n in requests:
        own = (keys >> np.uint64(64 - above - width)) & np.uint64((1 << width) - 1) if width else np.zeros(len(keys), np.uint64)
        cut = np.searchsorted(own, np.arange((1 << width) + 1, dtype=np.uint64))
        parts = np.flatnonzero(cut[1:] > cut[:-1]).tolist()
        coded = [_coded(keys[cut[s] : cut[s + 1]], n[cut[s] : cut[s + 1]]) for s in parts]
        yield pa.RecordBatch.from_pydict({"id": pa.array([id_] * len(parts), pa.int64()), "part": pa.array(parts, pa.int32()), "keys": pa.array([c[0] for c in coded], pa.binary()), "n": pa.array([c[1] for c in coded], pa.binary())})


def _summed(rows: list[dict]) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """Keys of each row, all keys, each key's place, and their sums.

    A number is a count times two, and one more if the key is known to be in several blocks: as the sum is if it has several.
    """
    keys = [_keys(r["keys"]) for r in rows]
    at, stands = _grouped(np.concatenate(keys))
    n = np.concatenate([_numbers(r["n"]) for r in rows])
    total = np.bincount(at, n >> np.uint64(1), len(stands)).astype(np.int64)
    several = (np.bincount(at, minlength=len(stands)) > 1) | (np.bincount(at, n & np.uint64(1), len(stands)) > 0)
    return keys, np.concatenate(keys)[stands], at, total << 1 | several


def _sent_back(rows: list[dict], keys: list[np.ndarray], at: np.ndarray, total: np.ndarray, types: int) -> pa.Table:
    ends = np.cumsum([len(x) for x in keys])
    counts = [_planed(total[at[e - len(x) : e]]) for e, x in zip(ends, keys, strict=True)]
    return pa.table({"id": pa.array([r["id"] for r in rows]), "part": pa.array([r["part"] for r in rows], pa.int32()), "counts": pa.array(counts, pa.binary()), "types": pa.array([types] + [0] * (len(rows) - 1))})


_ANSWER = "id long, part int, counts binary, types long"


def _answered(table: pa.Table) -> pa.Table:
    """A shard's sums over all requests, sent back to each in its own order; ``types``: single tokens with a count."""
    rows = table.to_pylist()
    keys, whole, at, total = _summed(rows)
    return _sent_back(rows, keys, at, total, int(((whole & _SINGLE > 0) & (total > 1)).sum()))


def _merged(table: pa.Table) -> pa.Table:
    """Requests for one part of the keys as one request, which remembers them."""
    rows = table.to_pylist()
    _, whole, _, total = _summed(rows)
    keys, n = _coded(whole, total)
    asked = [{n: r[n] for n in ("id", "part", "keys")} for r in rows]
    return pa.table({"id": pa.array([r["joint"] for r in rows[:1]]), "keys": pa.array([keys], pa.binary()), "n": pa.array([n], pa.binary()), "asked": pa.array([asked], pa.list_(pa.struct({"id": pa.int64(), "part": pa.int32(), "keys": pa.binary()})))})


def _handed_on(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A joint request's answer for each of those that it was made of."""
    for row in _each(batches):
        keys = [_keys(r["keys"]) for r in row["asked"]]
        at = np.searchsorted(_keys(row["keys"]), np.concatenate(keys))
        yield from _sent_back(row["asked"], keys, at, _numbers(row["counts"]), row["types"]).to_batches()


def exchanged(table: DataFrame, requests: Callable, shard_bits: int, fan_bits: int = FAN_BITS, above: int = 0) -> DataFrame:
    """``id, counts, types``: for each request (id, keys, n) that ``requests`` reads from ``table`` the sums of ``n`` over all requests, by its own keys (counts times two, and one more for a key of several requests).

    A request is cut into 2^``fan_bits`` parts at most. If there are more shards than that, as many requests as
    it has parts are joined, part by part, and their joint requests are cut further; so rows grow with
    the number of requests, not with its product with the number of shards, and each row has many keys.
    """
    levels = max(1, -(-shard_bits // fan_bits))
    width = -(-shard_bits // levels)
    sent = table.mapInArrow(lambda b: _split(requests(b), above, width), "id long, part int, keys binary, n binary")
    range_ = F.col("id") % (1 << above)  # a joint request's number ends with the part of the keys that it is about
    if levels == 1:
        answers = sent.withColumn("range", range_).groupBy("range", "part").applyInArrow(lambda t: _answered(t), _ANSWER)
    else:
        crew = F.xxhash64("id").bitwiseAND(F.lit((1 << 40) - 1)) % F.greatest(F.lit(1), F.lit(table.count() >> width))
        joint = sent.withColumn("joint", (crew * (1 << (above + width)) + range_ * (1 << width) + F.col("part")).cast("long")).groupBy("joint").applyInArrow(_merged, "id long, keys binary, n binary, asked array<struct<id: long, part: int, keys: binary>>")
        joint = staged(joint, "joint")
        known = exchanged(joint.select("id", "keys", "n"), _requests, shard_bits - width, fan_bits, above + width)
        answers = joint.select("id", "keys", "asked").join(known, "id").mapInArrow(_handed_on, _ANSWER)
    return answers.groupBy("id").applyInArrow(_assembled, "id long, counts binary, types long")


def _assembled(table: pa.Table) -> pa.Table:
    """The parts of a request's answer in the order of its keys."""
    rows = sorted(table.to_pylist(), key=lambda r: r["part"])
    counts = np.concatenate([_numbers(r["counts"]) for r in rows])
    return pa.table({"id": pa.array([rows[0]["id"]]), "counts": pa.array([_planed(counts)], pa.binary()), "types": pa.array([sum(r["types"] for r in rows)])})


@dataclass
class Model:
    """Blocks with the counts that they can reach, and what all of them share."""

    ready: DataFrame
    order: int
    totals: Totals
    weights: np.ndarray


def _counts_of(row: dict, block: Block, order: int, bits: int) -> tuple[dict[int, np.ndarray], np.ndarray | None]:
    """Training counts of the block's n-grams up to an order: as answered, or the block's own where it didn't ask; and which of the last other blocks have."""
    counts, shared = {}, None
    for k in range(1, order + 1):
        asked = block.asked(k, shared if k > TOGETHER else None, bits)[0]
        got = _numbers(row[f"counts_{k}"]) if row[f"counts_{k}"] else np.empty(0, np.uint64)
        counts[k], shared = block.own[k].copy(), np.zeros(len(block.own[k]), bool)
        counts[k][asked], shared[asked] = got >> np.uint64(1), got & np.uint64(1) > 0
    return counts, shared


def learn(docs: DataFrame, order: int = ORDER, tokens_in_block: int = TOKENS_IN_BLOCK, keys_in_shard: int = KEYS_IN_SHARD, fan_bits: int = FAN_BITS) -> Model:
    """Counts and weights from rows whose ``crc32(doc_id as text) mod 10`` is not 0 (null ids are not learned from).

    Blocks ask for the counts of their tokens and pairs at once; then, order after order, of those n-grams whose
    parts other blocks have too, in training texts or others.
    """
    if not 0 < order < ORDERS:
        raise ValueError(f"order must lie between 1 and {ORDERS - 1}")
    spark = docs.sparkSession
    ready = staged(blocks(docs, tokens_in_block), "blocks")
    whole = ready.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n_tokens", "train_tokens", "train_texts")]).first()
    bits = min(WORD_BITS, whole.n_tokens.bit_length() + SPARE_BITS)
    shard_bits = (whole.n_tokens // keys_in_shard).bit_length()
    ready, totals, weights = ready.drop("n_tokens", "train_tokens", "train_texts"), Totals(whole.train_tokens, whole.train_texts, 0), np.zeros((order + 1, BUCKETS))
    for orders in [range(1, min(TOGETHER, order) + 1), *([k] for k in range(TOGETHER + 1, order + 1))]:
        first, last = orders[0], orders[-1]
        table = ready.select("block", *_TEXTS, *[f"counts_{j}" for j in range(1, first)])

        def ask(batches: Iterator[pa.RecordBatch], first: int = first, last: int = last) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
            """Requests of blocks; and one a task for all cells of the order below's histogram, whose sums come back in the same way."""
            histogram = np.zeros((BUCKETS, _BINS), np.int64)
            for row in _each(batches):
                block = Block.of(row, last)
                counts, shared = _counts_of(row, block, first - 1, bits)
                if first > 2:
                    histogram += deleted_histogram(block, counts, totals, weights, first - 1)
                for k in range(first, last + 1):
                    _, keys, n = block.asked(k, shared, bits)
                    yield row["block"] * ORDERS + k, keys, n << 1
            if first > 2:
                yield _HISTOGRAM + TaskContext.get().partitionId(), np.arange(histogram.size, dtype=np.uint64) << np.uint64(2), histogram.ravel() << 1

        answers = staged(exchanged(table, ask, shard_bits, fan_bits), "answers")
        drop_shuffles(spark)
        if first == 1:
            totals.types = answers.agg(F.coalesce(F.sum("types"), F.lit(0)).alias("n")).first().n
        if first > 2 and (found := answers.where(F.col("id") >= _HISTOGRAM).select("counts").first()):
            weights[first - 1] = fit_weights((_numbers(bytes(found.counts)) >> np.uint64(1)).astype(np.int64).reshape(BUCKETS, _BINS))
        own = answers.where(F.col("id") < _HISTOGRAM).groupBy(F.expr(f"id div {ORDERS}").alias("block"))
        before, ready = ready, staged(ready.join(own.agg(*[F.max(F.when(F.col("id") % ORDERS == k, F.col("counts"))).alias(f"counts_{k}") for k in orders]), "block", "left"), "ready")
        drop_staged(before)
        drop_staged(answers)
    if order > 1:
        weights[order] = _fitted(ready, order, order, bits, totals, weights)
    return Model(ready.withColumn("bits", F.lit(bits)), order, totals, weights)


def _fitted(ready: DataFrame, order: int, k: int, bits: int, totals: Totals, weights: np.ndarray) -> np.ndarray:
    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((BUCKETS, _BINS), np.int64)
        for row in _each(batches):
            block = Block.of(row, k)
            total += deleted_histogram(block, _counts_of(row, block, k, bits)[0], totals, weights, k)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"cell": pa.array(at), "n": pa.array(total.ravel()[at])})

    histogram = np.zeros(BUCKETS * _BINS, np.int64)
    for r in ready.select(*_TEXTS, *[f"counts_{j}" for j in range(1, k + 1)]).mapInArrow(fit, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():  # a fixed number of cells
        histogram[r.cell] = r.n
    return fit_weights(histogram.reshape(BUCKETS, _BINS))


def score(model: Model) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` of every row that the model was made from."""
    order, totals, weights = model.order, model.totals, model.weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            block = Block.of(row, order)
            counts, _ = _counts_of(row, block, order, row["bits"])
            known, base = counts[1] > 0, np.log10(totals.base(counts[1]))
            read = Automaton(block, counts, totals, weights).read(block)
            n = len(row["doc_id"])
            yield pa.RecordBatch.from_pydict({
                "doc_id": pa.array(row["doc_id"], pa.int64()), "held_out": pa.array(row["held_out"], pa.bool_()), "n_tokens": pa.array(np.bincount(block.doc, minlength=n).astype(np.int64)),
                "n_known": pa.array(np.bincount(block.doc, known[block.token], n).astype(np.int64)), "train_tokens": pa.array(np.full(n, totals.tokens, np.int64)),
                "base_score": pa.array(np.bincount(block.doc, base[block.token], n)), "score": pa.array(np.bincount(block.doc, read, n)),
            })

    return model.ready.mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def scores(docs: DataFrame, order: int = ORDER, tokens_in_block: int = TOKENS_IN_BLOCK, keys_in_shard: int = KEYS_IN_SHARD, fan_bits: int = FAN_BITS) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` of every row.

    Learned from rows whose ``crc32(doc_id as text) mod 10`` is not 0 (a null id is neither learned from nor
    held out). Null and empty texts are one end token. Equal rows are scored once each. No rows give none.
    """
    return score(learn(docs, order, tokens_in_block, keys_in_shard, fan_bits))
