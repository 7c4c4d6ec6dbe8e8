"""Toxicity of texts behind disguise: a noisy channel restores words, then learned word evidence scores them.

Words that look disguised (digits or signs for letters, letters set apart, letters repeated) become a
lattice of what they may stand for; a Viterbi search under a character trigram model picks the reading.
Evidence is learned from all labelled rows: words and word beginnings that stand in toxic texts beyond
doubt. What the words of a text say adds up, as the chance that not all of it misleads.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import doc_bucket, drop_staged, map_rows, parts_of, release, staged, texts_of
from bitpyramid.llm.linededup import sieve_of, sifted
from bitpyramid.llm.simhash import keep_one

#: Standard errors that separate evidence from chance.
CERTAINTY = 3.0
#: Lengths of word beginnings that count as evidence besides whole words.
BEGINNINGS = (4, 5, 6)
# What a sign may stand for.
STANDS_FOR = {
    "0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g",
    "@": "a", "$": "s", "!": "il", "|": "il", "+": "t", "(": "c", "<": "c", "{": "c", "[": "c", "€": "e", "£": "l", "¥": "y", "§": "s", "¡": "i",
}
SEPARATORS = ".-_*~'`^,:;/\\ \t#%&=\""
#: Costs in bits: a sign as a letter, a repeated letter that goes, a separator that goes, a sign that goes.
SIGN, REPEAT, SEPARATE, DROP = 1.0, 0.5, 0.5, 14.0
#: Costs of a masking star as a letter, and of dropping one of two equal letters.
MASKED, PAIR = 3.0, 5.0
_WORD = re.compile(r"[^\W\d_]+")
#: Letters set apart, from the first sign between them on: there are fewer signs than letters to begin at.
_SPACED = re.compile(r"[.\-_*~ ](?<=(?<!\S)[^\W_].)[.\-_*~ ]?(?:[^\W_][.\-_*~ ]{1,2})+[^\W_](?=[\s.,!?;:]|$)")
_PUNCTUATION = ".,;:!?\"'()|"
_RUN = re.compile(r"(.)\1\1")
_MEMO = 100_000
#: Counts that a task holds before it hands them on.
HELD = 400_000
#: Similarity from which a labelled row is a copy of another.
COPY = 0.8


@dataclass
class CharacterModel:
    """Trigrams of letters within words, interpolated with bigrams and a uniform share."""

    counts: dict[str, int] = field(default_factory=dict)
    _bits: dict[str, float] = field(default_factory=dict)

    def bits(self, context: str, letter: str) -> float:
        """Cost of ``letter`` (``$`` ends a word) after two characters (``^`` before a word)."""
        key = context + letter
        if (got := self._bits.get(key)) is None:
            c = self.counts.get
            tri = (c(key, 0) / c(context + "*", 1)) if context + "*" in self.counts else 0.0
            bi = (c(context[1] + letter, 0) / c(context[1] + "*", 1)) if context[1] + "*" in self.counts else 0.0
            got = self._bits[key] = -math.log2(0.8 * tri + 0.15 * bi + 0.05 / 100)
        return got

    @classmethod
    def of(cls, trigrams: Iterable[tuple[str, int]]) -> CharacterModel:
        """From the counts of all padded trigrams; those of shorter contexts are their sums."""
        made: Counter = Counter()
        for t, n in trigrams:
            for key in (t, t[:2] + "*", t[1:], t[1] + "*"):
                made[key] += n
        return cls(dict(made))

    @staticmethod
    def events(word: str, n: int, into: Counter) -> None:
        padded = f"^^{word}$"
        for i in range(2, len(padded)):
            into[padded[i - 2 : i + 1]] += n
            into[padded[i - 2 : i] + "*"] += n
            into[padded[i - 1 : i + 1]] += n
            into[padded[i - 1] + "*"] += n


def lattice(token: str) -> list[list[tuple[str, float]]]:
    """For each character its readings and their costs; the empty reading drops it."""
    arcs: list[list[tuple[str, float]]] = []
    for i, c in enumerate(token):
        if c.isalpha():
            arcs.append([(c, 0.0)] + [("", REPEAT if c * 3 in token else PAIR)] * bool(i and token[i - 1] == c))
        elif c in STANDS_FOR:
            arcs.append([(x, SIGN) for x in STANDS_FOR[c]] + [("", DROP)])
        elif c == "*" and i and token[i - 1] != "*":
            arcs.append([("", SEPARATE), *((x, MASKED) for x in "aeiou")])
        else:
            arcs.append([("", SEPARATE if c in SEPARATORS else DROP)])
    return arcs


def restore(token: str, model: CharacterModel) -> str:
    """The cheapest reading of a disguised token, a word of letters."""
    states: dict[str, tuple[float, str]] = {"^^": (0.0, "")}
    for arcs in lattice(token):
        following: dict[str, tuple[float, str]] = {}
        for state, (cost, word) in states.items():
            for letter, extra in arcs:
                to, total = (state, cost + extra) if not letter else (state[1] + letter, cost + extra + model.bits(state, letter))
                if to not in following or total < following[to][0]:
                    following[to] = (total, word + letter)
        states = following
    return min(((cost + model.bits(state, "$"), word) for state, (cost, word) in states.items()), default=(0.0, ""))[1]


def spaced(low: str) -> list[str]:
    """Stretches of three or more single letters set apart by one or two signs or blanks."""
    return [low[m.start() - 1 : m.end()] for m in _SPACED.finditer(low)]


class Restorer:
    """Words of a text as they are meant: plain words as they stand, disguised ones restored."""

    def __init__(self, model: CharacterModel):
        self.model, self.memo = model, {}

    def words(self, text: str) -> set[str]:
        low = text.lower()
        tokens = set(low.split())  # no word goes beyond one
        found = set(filter(str.isalpha, tokens))
        strange = []
        for token in tokens - found:
            if (core := token.strip(_PUNCTUATION)).isalpha():
                found.add(core)
                if _RUN.search(core):
                    strange.append(token)
            else:
                found.update(_WORD.findall(token))
                strange.append(token)
        if _RUN.search(" ".join(found)):
            strange += [w for w in found if _RUN.search(w)]
        strange += spaced(low)
        for token in strange:
            if (word := self.memo.get(token)) is None:
                if len(self.memo) > _MEMO:
                    self.memo.clear()
                word = ""
                if any(c.isalpha() or c in STANDS_FOR for c in token):
                    word = restore(token, self.model)
                    # A sign at an end may be punctuation.
                    core = token.strip(_PUNCTUATION)
                    if core != token:
                        word += " " + restore(core, self.model)
                self.memo[token] = word
            found.update(word.split())
        return found


def evidence_of(words: set[str]) -> set[str]:
    out = {"=" + w for w in words}
    for n in BEGINNINGS:
        out.update(w[:n] for w in words if len(w) > n)
    return out


def heads_of(evidence: Iterable[str]) -> frozenset[str]:
    """How the words begin that may hold any of the evidence."""
    return frozenset([k.removeprefix("=")[: min(BEGINNINGS)] for k in evidence])


def spoken(words: set[str], heads: frozenset[str]) -> set[str]:
    """The words that begin as evidence does."""
    n = min(BEGINNINGS)
    return {w for w in words if w[:n] in heads}


def lower_bound(yes: float, no: float, z: float = CERTAINTY) -> float:
    """Wilson's lower bound of the share of yes."""
    n = yes + no
    p = yes / n
    return (p + z * z / (2 * n) - z * math.sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n)


@dataclass
class ToxicityModel:
    characters: CharacterModel
    evidence: dict[str, float]
    base: float = 0.0

    def __post_init__(self):
        self.heads = heads_of(self.evidence)

    def score(self, words: set[str]) -> float:
        """The chance that not all evidence misleads: words count by the strongest that they say, each evidence once."""
        get, found = self.evidence.get, {}
        for w in spoken(words, self.heads):
            key = "=" + w
            best = get(key)
            for n in BEGINNINGS:
                if len(w) > n and (p := get(w[:n])) and (not best or p > best):
                    key, best = w[:n], p
            if best:
                found[key] = best
        return 1 - math.prod(1 - p for _, p in sorted(found.items())) if found else self.base


def _trigrams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``key, n``: trigrams of letters in the words (``^^`` before a word, ``$`` after it) of a column of texts."""
    held: Counter = Counter()

    def out() -> pa.RecordBatch:
        keys = ["".join(map(chr, (k >> 42, k >> 21 & 0x1FFFFF, k & 0x1FFFFF))) for k in held]
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(list(held.values()), pa.int64())], names=["key", "n"])

    for whole in batches:
        for batch in parts_of(whole, ("text",)):
            words = [w for t in texts_of(batch.column(0)) for w in _WORD.findall(t.lower())]
            c = np.frombuffer(("^^" + "$^^".join(words) + "$").encode("utf-32-le"), "<u4").astype(np.int64) if words else np.empty(2, np.int64)
            last = c[2:]
            keys, n = np.unique((c[:-2] << 42 | c[1:-1] << 21 | last)[last != ord("^")], return_counts=True)
            for k, m in zip(keys.tolist(), n.tolist(), strict=True):
                held[k] += m
        if len(held) > HELD:
            yield out()
            held.clear()
    yield out()


def _counted(batches: Iterator[pa.RecordBatch], found_in: Callable[[str], Iterable[str]]) -> Iterator[pa.RecordBatch]:
    """``key, n``: in how many texts each key is found."""
    held: Counter = Counter()

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], names=["key", "n"])

    for whole in batches:
        for batch in parts_of(whole, ("text",)):
            for text in texts_of(batch.column(0)):
                held.update(found_in(text))
                if len(held) > HELD:
                    yield out()
                    held.clear()
    yield out()
    held.clear()
    release()


def _without_copies(rows: DataFrame) -> DataFrame:
    """Labelled rows without near copies of one before, by id, with the same label: copies must not repeat their evidence.

    Texts are near copies as in ``simhash.keep_one``, from an exact similarity of ``COPY`` on.
    """
    return keep_one(rows, words_in_shingle=5, similarity=COPY, within="toxic")


def learn(docs: DataFrame, labels: DataFrame) -> ToxicityModel:
    """From all rows with a label whose ``crc32(doc_id) mod 5`` is not 0.

    Repeated labels of a document count once; contradictory ones count as toxic. Evidence is counted in the toxic
    rows first, and in the others for what is in enough toxic ones; only what passes the test is collected.
    """
    known = labels.where(F.col("toxic").isNotNull() & (doc_bucket("doc_id", 5) != 0)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    known = staged(known.withColumn("line", F.xxhash64("doc_id")), "known")
    # Texts without a label are told by a sieve, so few of them travel to the join.
    rows = docs.where(doc_bucket("doc_id", 5) != 0).select("doc_id", F.xxhash64("doc_id").alias("line"), "text")
    labelled = sifted(rows, "line", sieve_of(known.select("line"))).drop("line").join(known.drop("line").hint("merge"), "doc_id")
    labelled = staged(labelled.select("doc_id", "text", "toxic"), "labelled")
    rows = staged(_without_copies(labelled), "learned")
    drop_staged(labelled)

    schema = "key string, n long"

    def fetched(counts: DataFrame) -> Iterator[tuple[str, int]]:
        table = counts.toArrow()
        return zip(table.column("key").to_pylist(), table.column("n").to_pylist(), strict=True)

    def summed(counts: DataFrame) -> DataFrame:
        return counts.groupBy("key").agg(F.sum("n").alias("n"))

    characters = CharacterModel.of(fetched(summed(rows.select("text").mapInArrow(_trigrams, schema))))  # trigrams of letters

    def evidence(of: frozenset[str] | None = None) -> Callable:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words, heads = Restorer(characters).words, heads_of(of or ())
            return _counted(batches, lambda t: evidence_of(words(t)) if of is None else evidence_of(spoken(words(t), heads)) & of)

        return run

    texts = {toxic: rows.where(F.col("toxic") == toxic if toxic else F.col("toxic") != 1).select("text") for toxic in (0, 1)}
    yes = dict(fetched(summed(texts[1].mapInArrow(evidence(), schema)).where(F.col("n") > CERTAINTY**2)))
    no = dict(fetched(summed(texts[0].mapInArrow(evidence(frozenset(yes)), schema)))) if yes else {}
    totals = rows.agg(F.count("*").alias("n"), F.sum("toxic").alias("yes")).first()
    strong = {k: (b, n) for k, n in yes.items() if n > no.get(k, 0) and (b := lower_bound(n, no.get(k, 0))) >= 0.5}
    # A beginning says something of its own only where its words are not nearly all one word that says so already.
    by_word = {w[1 : n + 1]: yes for n in BEGINNINGS for yes, w in sorted((yes, w) for w, (_, yes) in strong.items() if w[0] == "=")}
    strong = {k: b for k, (b, yes) in strong.items() if k[0] == "=" or yes - by_word.get(k, 0) > CERTAINTY**2}
    share = (totals.yes or 0) / totals.n if totals.n else 0.0
    del yes, no, by_word
    release()  # the driver keeps the model only
    return ToxicityModel(characters, strong, min(0.49, share / 4))


def score(docs: DataFrame, model: ToxicityModel, prefix: str = "") -> DataFrame:
    """``docs`` with ``score`` (0 to 1) and ``predicted`` (1 from 0.5), ``prefix`` before these names.

    Null and empty texts get the base score. Columns of ``docs`` with the new names are replaced.
    """
    new = [f"{prefix}score", f"{prefix}predicted"]
    names = [c for c in docs.columns if c not in new]

    def make():
        restorer = Restorer(model.characters)

        def work(rows: dict) -> dict:
            got = [model.score(restorer.words(t or "")) for t in rows["text"].to_pylist()]
            return {n: rows[n] for n in names} | dict(zip(new, (got, [int(s >= 0.5) for s in got]), strict=True))

        return work

    kept = docs.select(*[F.col(f"`{n}`") for n in names])
    schema = [f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema] + [f"`{new[0]}` double", f"`{new[1]}` int"]
    return map_rows(kept, make, ", ".join(schema))


def scored(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every row; a text is judged by itself alone.

    Null and empty texts get the base score; a null id is not held out, and not learned from. Equal rows are
    scored once each. Without labels every text gets 0.
    """
    held = F.coalesce(doc_bucket("doc_id", 5) == 0, F.lit(False))
    return score(docs.select("doc_id", held.alias("held_out"), "text"), learn(docs, labels)).drop("text")
