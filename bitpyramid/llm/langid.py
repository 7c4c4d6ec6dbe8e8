"""Language identification by interpolated Kneser-Ney character models, one per language.

The models of all languages share sorted arrays of n-gram hashes: for each order the hashes of all
n-grams that any language has, with each language's log probability, and the hashes of contexts with
each language's backing-off weight. A text takes the language of the lowest cross-entropy per character.
"""

from __future__ import annotations

import sys
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import doc_bucket, map_rows, release

ORDER = 4
#: Labelled rows that a language is learned from, chosen by hash; a fifth of them calibrates the rejection.
ROWS_PER_LANGUAGE = 1500
#: Share of calibration rows that must pass, and the margin on top.
PASS_SHARE, MARGIN = 0.999, 1.3
#: Calibration rows without which a language only has the tolerated excess.
ENOUGH_TO_CALIBRATE = 20
#: Bits per character over the usual that never lead to a rejection: a clean text may quote another language.
TOLERATED = 2.5
_SPACE = 32
_STEP = np.uint64(0x9E3779B97F4A7C15)


def _letters() -> np.ndarray:
    """For each code point its lower-case letter, or a space."""
    table = np.full(sys.maxunicode + 1, _SPACE, np.uint32)
    for c in range(sys.maxunicode + 1):
        if chr(c).isalpha():
            low = chr(c).lower()
            table[c] = ord(low) if len(low) == 1 else c
    return table


_TABLE: list[np.ndarray] = []


def codes(text: str) -> np.ndarray:
    """Letters in lower case; everything between letters is one space, and so are both ends. Empty without a letter."""
    if not _TABLE:
        _TABLE.append(_letters())
    x = _TABLE[0][np.frombuffer(text.encode("utf-32-le", "replace"), "<u4")]
    x = np.r_[np.uint32(_SPACE), x, np.uint32(_SPACE)]
    x = x[~((x == _SPACE) & (np.r_[np.uint32(0), x[:-1]] == _SPACE))]
    return x if len(x) > 1 else x[:0]


def ngram_hashes(x: np.ndarray, order: int) -> np.ndarray:
    """Hash of the n-gram that begins at each place; the hash of its last n - 1 is computed alike."""
    h = np.zeros(max(0, len(x) - order + 1), np.uint64)
    for k in range(order):
        h = (h ^ x[k : k + len(h)].astype(np.uint64)) * _STEP
        h ^= h >> np.uint64(29)
    return h


def _find(keys: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.minimum(np.searchsorted(keys, h), max(0, len(keys) - 1))
    return at, (keys[at] == h) if len(keys) else np.zeros(len(h), bool)


class _Counts:
    """Counts of one language: n-grams of each order as rows of codes, Kneser-Ney counts below the highest order.

    The lowest order backs off to an even share for each of ``letters`` characters and one for all others.
    """

    def __init__(self, texts: list[np.ndarray], order: int, letters: int | None = None):
        # All texts one after the other, each behind a history of spaces; n-grams are told apart by their hashes.
        padded = [np.r_[np.full(order - 1, _SPACE, np.uint32), t[1:]] for t in texts if len(t)]
        x = np.concatenate([*padded, np.empty(0, np.uint32)])
        begin = np.cumsum([0, *(len(t) for t in padded)])[:-1]
        at = np.concatenate([np.empty(0, np.int64), *(np.arange(b, b + len(t) - order + 1) for b, t in zip(begin.tolist(), padded, strict=True))])
        self.orders: dict[int, dict] = {}
        for k in range(order, 0, -1):
            # Below the highest order an n-gram counts once for each different n-gram that it ends.
            keys, first, n = np.unique(ngram_hashes(x, k)[at], return_index=True, return_counts=True)
            at = at[first]
            rows = x[at[:, None] + np.arange(k)] if len(at) else np.empty((0, k), np.uint32)
            ones, twos = int((n == 1).sum()), int((n == 2).sum())
            discount = ones / (ones + 2 * twos) if ones and twos else 0.5
            context = self.hashes(rows[:, :-1]) if k > 1 else np.zeros(len(rows), np.uint64)
            contexts, where = np.unique(context, return_inverse=True)
            total = np.bincount(where, n, len(contexts))
            kinds = np.bincount(where, minlength=len(contexts))
            self.orders[k] = {"rows": rows, "keys": keys, "seen": (n - discount) / total[where], "contexts": contexts, "weight": discount * kinds / np.maximum(total, 1)}
            at = at + 1
        self.even = 1 / ((len(self.orders[1]["keys"]) if letters is None else letters) + 1)

    @staticmethod
    def hashes(rows: np.ndarray) -> np.ndarray:
        h = np.zeros(len(rows), np.uint64)
        for k in range(rows.shape[1]):
            h = (h ^ rows[:, k].astype(np.uint64)) * _STEP
            h ^= h >> np.uint64(29)
        return h

    def weight(self, k: int, contexts: np.ndarray) -> np.ndarray:
        """Share that a context of an order-k n-gram leaves to the order below; all of it if the context is unknown."""
        o = self.orders[k]
        at, known = _find(o["contexts"], contexts)
        return np.where(known, o["weight"][at] if len(o["weight"]) else 1.0, 1.0)

    def probability(self, rows: np.ndarray) -> np.ndarray:
        k = rows.shape[1]
        if k == 0:
            return np.full(len(rows), self.even)
        o = self.orders[k]
        at, known = _find(o["keys"], self.hashes(rows))
        context = self.hashes(rows[:, :-1]) if k > 1 else np.zeros(len(rows), np.uint64)
        return np.where(known, o["seen"][at] if len(o["seen"]) else 0.0, 0.0) + self.weight(k, context) * self.probability(rows[:, 1:])


@dataclass
class LanguageModels:
    languages: list[str]
    keys: dict[int, np.ndarray]
    log_p: dict[int, np.ndarray]
    contexts: dict[int, np.ndarray]
    log_weight: dict[int, np.ndarray]
    log_even: float = 0.0
    usual: np.ndarray | None = None
    allowed: np.ndarray | None = None

    @staticmethod
    def train(texts: dict[str, list[np.ndarray]], order: int = ORDER) -> LanguageModels:
        languages = sorted(texts)
        letters = len(np.unique(np.concatenate([np.empty(0, np.uint32), *(t for x in languages for t in texts[x])])))
        counts = [_Counts(texts[x], order, letters) for x in languages]
        made = LanguageModels(languages, {}, {}, {}, {}, log_even=-float(np.log2(letters + 1)))
        for k in range(1, order + 1):
            made.keys[k], first = np.unique(np.concatenate([c.orders[k]["keys"] for c in counts]), return_index=True)
            rows = np.concatenate([c.orders[k]["rows"] for c in counts])[first]
            made.log_p[k] = np.log2(np.stack([c.probability(rows) for c in counts], axis=1)).astype(np.float32)
            contexts = np.unique(np.concatenate([c.orders[k]["contexts"] for c in counts]))
            made.contexts[k] = contexts
            made.log_weight[k] = np.log2(np.maximum(np.stack([c.weight(k, contexts) for c in counts], axis=1), 1e-12)).astype(np.float32)
        return made

    def log_probabilities(self, x: np.ndarray) -> np.ndarray:
        """Per character after the first, and language."""
        order = max(self.keys)
        padded = np.r_[np.full(order - 1, _SPACE, np.uint32), x[1:]]
        out = np.zeros((len(x) - 1, len(self.languages)), np.float32)
        todo = np.arange(len(x) - 1)
        hashes = {k: ngram_hashes(padded[order - k :], k) for k in range(1, order + 1)}
        before = {k: ngram_hashes(padded[order - k :], k - 1)[: len(x) - 1] if k > 1 else np.zeros(len(x) - 1, np.uint64) for k in range(1, order + 1)}
        for k in range(order, 0, -1):
            at, known = _find(self.keys[k], hashes[k][todo])
            out[todo[known]] += self.log_p[k][at[known]]
            todo = todo[~known]
            if not len(todo):
                return out
            at, known = _find(self.contexts[k], before[k][todo])
            out[todo[known]] += self.log_weight[k][at[known]]
        out[todo] += self.log_even
        return out

    def cross_entropies(self, text: str | None) -> tuple[np.ndarray, int]:
        """Bits per character in each language, and the number of characters; no characters without a letter."""
        x = codes(text or "")
        if not len(x):
            return np.zeros(len(self.languages)), 0
        total, step = np.zeros(len(self.languages)), 1 << 18
        for at in range(0, len(x) - 1, step):
            from_ = max(0, at - max(self.keys) + 1)
            total += self.log_probabilities(x[from_ : at + step + 1])[at - from_ :].sum(axis=0, dtype=np.float64)
        return -total / (len(x) - 1), len(x) - 1

    def calibrate(self, texts: dict[str, list[str]]) -> None:
        """How far above a language's usual cross-entropy its own texts reach, by length."""
        n = len(self.languages)
        self.usual, self.allowed = np.full(n, np.nan), np.zeros(n)
        for i, language in enumerate(self.languages):
            found = [(e[i], k) for e, k in (self.cross_entropies(t) for t in texts.get(language, ())) if k]
            if found:
                e, k = np.array(found).T
                self.usual[i] = np.median(e)
            if len(found) >= ENOUGH_TO_CALIBRATE:
                self.allowed[i] = MARGIN * max(0.0, np.quantile((e - self.usual[i]) / self.spread(k), PASS_SHARE))

    @staticmethod
    def spread(n):
        return np.sqrt(1 / 200 + 1 / np.maximum(n, 1))

    def judge(self, text: str | None) -> tuple[str, float, float, bool]:
        """Language (``und`` without a letter), score, cross-entropy, and whether it is rejected."""
        if not self.languages:  # nothing was learned, so nothing can be told apart or rejected
            return "und", 0.0, 0.0, not len(codes(text or ""))
        e, n = self.cross_entropies(text)
        if not n:
            return "und", 0.0, 0.0, True
        best = int(np.argmin(e))
        score = 1 / np.exp2(np.minimum(n, 100) * (e[best] - e)).sum()
        rejected = self.allowed is not None and e[best] - self.usual[best] > max(TOLERATED, self.allowed[best] * self.spread(n))
        return self.languages[best], float(score), float(e[best]), bool(rejected)


def learn(docs: DataFrame, rows_per_language: int = ROWS_PER_LANGUAGE) -> LanguageModels:
    """Models from rows with a text and a language whose ``crc32(doc_id) mod 4`` is not 2; bounded per language."""
    known = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull() & (doc_bucket("doc_id", 4) != 2)).select("doc_id", "lang", "text")
    rows = known.groupBy("lang").agg(F.count("*").alias("n")).collect()  # one row a language
    if not rows:
        return LanguageModels([], {}, {}, {}, {})
    share = F.coalesce(*[F.when(F.col("lang") == r.lang, F.lit(min(1.0, rows_per_language / r.n))) for r in rows])
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) / 1e6
    sample = known.where(place < share).select("lang", "text", (F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(5)) == 0).alias("calibrates")).collect()
    own: dict[str, list] = {r.lang: [] for r in rows}
    check: dict[str, list] = {r.lang: [] for r in rows}
    for lang, text, calibrates in {(r.lang, r.text, r.calibrates) for r in sample}:
        (check if calibrates and rows_per_language > 1 else own)[lang].append(text)
    models = LanguageModels.train({k: [codes(t) for t in sorted(v or check[k])] for k, v in own.items()})
    models.calibrate(check)
    del sample, own, check
    release()  # the driver keeps the models only
    return models


def identify(docs: DataFrame, models: LanguageModels, prefix: str = "") -> DataFrame:
    """``docs`` with ``lang_pred, score, cross_entropy, rejected``; the language is judged from the text alone.

    Null texts and texts without a letter are ``und``, with score 0, and rejected. ``prefix`` goes before the
    new names; columns of ``docs`` with these names are replaced.
    """
    kinds = {f"{prefix}lang_pred": "string", f"{prefix}score": "double", f"{prefix}cross_entropy": "double", f"{prefix}rejected": "boolean"}
    names = [c for c in docs.columns if c not in kinds]

    def work(rows: dict) -> dict:
        judged = [models.judge(t) for t in rows["text"].to_pylist()]
        return {n: rows[n] for n in names} | {n: [j[i] for j in judged] for i, n in enumerate(kinds)}

    kept = docs.select(*[F.col(f"`{n}`") for n in names])
    schema = [f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema] + [f"`{n}` {k}" for n, k in kinds.items()]
    return map_rows(kept, lambda: work, ", ".join(schema))


def predicted(docs: DataFrame, models: LanguageModels | None = None) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, cross_entropy, rejected`` of every row.

    Null texts and texts without a letter are ``und`` with score 0; so is every text if nothing was learned. A
    null id is not held out, and not learned from. Equal rows are judged once each.
    """
    held = F.coalesce(doc_bucket("doc_id", 4) == 2, F.lit(False))
    return identify(docs.select("doc_id", held.alias("held_out"), "text"), models or learn(docs)).drop("text")
