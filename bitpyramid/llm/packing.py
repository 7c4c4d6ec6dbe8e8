"""Packing documents into sequences: best-fit planned on the histogram of lengths.

The plan sees only how many pieces there are of each length, at most ``capacity`` numbers, so its
cost does not grow with the corpus. Pieces then take the planned slots by their rank within length.
"""

from __future__ import annotations

import json
import struct
import unicodedata
import zlib
from bisect import bisect_left, insort
from functools import lru_cache

import numpy as np
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from bitpyramid.llm.bytebpe import byte_alphabet
from bitpyramid.llm.common import map_rows, staged, texts_of

#: Words and parts of words that a task remembers; beyond it starts anew.
MEMO_WORDS = 400_000
#: Pieces of one length that a single sorted group of ranks may hold; more are dealt to more groups.
RANK_GROUP = 50_000


@lru_cache(maxsize=2)
def word_tokenizer(path: str) -> Tokenizer:
    """Special tokens' strings in a text are ordinary text."""
    made = Tokenizer.from_file(path)
    made.encode_special_tokens = True
    return made


class WordIds:
    """Ids of a text as little-endian 32-bit numbers, word by word: this vocabulary drops white space and never joins over it.

    Words not seen before are split by the tokenizer's pattern, and their parts merged by its model; the memory
    starts anew when full, which costs time only. Normalising and splitting here go by the tables of Python and
    ``regex``. Where these differ from the library's for a character, as for ones that only a newer Unicode
    knows, the library codes the whole text: each character beyond ASCII is tried once, alone and between letters.
    """

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.split = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]).findall
        self.library = word_tokenizer(path)
        self.tokenize, self.stand_ins = self.library.model.tokenize, dict(enumerate(byte_alphabet()))
        self.alike: dict[str, bool] = {}
        self.words: dict[str, bytes] = {}
        self.parts: dict[str, bytes] = {}

    def _part(self, part: str) -> bytes:
        got = np.array([t.id for t in self.tokenize(part.encode().decode("latin-1").translate(self.stand_ins))], "<u4").tobytes()
        self.parts[part] = got
        return got

    def by_library(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def trusted(self, text: str) -> bool:
        """Whether all characters of a text are normalised and split here as by the library."""
        known, used = self.alike, set(text)
        for c in used.difference(known):
            tried = f"a{c}b {c} A{c}B x{c}1 {c}{c}"
            known[c] = c.isascii() or unicodedata.category(c) != "Cn" and self._own(tried) == self.by_library(tried)
        return all(map(known.__getitem__, used))

    def coded(self, text: str) -> bytes:
        return self._own(text) if text.isascii() or self.trusted(text) else self.by_library(text)

    def _own(self, text: str) -> bytes:
        words, parts = self.words, self.parts
        if len(words) > MEMO_WORDS:
            words.clear()
        if len(parts) > MEMO_WORDS:
            parts.clear()
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("\u03a3", "\u03c3")
        split = text.lower().replace("\n", " ").split(" ")
        found = list(map(words.get, split))
        if None in found:
            for k, got in enumerate(found):
                if got is None:
                    word = split[k]
                    if (got := words.get(word)) is None:
                        got = words[word] = b"".join([parts.get(x) or self._part(x) for x in self.split(word)])
                    found[k] = got
        return b"".join(found)


def pieces(docs: DataFrame, path: str, capacity: int, end_id: int) -> DataFrame:
    """One row per piece: ``doc_id, piece, start, length, ids_crc32``. A document's ids end with ``end_id``."""

    def make():
        ids, end = WordIds(path), struct.pack("<I", end_id)

        def work(rows: dict) -> dict:
            out: dict[str, list] = {n: [] for n in ("doc_id", "piece", "start", "length", "ids_crc32")}
            for doc, text in zip(rows["doc_id"].to_pylist(), texts_of(rows["text"]), strict=True):
                coded = ids.coded(text) + end
                for k, at in enumerate(range(0, len(coded), 4 * capacity)):
                    part = coded[at : at + 4 * capacity]
                    for n, v in zip(out, (doc, k, at // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                        out[n].append(v)
            return out

        return work

    return map_rows(docs.select("doc_id", "text"), make, "doc_id long, piece int, start long, length long, ids_crc32 long")


def plan_best_fit(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Runs ``(length, first_rank, count, per_sequence, first_sequence, offset)``.

    Longest first, each into the fullest open sequence that still takes it, done for all equal
    sequences at once: sequences that hold the same are one group with a count.
    """
    runs: list[tuple[int, int, int, int, int, int]] = []
    open_by_room: dict[int, list[tuple[int, int]]] = {}  # room -> (first sequence, number of sequences)
    rooms: list[int] = []
    opened = 0

    def put(room: int, first: int, number: int) -> None:
        if room and number:
            if room not in open_by_room:
                insort(rooms, room)
                open_by_room[room] = []
            open_by_room[room].append((first, number))

    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        while left:
            at = bisect_left(rooms, length)
            if at == len(rooms):
                each = capacity // length
                full, rest = divmod(left, each)
                for number, held in ((full, each), (1, rest)):
                    if number and held:
                        runs.append((length, rank, number * held, held, opened, 0))
                        put(capacity - held * length, opened, number)
                        rank, opened = rank + number * held, opened + number
                left = 0
                continue
            room = rooms[at]
            first, number = open_by_room[room].pop()
            if not open_by_room[room]:
                del open_by_room[room], rooms[at]
            each = min(room // length, left)
            used = min(number, left // each)
            runs.append((length, rank, used * each, each, first, capacity - room))
            put(room, first + used, number - used)
            put(room - each * length, first, used)
            rank, left = rank + used * each, left - used * each
    return runs


def pack(cut: DataFrame, capacity: int) -> DataFrame:
    """Give each piece a ``sequence_id`` and an ``offset``; sequences are gapless from 0.

    ``cut`` needs ``doc_id, piece, length``. Ranks come from groups of bounded size, so a length that a
    third of all pieces share is ranked by many tasks.
    """
    spark = cut.sparkSession
    histogram = {r.length: r.n for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    runs = plan_best_fit(histogram, capacity)
    slots = F.broadcast(spark.createDataFrame(runs or [(0, 0, 0, 1, 0, 0)], "length long, first_rank long, run long, per_sequence long, first_sequence long, base long"))
    groups = max(1, max(histogram.values(), default=0) // RANK_GROUP + 1)
    dealt = cut.withColumn("_group", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(max(groups, 8))))
    before = Window.partitionBy("length").orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    starts = dealt.groupBy("length", "_group").agg(F.count("*").alias("_n")).withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    rank = F.row_number().over(Window.partitionBy("length", "_group").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = dealt.withColumn("_in_group", rank).join(starts, ["length", "_group"]).withColumn("_rank", F.col("_before") + F.col("_in_group"))
    within = F.col("_rank") - F.col("first_rank")
    held = ranked.join(slots, "length").where((within >= 0) & (within < F.col("run")))
    return held.select(
        *[c for c in cut.columns],
        (F.col("first_sequence") + F.floor(within / F.col("per_sequence"))).cast("long").alias("sequence_id"),
        (F.col("base") + within % F.col("per_sequence") * F.col("length")).cast("long").alias("offset"),
    )


def pack_documents(docs: DataFrame, path: str, capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32, sequence_id, offset`` for every piece of every row of ``docs``.

    A null text counts as empty; it still has its end id. Equal rows are packed once each. No rows give none.
    """
    return pack(staged(pieces(docs, path, capacity, end_id), "pieces"), capacity)
