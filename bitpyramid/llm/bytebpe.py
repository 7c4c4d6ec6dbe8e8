"""Byte-level BPE through the tokenizers library: encoding with offsets, and decoding.

A rank file becomes a vocabulary over the 256 printable stand-ins of bytes. Every split of a
token into two tokens is a merge, ordered by the token's rank, which is the rule a rank file
implies. Nulls count as empty texts; an empty text has no ids.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from functools import lru_cache

import numpy as np
from bitpyramid import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Regex, Tokenizer, models, pre_tokenizers

from bitpyramid.llm.common import map_rows, texts_of

#: Segments kept per worker between texts; a full memory starts anew, which costs time only.
MEMO_SEGMENTS = 400_000
_SEGMENT = re.compile(r"[ \n]*[^ \n]+|[ \n]+")
_OTHER_SPACE = re.compile(r"[^\S \n]")


@lru_cache(maxsize=1)
def byte_alphabet() -> list[str]:
    """For each byte its printable stand-in: itself where Latin-1 prints it, else the next code point from 256."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(spare)) for b in range(256)]


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(None, map(bytes.strip, f)))}


@lru_cache(maxsize=4)
def tokenizer_from_ranks(path: str, pattern: str) -> Tokenizer:
    ranks, alphabet = read_ranks(path), byte_alphabet()
    shown = {token: "".join(alphabet[b] for b in token) for token in ranks}
    merges = [
        (shown[token[:cut]], shown[token[cut:]])
        for token in sorted(ranks, key=ranks.get)
        for cut in range(1, len(token))
        if token[:cut] in ranks and token[cut:] in ranks
    ]
    made = Tokenizer(models.BPE(vocab={shown[t]: r for t, r in ranks.items()}, merges=merges, ignore_merges=True))
    made.pre_tokenizer = pre_tokenizers.Sequence(
        [pre_tokenizers.Split(Regex(pattern), "isolated"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)]
    )
    return made


@lru_cache(maxsize=4)
def byte_table(path: str) -> dict[int, bytes]:
    """Id to bytes, by reversing the stand-ins of the tokenizer's own vocabulary."""
    back = {c: b for b, c in enumerate(byte_alphabet())}
    return {i: bytes(back[c] for c in shown) for shown, i in tokenizer_from_ranks(path, _tokenizer_assets.PATTERN).get_vocab().items()}


def segments(text: str) -> list[str]:
    """Pieces that encode alone as they do inside the text: each begins where white space follows other text."""
    return [text] if _OTHER_SPACE.search(text) else _SEGMENT.findall(text)


class Encoder:
    """Encodes texts segment by segment, remembering segments it has seen, with the offsets of ids; and decodes ids."""

    def __init__(self, path: str, pattern: str):
        self.model, self.table = tokenizer_from_ranks(path, pattern).model, byte_table(path)
        self.bytes_of = [self.table.get(i, b"") for i in range(max(self.table) + 1)]
        self.size = np.array([len(b) for b in self.bytes_of], np.int64)
        self.shown = {i: str(i).encode() for i in self.table}
        self.to_stand_ins = dict(enumerate(byte_alphabet()))
        self.matches = regex.compile(pattern).findall
        self.memo: dict[str, tuple[bytes, bytes]] = {}

    def _coded(self, segment: str) -> tuple[bytes, bytes]:
        """Ids as 32-bit numbers, and in decimal."""
        stand_ins, tokenize = self.to_stand_ins, self.model.tokenize
        ids = [t.id for match in self.matches(segment) for t in tokenize(match.encode().decode("latin-1").translate(stand_ins))]
        got = self.memo[segment] = (np.array(ids, "<u4").tobytes(), b",".join([self.shown[i] for i in ids]))
        return got

    def encode(self, text: str) -> tuple[np.ndarray, bytes]:
        """Ids of a text, and the same in decimal with commas."""
        memo = self.memo
        if len(memo) > MEMO_SEGMENTS:
            memo.clear()
        parts = segments(text)
        found = list(map(memo.get, parts))
        if None in found:
            found = [memo.get(part) or self._coded(part) for part in parts]
        if len(parts) == 1:
            memo.pop(text, None)
        return np.frombuffer(b"".join([f[0] for f in found]), "<u4").astype(np.int64), b",".join([f[1] for f in found])

    def offsets(self, text: str, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per id where it starts and ends in characters, and where it starts in bytes; ids that share a character have its whole span."""
        end = np.cumsum(self.size[ids])
        begin = end - self.size[ids]
        raw = text.encode("utf-8", "surrogatepass")
        if len(raw) == len(text):  # a byte a character
            return begin, end, begin
        starts = np.frombuffer(raw, np.uint8) & 0xC0 != 0x80
        character = np.cumsum(starts)
        return character[begin] - 1, character[end - 1], begin

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids.tolist()))


def encode(docs: DataFrame, path: str, pattern: str = _tokenizer_assets.PATTERN, text: str = "text") -> DataFrame:
    """Add ``ids``, and per id ``char_start``, ``char_end`` (code points) and ``byte_start`` (UTF-8).

    A character that several ids share has the same character span in each of them.
    """

    def work(rows: dict) -> dict:
        tokenizer, table = tokenizer_from_ranks(path, pattern), byte_table(path)
        coded = tokenizer.encode_batch(texts_of(rows[text]), add_special_tokens=False)
        size = [[len(table[i]) for i in c.ids] for c in coded]
        return {n: rows[n] for n in keep} | {
            "ids": [c.ids for c in coded],
            "char_start": [[a for a, _ in c.offsets] for c in coded],
            "char_end": [[b for _, b in c.offsets] for c in coded],
            "byte_start": [(np.cumsum(s) - s).tolist() for s in size],
        }

    keep = [c for c in docs.columns if c not in {"ids", "char_start", "char_end", "byte_start"}]
    kept = docs.select(*[F.col(f"`{c}`") for c in keep])
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema] + [f"{n} array<int>" for n in ("ids", "char_start", "char_end", "byte_start")])
    return map_rows(kept, lambda: work, schema)


def decode(coded: DataFrame, path: str, ids: str = "ids") -> DataFrame:
    """Add ``decoded_bytes`` and ``decoded`` (a cut character at either end becomes U+FFFD). Unknown ids raise; null ids give empty."""

    def work(rows: dict) -> dict:
        table = byte_table(path)
        whole = [b"".join([table[i] for i in x or ()]) for x in rows[ids].to_pylist()]
        return {n: rows[n] for n in keep} | {"decoded_bytes": pa.array(whole, pa.binary()), "decoded": [b.decode("utf-8", "replace") for b in whole]}

    keep = [c for c in coded.columns if c not in {"decoded_bytes", "decoded"}]
    kept = coded.select(*[F.col(f"`{c}`") for c in keep])
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema] + ["decoded_bytes binary", "decoded string"])
    return map_rows(kept, lambda: work, schema)


def coded_digests(docs: DataFrame, path: str, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256, offsets_crc32`` of every row: its ids, the bytes that they decode to and their offsets, as digests.

    Offsets: for all ids their first character, then for all of them the one after their last, as little-endian
    64-bit numbers. Null and empty texts have no ids; equal rows come once each.
    """

    def make():
        encoder = Encoder(path, pattern)

        def work(rows: dict) -> dict:
            out: dict[str, list] = {n: [] for n in ("n_tokens", "ids_sha256", "decoded_sha256", "offsets_crc32")}
            for text in texts_of(rows["text"]):
                ids, shown = encoder.encode(text)
                first, last, _ = encoder.offsets(text, ids)
                for n, v in zip(out, (len(ids), hashlib.sha256(shown).hexdigest(), hashlib.sha256(encoder.decode(ids)).hexdigest(), zlib.crc32(last.tobytes(), zlib.crc32(first.tobytes()))), strict=True):
                    out[n].append(v)
            return out | {"doc_id": rows["doc_id"]}

        return work

    return map_rows(docs.select("doc_id", "text"), make, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, offsets_crc32 long")
