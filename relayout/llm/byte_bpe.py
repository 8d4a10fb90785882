"""Byte-level pair encoding by longest matches and backtracking; the ids equal those of merging pairs by rank.

Bytes become Latin-1 characters, so that a string automaton finds the longest token at a place. A token is taken if it may
stand beside the token before it; else the longest token that is a proper prefix of it is tried; when none is left, the
place is marked as a dead end and the token before is taken back. Two tokens may stand beside each other if building both by
ranks never joins a piece across the border; that is found on the chains of pieces that lie at the border and is memoised.

Defined results: null and empty texts have no ids and decode to the empty string; texts of any length are encoded whole;
equal texts have equal ids; an empty table gives an empty result. Only the id and the text are read.
"""

from __future__ import annotations

import base64
import hashlib
import re

import ahocorasick
import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, arrow_map, on_release

#: A match border of every usual pattern: a blank between two characters that are no white space.
BLANK = re.compile(r"(?<=\S) (?=\S)")
NEVER = 1 << 60
#: Pairs of tokens whose compatibility a worker remembers.
FITS = 400_000


class ByteBpe:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks = ranks
        self.bytes_of = {i: b for b, i in ranks.items()}
        self.pieces = regex.compile(pattern).findall
        self.automaton = ahocorasick.Automaton()
        for token, i in ranks.items():
            self.automaton.add_word(token.decode("latin-1"), i)
        self.automaton.make_automaton()
        self.shorter, self.right, self.left = {}, {}, {}
        for token, i in sorted(ranks.items(), key=lambda x: (len(x[0]), x[1])):
            self.shorter[i] = next((ranks[token[:k]] for k in range(len(token) - 1, 0, -1) if token[:k] in ranks), -1)
            if len(token) == 1:
                self.left[i] = self.right[i] = (i,)
            elif len(halves := self.by_ranks(token, i)) == 2:
                self.left[i] = (*self.left[halves[0]], i)
                self.right[i] = (*self.right[halves[1]], i)
            else:  # no merge makes it: nothing stands beside it
                self.left[i] = self.right[i] = ()
        self.sizes = np.zeros(max(self.bytes_of) + 1, dtype=np.int64)
        for i, token in self.bytes_of.items():
            self.sizes[i] = len(token)
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.letters = np.frombuffer(b"".join(self.bytes_of.get(i, b"") for i in range(len(self.sizes))), dtype=np.uint8)
        self.reach = max(map(len, ranks))  # no token is longer
        self.fits: dict[int, bool] = {}
        self.later = Memo(lambda chunk: self.packed_pieces(" " + chunk), 400_000)

    def packed_pieces(self, chunk: str) -> bytes:
        return b"".join(self.pack(self.encode_piece(piece.encode())) for piece in self.pieces(chunk))

    def by_ranks(self, piece: bytes, below: int = NEVER) -> list[int]:
        """Plain merging by ranks under ``below``: the definition."""
        parts = [piece[i : i + 1] for i in range(len(piece))]
        while len(parts) > 1:
            best, at = min((self.ranks.get(parts[i] + parts[i + 1], NEVER), i) for i in range(len(parts) - 1))
            if best >= below:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ranks[p] for p in parts]

    def beside(self, a: int, b: int) -> bool:
        """Whether the tokens a, b stay as they are when they meet."""
        key = a << 20 | b
        known = self.fits.get(key)
        if known is None:
            if len(self.fits) >= FITS:
                self.fits.clear()
            known = self.fits[key] = self._beside(self.right[a], self.left[b])
        return known

    def _beside(self, ends: tuple, starts: tuple) -> bool:
        if not ends or not starts:
            return False
        i = j = 0
        while True:
            grown_left = ends[i + 1] if i + 1 < len(ends) else NEVER
            grown_right = starts[j + 1] if j + 1 < len(starts) else NEVER
            across = self.ranks.get(self.bytes_of[ends[i]] + self.bytes_of[starts[j]], NEVER)
            if across < grown_left and across <= grown_right and across < NEVER:
                return False
            if grown_left == grown_right == NEVER:
                return True
            if grown_left <= grown_right:
                i += 1
            else:
                j += 1

    def longest(self, text: str, at: int) -> int:
        return next(self.automaton.iter_long(text[at : at + self.reach]))[1]

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        text, n = piece.decode("latin-1"), len(piece)
        if not n:
            return []
        open_at = bytearray(b"\1") * (n + 1)
        ids: list[int] = []
        at, token = 0, self.longest(text, 0)
        while True:
            end = at + len(self.bytes_of[token])
            if open_at[end] and (self.beside(ids[-1], token) if ids else self.left[token]):
                ids.append(token)
                at = end
                if at == n:
                    return ids
                token = self.longest(text, at)
            elif self.shorter[token] >= 0:
                token = self.shorter[token]
            else:
                open_at[at] = 0
                token = ids.pop()
                at -= len(self.bytes_of[token])

    @staticmethod
    def pack(ids: list[int]) -> bytes:
        return np.asarray(ids, dtype="<u4").tobytes()

    def encode_packed(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        chunks = BLANK.split(text)
        return self.packed_pieces(chunks[0]) + b"".join(map(self.later.__getitem__, chunks[1:]))

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.encode_packed(text), dtype="<u4").tolist()

    def decode_packed(self, packed: bytes) -> bytes:
        ids = np.frombuffer(packed, dtype="<u4")
        sizes = self.sizes[ids]
        ends = np.cumsum(sizes)
        if not len(ids):
            return b""
        at = np.repeat(self.starts[ids] - ends + sizes, sizes)
        return self.letters[at + np.arange(len(at))].tobytes()


def read_ranks(raw: bytes) -> dict[bytes, int]:
    return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, raw.splitlines()) if token}


_coders: dict[tuple[bytes, str], ByteBpe] = {}
on_release(__name__, _coders.clear)


def coder_of(raw: bytes, pattern: str) -> ByteBpe:
    """One coder a Python process and vocabulary, with its memos."""
    if (raw, pattern) not in _coders:
        _coders.clear()
        _coders[raw, pattern] = ByteBpe(read_ranks(raw), pattern)
    return _coders[raw, pattern]


def _vocabulary(df: DataFrame, ranks_path: str):
    with open(ranks_path, "rb") as f:
        return df.sparkSession.sparkContext.broadcast(f.read())


def encode(docs: DataFrame, ranks_path: str, pattern: str, *, text_col: str = "text", keep: list[str] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, ids array<int>, n_tokens of each row."""
    vocabulary = _vocabulary(docs, ranks_path)

    def batch(texts):
        coder = coder_of(vocabulary.value, pattern)
        ids = [np.frombuffer(coder.encode_packed(t), dtype="<u4").astype("<i4") for t in texts]
        return [ids, [len(x) for x in ids]]

    return arrow_map(docs, batch, [text_col], "ids array<int>, n_tokens long", keep=list(keep))


def decode(coded: DataFrame, ranks_path: str, pattern: str, *, ids_col: str = "ids", keep: list[str] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and the text of the ids; a null array gives null."""
    vocabulary = _vocabulary(coded, ranks_path)

    def batch(rows):
        coder = coder_of(vocabulary.value, pattern)
        return [[None if ids is None else coder.decode_packed(coder.pack(ids)).decode("utf-8", "replace") for ids in rows]]

    return arrow_map(coded, batch, [ids_col], "text string", keep=list(keep))


def round_trip(docs: DataFrame, ranks_path: str, pattern: str, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256): digests of the ids and of the bytes that they decode to."""
    vocabulary = _vocabulary(docs, ranks_path)

    def batch(texts):
        coder = coder_of(vocabulary.value, pattern)
        packed = [coder.encode_packed(t) for t in texts]
        return [
            [len(p) // 4 for p in packed],
            [hashlib.sha256(p).hexdigest() for p in packed],
            [hashlib.sha256(coder.decode_packed(p)).hexdigest() for p in packed],
        ]

    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    out = arrow_map(source, batch, ["text"], "n_tokens long, ids_sha256 string, decoded_sha256 string", keep=["id"])
    return out.withColumnRenamed("id", id_col)
