"""Token counts by heap-and-linked-list pair merging over a piece vocabulary; no identifiers are made.

A text's symbols start as its characters. The adjacent pair whose joined piece has the best score is merged first (of equal
scores the leftmost), until no joined pair is a piece. The count is the initial symbols minus the merges, where a character
outside the vocabulary stands for as many symbols as it has UTF-8 bytes (byte fallback).

Defined results: null and empty texts count 0; a text of any length is counted whole, in n log n steps; equal texts have
equal counts; an empty table gives an empty result. Columns other than the id and the text are not read.
"""

from __future__ import annotations

import re
import struct
from heapq import heapify, heappop, heappush

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, arrow_map, on_release

SPACE = "▁"
# Fixed values of the public model format: piece kinds and field numbers.
NORMAL, BYTE = 1, 6
PIECES, TRAINER, NORMALIZER, BYTE_FALLBACK = 1, 2, 3, 35
PLACE = (1 << 40) - 1


def _fields(raw: bytes):
    """(number, value) of each field of a protocol-buffer message; integers or bytes."""

    def varint(at):
        value = shift = 0
        while True:
            byte = raw[at]
            value |= (byte & 127) << shift
            at, shift = at + 1, shift + 7
            if byte < 128:
                return value, at

    at = 0
    while at < len(raw):
        key, at = varint(at)
        kind = key & 7
        if kind == 0:
            value, at = varint(at)
        elif kind == 2:
            size, at = varint(at)
            value, at = raw[at : at + size], at + size
        else:
            size = 4 if kind == 5 else 8
            value, at = raw[at : at + size], at + size
        yield key >> 3, value


class PieceModel:
    """Scores of a byte-pair piece model and the switches of its normaliser."""

    def __init__(self, raw: bytes):
        self.scores: dict[str, float] = {}
        self.bytes_known = 0
        normalizer: dict[int, object] = {}
        trainer: dict[int, object] = {}
        for number, value in _fields(raw):
            if number == PIECES:
                piece = {1: b"", 2: b"\0\0\0\0", 3: NORMAL} | dict(_fields(value))
                if piece[3] == NORMAL:
                    self.scores[piece[1].decode()] = struct.unpack("<f", piece[2])[0]
                elif piece[3] == BYTE:
                    self.bytes_known += 1
                elif piece[3] > 3:
                    raise ValueError("models with user-defined or unused pieces are not supported")
            elif number == TRAINER:
                trainer = dict(_fields(value))
            elif number == NORMALIZER:
                normalizer = dict(_fields(value))
        if trainer.get(3, 1) != 2 or not trainer.get(BYTE_FALLBACK) or self.bytes_known != 256:
            raise ValueError("only byte-pair models with byte fallback are supported")
        if normalizer.get(2) or normalizer.get(4, 1) or not normalizer.get(5, 1) or trainer.get(24):
            raise ValueError("only identity normalisation that keeps white space is supported")
        self.prefix = SPACE if normalizer.get(3, 1) else ""


class PieceCounter:
    """``count(text)``: tokens of a whole text.

    Merges never reach across two neighbouring characters that are neighbours in no piece. A text is therefore cut before a
    space mark that follows something else (if no piece holds that), then between such neighbours, and equal parts are merged
    once.
    """

    def __init__(self, model: PieceModel):
        self.prefix = model.prefix
        order = {s: r for r, s in enumerate(sorted(set(model.scores.values()), reverse=True))}
        self.rank = {piece: order[s] for piece, s in model.scores.items()}
        self.near = {piece[i : i + 2] for piece in model.scores for i in range(len(piece) - 1)}
        if any(pair[1] == SPACE != pair[0] for pair in self.near):
            self.split = lambda text: [text]
        else:
            self.split = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+").findall
        self.segments = Memo(self.segment)
        self.runs = Memo(self.merge, 500_000)

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        return sum(map(self.segments.__getitem__, self.split(self.prefix + text.replace(" ", SPACE))))

    def segment(self, text: str) -> int:
        near, total, start = self.near, 0, 0
        for i in range(1, len(text)):
            if text[i - 1 : i + 1] not in near:
                total += self.runs[text[start:i]]
                start = i
        return total + self.runs[text[start:]]

    def merge(self, text: str) -> int:
        rank = self.rank.get
        symbols = [*text]
        n = count = len(symbols)
        before, after = [*range(-1, n - 1)], [*range(1, n + 1)]
        queued = [-1] * n  # the one valid heap entry of a symbol and the next: rank, then place
        heap = []
        for i in range(n - 1):
            r = rank(symbols[i] + symbols[i + 1])
            if r is not None:
                queued[i] = e = r << 40 | i
                heap.append(e)
        heapify(heap)
        while heap:
            e = heappop(heap)
            i = e & PLACE
            if queued[i] != e:
                continue  # one side has merged elsewhere meanwhile
            j = after[i]
            symbols[i] = joined = symbols[i] + symbols[j]
            symbols[j] = ""
            count -= 1
            queued[i] = queued[j] = -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                r = rank(joined + symbols[k])
                if r is not None:
                    queued[i] = e = r << 40 | i
                    heappush(heap, e)
            h = before[i]
            if h >= 0:
                r = rank(symbols[h] + joined)
                queued[h] = -1
                if r is not None:
                    queued[h] = e = r << 40 | h
                    heappush(heap, e)
        for s in symbols:
            if len(s) == 1 and s not in self.rank:
                count += len(s.encode()) - 1
        return count


_counters: dict[bytes, PieceCounter] = {}
on_release(__name__, _counters.clear)


def counter_of(raw: bytes) -> PieceCounter:
    """One counter a Python process and model, with its memo."""
    if raw not in _counters:
        _counters.clear()
        _counters[raw] = PieceCounter(PieceModel(raw))
    return _counters[raw]


def token_counts(docs: DataFrame, model_path: str, *, id_col: str = "doc_id", text_col: str = "text", limit: int = 4096) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of each row; the vocabulary file is read on the driver and sent once."""
    with open(model_path, "rb") as f:
        model = docs.sparkSession.sparkContext.broadcast(f.read())

    def batch(texts):
        count = counter_of(model.value).count
        return [[count(t) for t in texts]]

    text = F.col(text_col)
    source = docs.select(F.col(id_col).alias("id"), text.alias("text"), F.coalesce(F.octet_length(text), F.lit(0)).cast("long").alias("n_bytes"))
    out = arrow_map(source, batch, ["text"], "n_tokens long", keep=["id", "n_bytes"])
    return out.select(F.col("id").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
