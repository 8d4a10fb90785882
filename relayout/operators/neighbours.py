"""Texts beside the next one in the order of their ids. Only texts are dealt, once; grams are counted where two texts are together."""

from __future__ import annotations

from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship

#: Texts of a range of ids, about; letters that a number of four letters can tell apart; pairs of a batch.
ROWS, LETTERS, PAIRS = 4096, 1 << 16, 256


class Grams:
    """Counts of letter 4-grams as numbers. Letters are numbered as they come; where they are too many, from anew."""

    def __init__(self):
        self.numbers, self.used = np.full(0x110000, -1, dtype=np.int32), 0

    def _numbered(self, codes: np.ndarray) -> bool:
        new = np.unique(codes[self.numbers[codes] < 0])
        if self.used + len(new) > LETTERS:
            return False
        self.numbers[new] = np.arange(self.used, self.used + len(new))
        self.used += len(new)
        return True

    def counts(self, texts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray] | None:
        """(grams in order, how often each) of texts as code points, none if their letters are too many beside those known."""
        found = []
        for codes in texts:
            if not self._numbered(codes):
                return None
            x = self.numbers[codes].astype(np.uint64)
            found.append(x[:-3] << np.uint64(48) | x[1:-2] << np.uint64(32) | x[2:-1] << np.uint64(16) | x[3:])
        return np.unique(np.concatenate(found), return_counts=True)

    def forget(self) -> None:
        self.numbers[:], self.used = -1, 0


def plain(texts: list[np.ndarray]) -> Counter:
    return Counter(x[i : i + 4].tobytes() for x in texts for i in range(len(x) - 3))


def common(grams: Grams, own: list[np.ndarray], before: tuple | None, other: list[np.ndarray]) -> tuple:
    """(counts in own texts, counts in the others) of the grams that both have, and the others' counts, to be given as ``before`` with them."""
    after = grams.counts(other) if before is not None else None
    if after is None:
        grams.forget()
        before = grams.counts(own)
        after = grams.counts(other) if before is not None else None
    if after is None:
        grams.forget()
        a, b = plain(own), plain(other)
        met = [g for g in a if g in b]
        return np.array([a[g] for g in met], dtype=np.int64), np.array([b[g] for g in met], dtype=np.int64), None
    at = np.minimum(np.searchsorted(after[0], before[0]), len(after[0]) - 1)
    same = after[0][at] == before[0]
    return before[1][same], after[1][at[same]], after


def common_grams(docs: DataFrame, *, rows: int = ROWS) -> DataFrame:
    """(doc_id, m, m_next): of each id and the next, how often each has the 4-grams that both have, if there are any.

    From (doc_id, text) with texts of four letters or more; an id's rows count as one. Ids go by range; the rows of a range's last id
    go to the next range too, so every two neighbours meet in a task.
    """
    import pyarrow as pa

    ship(docs.sparkSession)
    ids = docs.select("doc_id").persist()
    ranges = max(1, -(-ids.count() // rows))
    found = ids.approxQuantile("doc_id", [p / ranges for p in range(1, ranges)], 0.1 / ranges) if ranges > 1 else []
    begin = np.array(sorted({int(x) for x in found}), dtype=np.int64)

    def ends(batches):
        most: dict = {}
        for b in batches:
            own = b.column(0).to_numpy(zero_copy_only=False)
            at = np.searchsorted(begin, own, side="right")
            for k in np.unique(at):
                most[int(k)] = max(most.get(int(k), -(1 << 63)), int(own[at == k].max()))
        yield pa.RecordBatch.from_arrays([pa.array(list(most), pa.int32()), pa.array(list(most.values()), pa.int64())], names=["at", "last"])

    met = sorted((r["at"], r["last"]) for r in ids.mapInArrow(ends, "at int, last long").groupBy("at").agg(F.max("last").alias("last")).collect())
    ids.unpersist()
    last = np.array([x for _, x in met[:-1]], dtype=np.int64)
    after = np.array([at for at, _ in met[1:]], dtype=np.int32)

    def deal(batches):
        for b in batches:
            own = b.column(0).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(begin, own, side="right").astype(np.int32)), *b.columns], names=["at", "doc_id", "text"])
            again = np.flatnonzero(np.isin(own, last))
            if len(again):
                to = after[np.searchsorted(last, own[again])]
                yield pa.RecordBatch.from_arrays([pa.array(to), *[c.take(pa.array(again)) for c in b.columns]], names=["at", "doc_id", "text"])

    def pairs(batches):
        made, grams, own, texts, before = [], Grams(), None, [], ()
        other, next_texts = None, []

        def batch():
            size = [len(x) for _, x, _ in made]
            offsets = pa.array(np.r_[0, np.cumsum(size)].astype(np.int32))
            keys = pa.array(np.concatenate([np.arange(n, dtype=np.int32) for n in size]))
            maps = [pa.MapArray.from_arrays(offsets, keys, pa.array(np.concatenate([m[k] for m in made]))) for k in (1, 2)]
            return pa.RecordBatch.from_arrays([pa.array([v for v, *_ in made], pa.int64()), *maps], names=["doc_id", "m", "m_next"])

        def ended():
            """The texts of ``other`` are complete."""
            nonlocal own, texts, before
            if own is not None:
                a, b, before = common(grams, texts, before, next_texts)
                if len(a):
                    made.append((own, a, b))
            else:
                before = None
            own, texts = other, next_texts

        for b in batches:
            for vid, text in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if vid != other:
                    if other is not None:
                        ended()
                    other, next_texts = vid, []
                    if len(made) >= PAIRS:
                        yield batch()
                        made.clear()
                next_texts.append(np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4"))
        if other is not None:
            ended()
        if made:
            yield batch()

    dealt = docs.select("doc_id", "text").mapInArrow(deal, "at int, doc_id long, text string").repartitionById(len(begin) + 1, F.col("at"))
    return dealt.sortWithinPartitions("doc_id").mapInArrow(pairs, "doc_id long, m map<int, long>, m_next map<int, long>")
