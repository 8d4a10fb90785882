"""Language-model scores by online logistic context mixing over bits, beside an add-one word model.

``bit_mixing`` predicts a text bit by bit from hashed contexts; a text's score is the sum of the bits' log10 chances, and of the chance at
every word that the text ends there or goes on. All training texts are learned from, online and in every task on its own; the tasks' counts are
summed slot by slot, in pieces, and their weights averaged by what they saw. A few tasks of bounded number learn, so that what they
send stays small beside the texts.

The add-one model needs every word's count: a table of all training words, joined to the rare words of the texts; frequent words, up to a
bounded number, go along with the scoring. That table grows with the corpus, and no task or driver holds more than the bounded tables.

Defined results: null and empty texts consist of the end alone; words of any length are coded whole; without training texts all
counts are 0, every bit is about even and the end's chance a half; rows with equal ids stand for themselves each; an empty table gives an
empty result. Only the id and the text are read.
"""

from __future__ import annotations

from collections import Counter
from itertools import compress, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import ship
from . import bit_mixing as mixing
from .common import arrow_map, begin, held_out, portions, relieve, stored

#: Words that go along with the scoring at most, and the least count of one.
FREQUENT, LEAST = 400_000, 4
#: Slots of a piece of the tables; partitions of the texts that one task learns from at least, where there are many, and bytes, where there are few.
PIECE, TOGETHER, LESSON = 1 << 18, 16, 8_000_000
MODEL = -1


def tokens(text: bytes | None) -> list[bytes]:
    return (text or b"").lower().split()


def spoken(words: list[bytes]) -> bytes:
    """What is coded of a text: its words, each with a blank after it."""
    return b" ".join(words) + b" " if words else b""


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(word binary, n): counted in each task, flushed before it grows too large, then summed."""
    ship(docs.sparkSession)

    def run(batches):
        counts: Counter = Counter()

        def flush():
            made = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
            counts.clear()
            return made

        for batch in batches:
            for text in batch.column(0):
                counts.update(tokens(text.as_py()))
                if len(counts) > 500_000:
                    yield flush()
        yield flush()

    return docs.select(F.col(text_col).cast("binary")).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def follows(words: DataFrame) -> np.ndarray:
    """How often bytes follow in all words, each as often as it occurs; at most as many rows as ``mixing.Code`` has places."""
    ship(words.sparkSession)

    def run(batches):
        total = np.zeros(mixing.ROWS << 8)
        for batch in batches:
            for part in portions(batch, ["word"]):
                if part.num_rows:
                    total += mixing.follows_of(part.column(0).to_pylist(), part.column(1).to_numpy())
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some].astype(np.int64))], names=["place", "n"])

    found = words.select("word", "n").mapInArrow(run, "place int, n long").groupBy("place").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(mixing.ROWS << 8)
    out[found.column("place").to_numpy()] = found.column("n").to_numpy()
    return out


def pieces() -> list[tuple[int, int]]:
    """(context, first slot) of each piece of the tables."""
    return [(i, start) for i, bits in enumerate(mixing.SLOT_BITS) for start in range(0, 1 << bits, PIECE)]


def squeezed(counts: np.ndarray) -> bytes:
    """Counts byte by byte, low bytes first, compressed: most are small."""
    return pa.compress(np.ascontiguousarray(counts.view(np.uint8).reshape(-1, 4).T).tobytes(), codec="zstd", asbytes=True)


def unsqueezed(raw: bytes, size: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(raw, decompressed_size=4 * size, codec="zstd", asbytes=True), dtype=np.uint8)
    return np.ascontiguousarray(planes.reshape(4, size).T).view(np.uint32).ravel()


def learned(texts: DataFrame, code: mixing.Code) -> DataFrame:
    """(piece, payload): what each task learned from its texts, the counts in pieces and the rest under ``MODEL``."""
    ship(texts.sparkSession)
    shared = texts.sparkSession.sparkContext.broadcast(code)

    def run(batches):
        begin(__name__)
        learner = mixing.Learner(shared.value)
        for batch in batches:
            for part in portions(batch, [0]):
                for block, _ in mixing.blocks_of([spoken(tokens(t)) for t in part.column(0).to_pylist()], shared.value):
                    learner.learn(block)
        names = ["piece", "payload"]
        if learner.model.seen:
            yield pa.RecordBatch.from_arrays([pa.array([MODEL], pa.int32()), pa.array([learner.model.pack()], pa.binary())], names=names)
            learner.states.clear()
            for number, (i, start) in enumerate(pieces()):
                own = learner.counts[i][2 * start : 2 * (start + PIECE)]
                if own.any():
                    yield pa.RecordBatch.from_arrays([pa.array([number], pa.int32()), pa.array([squeezed(own)], pa.binary())], names=names)
        del learner
        relieve()

    return texts.mapInArrow(run, "piece int, payload binary")


def merged(parts: DataFrame) -> DataFrame:
    """(piece, payload, tallies) summed over the tasks, one row a time: states of the slots and what they are worth, or the model's sums."""

    def run(batches):
        begin(__name__)
        last, total = None, None

        def close():
            if last == MODEL:
                out = [total.tobytes()], [b""]
            else:
                counts = np.minimum(total, 0xFFFFFFFF).astype(np.uint32).reshape(-1, 2)
                out = [mixing.states_of(counts).tobytes()], [mixing.tallies_of(counts).tobytes()]
            return pa.RecordBatch.from_arrays([pa.array([last], pa.int32()), *(pa.array(x, pa.binary()) for x in out)], names=["piece", "payload", "tallies"])

        for batch in batches:
            for number, payload in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if number != last:
                    if last is not None:
                        yield close()
                    last, total = number, 0
                raw = payload.as_py()
                total = total + (np.frombuffer(raw) if number == MODEL else unsqueezed(raw, 2 * PIECE).astype(np.uint64))
        if last is not None:
            yield close()
        relieve()

    return parts.repartition("piece").sortWithinPartitions("piece").mapInArrow(run, "piece int, payload binary, tallies binary")


class LanguageModel:
    """What scoring takes along: the bit scorer, the chance of the end, frequent words' counts, corpus sizes."""

    def __init__(self, code: mixing.Code, model: mixing.Model, states: np.ndarray, texts: int, total: int, distinct: int, frequent: dict[bytes, int]):
        self.parts = code, model, states
        self.texts, self.total, self.distinct, self.frequent = texts, total, distinct, frequent
        self.end = (texts + 0.5) / (total + 1)
        self._scorer = None

    def __getstate__(self):
        return self.__dict__ | {"_scorer": None}

    @property
    def scorer(self) -> mixing.Scorer:
        if self._scorer is None:
            self._scorer = mixing.Scorer(*self.parts)
        return self._scorer

    def score(self, texts: list[bytes | None]) -> list:
        """Columns: tokens, log10 probability, the coded bytes' part of it, base score of the frequent words and the end, how many of those are
        known, rare words with their numbers."""
        said = [tokens(t) for t in texts]
        bits = np.zeros(len(texts))
        for block, who in mixing.blocks_of([spoken(words) for words in said], self.scorer.code):
            bits[who] += self.scorer.log10(block, len(who))
        bases, known = [], []
        listed, times, ends = [], [], [0]
        count_of = self.frequent.get
        for words in said:
            counts = np.fromiter(map(count_of, words, repeat(0)), dtype=np.int64, count=len(words))
            some = counts > 0
            rare = Counter(compress(words, (~some).tolist()))
            bases.append(float(np.log10(counts[some] + 1).sum() + np.log10(self.texts + 1)))
            known.append(int(some.sum()) + (self.texts > 0))
            listed += rare
            times += rare.values()
            ends.append(len(listed))
        sizes = np.array([len(words) for words in said], dtype=np.int64)
        scores = bits + sizes * np.log10(1 - self.end) + np.log10(self.end)
        rows = pa.StructArray.from_arrays([pa.array(listed, pa.binary()), pa.array(times, pa.int32())], names=["word", "times"])
        return [(sizes + 1).tolist(), scores.tolist(), bits.tolist(), bases, known, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), rows)]


def fit(docs: DataFrame, training: Column, *, text_col: str = "text", frequent: int = FREQUENT) -> tuple[LanguageModel, DataFrame, int]:
    """(model, table of all training words' counts, count from which a word is frequent)."""
    chosen = docs.where(training).select(F.col(text_col).cast("binary").alias("text"))
    texts = chosen.count()
    words = stored(word_counts(chosen), name="words")
    octave = F.floor(F.log2("n") * 8).cast("int")
    sizes = words.groupBy(octave.alias("octave")).agg(F.count(F.lit(1)).alias("words"), F.sum("n").alias("tokens"), F.sum(F.col("n") * (F.octet_length("word") + 1)).alias("bytes")).collect()
    total, distinct = sum(r["tokens"] for r in sizes) + texts, sum(r["words"] for r in sizes) + (texts > 0)
    kept, least = 0, 1 << 62
    for r in sorted(sizes, key=lambda r: -r["octave"]):
        if (kept := kept + r["words"]) > frequent:
            break
        least = int(np.ceil(2.0 ** (r["octave"] / 8) - 1e-9))
    least = max(least, LEAST)
    table = words.where(F.col("n") >= least).toArrow()
    known = dict(zip(table.column("word").to_pylist(), table.column("n").to_pylist(), strict=True))

    code = mixing.Code(follows(words))
    enough = max(1, sum(r["bytes"] for r in sizes) // LESSON)
    tasks = max(min(docs.sparkSession.sparkContext.defaultParallelism, enough), -(-chosen.rdd.getNumPartitions() // TOGETHER))
    states = np.zeros(mixing.SLOTS, dtype=np.uint8)
    tallies = np.zeros((mixing.CONTEXTS, mixing.STATES, 2))
    packed = mixing.Model().pack()
    of_piece = pieces()
    for row in merged(learned(chosen.coalesce(tasks), code)).toLocalIterator():
        if row["piece"] == MODEL:
            packed = row["payload"]
            continue
        i, start = of_piece[row["piece"]]
        own = np.frombuffer(row["payload"], dtype=np.uint8)
        states[mixing.OFFSETS[i] + start : mixing.OFFSETS[i] + start + len(own)] = own
        tallies[i] += np.frombuffer(row["tallies"]).reshape(mixing.STATES, 2)
    return LanguageModel(code, mixing.Model.unpack(bytes(packed), tallies), states, texts, total, distinct, known), words, least


def language_model_scores(docs: DataFrame, *, modulus: int = 7, remainder: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte) of each row."""
    spare = held_out(F.col(id_col), modulus, remainder)
    model, words, least = fit(docs, ~spare, text_col=text_col)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def batch(texts):
        return shared.value.score(texts)

    source = docs.select(
        F.col(id_col).alias("doc_id"), spare.alias("held_out"), F.coalesce(F.octet_length(text_col), F.lit(0)).alias("n_bytes"), F.col(text_col).cast("binary").alias("raw")
    )
    made = "n_tokens long, score double, bits double, base double, known long, rare array<struct<word: binary, times: int>>"
    scored = stored(
        arrow_map(source, batch, ["raw"], made, keep=["doc_id", "held_out", "n_bytes"]).withColumn("row", F.monotonically_increasing_id()), name="scored"
    )
    rare = scored.select("row", F.explode("rare").alias("rare")).select("row", "rare.*")
    met = (
        rare.join(words.where(F.col("n") < least).select("word", "n"), "word")
        .groupBy("row")
        .agg(F.sum(F.col("times") * F.log10(F.col("n") + 1)).alias("rare_base"), F.sum("times").alias("rare_known"))
        .withColumnRenamed("row", "rare_row")
    )
    out = scored.drop("rare").join(met, F.col("row") == F.col("rare_row"), "left")
    norm = float(np.log10(model.total + model.distinct)) if model.total else 0.0
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("known") + F.coalesce("rare_known", F.lit(0))).cast("long").alias("n_known"),
        F.lit(model.total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("rare_base", F.lit(0.0)) - F.col("n_tokens") * F.lit(norm)).alias("base_score"),
        "score",
        F.when(F.col("n_bytes") > 0, -F.col("bits") * F.lit(float(np.log2(10))) / F.col("n_bytes")).alias("bits_per_byte"),
    )
