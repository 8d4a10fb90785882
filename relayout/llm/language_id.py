"""Language identification in two steps: first the language family, then the language within it.

Texts become square roots of hashed byte n-gram counts, scaled to length one. In each step, linear support vector machines of
one class against another vote. The classes are those of the training rows; families come from a table, and a language that the
table lacks is a family of its own. Machines are fitted by dual coordinate descent on a bounded sample of labelled rows.

Defined results: null texts and texts without a letter give ``und`` with score 0; so does everything if no row is labelled.
Texts of any length are read whole, in blocks. Equal texts have equal results; an empty table gives an empty result. Only the
named id, text and label columns are read, and the label is never an input of a prediction.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_filter, arrow_map, held_out
from .mixing import place

#: Families of languages by code.
FAMILIES = {
    "germanic": ["en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af", "fy", "lb"],
    "romance": ["fr", "es", "it", "pt", "ro", "ca", "gl", "oc"],
    "slavic": ["ru", "uk", "be", "pl", "cs", "sk", "bg", "sr", "hr", "sl", "mk"],
    "uralic": ["fi", "et", "hu"],
    "turkic": ["tr", "az", "kk", "uz"],
}
FAMILY_OF = {code: family for family, codes in FAMILIES.items() for code in codes}
DIMENSIONS, BLOCK = 8192, 1 << 20
SHIFT = np.uint32(32 - DIMENSIONS.bit_length() + 1)
#: Rows of the labelled sample: in all, and for each language its share of that.
SAMPLE_ROWS = 2800
UNDETERMINED = "und"


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


def features(text: str) -> np.ndarray:
    """Unit vector of hashed counts of two and three neighbouring bytes of the lower-cased text."""
    raw = np.frombuffer(b" " + text.lower().encode() + b" ", dtype=np.uint8)
    counts = np.zeros(DIMENSIONS)
    for at in range(0, len(raw), BLOCK):
        b = raw[at : at + BLOCK + 2].astype(np.uint32)
        pair = b[:-1] << np.uint32(8) | b[1:]
        codes = [pair * np.uint32(2654435761) >> SHIFT]
        if len(b) > 2:
            codes.append((pair[:-1] << np.uint32(8) | b[2:]) * np.uint32(2246822519) >> SHIFT)
        for c in codes:
            counts += np.bincount(c, minlength=DIMENSIONS)
    root = np.sqrt(counts)
    return root / np.sqrt(counts.sum())


class LinearMachine:
    """Two classes: positive margins are the first. ``scale`` makes a logistic probability of a margin."""

    def __init__(self, x: np.ndarray, rows: np.ndarray, first: np.ndarray, *, penalty: float = 8.0, rounds: int = 12, seed: int = 3):
        """Of the rows of ``x`` with these numbers, which are not copied."""
        y = np.where(first, 1.0, -1.0)
        norm = np.array([x[i] @ x[i] for i in rows], dtype=np.float64) + 1  # a constant input of one is the bias
        w, b, alpha = np.zeros(x.shape[1]), 0.0, np.zeros(len(rows))
        limit = penalty * np.where(first, 0.5 / max(first.mean(), 1e-9), 0.5 / max(1 - first.mean(), 1e-9))
        order = np.random.default_rng(seed)
        for _ in range(rounds):
            for i in order.permutation(len(rows)):
                own = x[rows[i]]
                step = min(max(alpha[i] + (1 - y[i] * (own @ w + b)) / norm[i], 0), limit[i]) - alpha[i]
                if step:
                    alpha[i] += step
                    w += step * y[i] * own
                    b += step * y[i]
        self.w, self.b = w.astype(np.float32), float(b)
        margin = y * ((x @ self.w)[rows] + b)
        self.scale = min((1.0, 2.0, 4.0, 8.0), key=lambda k: np.logaddexp(0, -k * margin).mean())


class Votes:
    """One machine for each two classes; the class with the most votes wins, of equals that with the larger sum of margins."""

    def __init__(self, x: np.ndarray, labels: np.ndarray, rows: np.ndarray | None = None):
        rows = np.arange(len(x)) if rows is None else rows
        self.classes = sorted(set(labels[rows].tolist()))
        self.pairs = []
        for a, b in combinations(range(len(self.classes)), 2):
            own = rows[(labels[rows] == self.classes[a]) | (labels[rows] == self.classes[b])]
            self.pairs.append((a, b, LinearMachine(x, own, labels[own] == self.classes[a])))
        if self.pairs:
            self.w = np.stack([m.w for *_, m in self.pairs])
            self.bias = np.array([m.b for *_, m in self.pairs])

    def predict(self, x: np.ndarray) -> tuple[str, float]:
        if not self.pairs:
            return self.classes[0], 1.0
        votes, sums, chance = (np.zeros(len(self.classes)) for _ in range(3))
        chance += 1
        for (a, b, m), margin in zip(self.pairs, self.w @ x + self.bias, strict=True):
            p = 1 / (1 + np.exp(-m.scale * margin))
            votes[a if margin > 0 else b] += 1
            sums[a] += margin
            sums[b] -= margin
            chance[a], chance[b] = min(chance[a], p), min(chance[b], 1 - p)
        best = max(range(len(votes)), key=lambda k: (votes[k], sums[k], -k))
        return self.classes[best], float(chance[best])


class LanguageModel:
    def __init__(self, x: np.ndarray, labels: list[str]):
        labels = np.asarray(labels, dtype=object)
        families = np.array([FAMILY_OF.get(c, c) for c in labels], dtype=object)
        self.family = Votes(x, families) if len(x) else None
        self.language = {f: Votes(x, labels, np.flatnonzero(families == f)) for f in sorted(set(families.tolist()))}

    def predict(self, text: str | None) -> tuple[str, float]:
        if self.family is None or not has_letter(text):
            return UNDETERMINED, 0.0
        x = features(text).astype(np.float32)
        family, p = self.family.predict(x)
        language, q = self.language[family].predict(x)
        return language, p * q


def fit(docs: DataFrame, *, labelled: Column | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rows: int = SAMPLE_ROWS, seed: int = 11) -> LanguageModel:
    """A model of at most ``rows`` labelled rows, or one of each language if there are more languages, dealt evenly to them by a seeded place of the id.

    Only vectors of fixed size reach the driver.
    """
    usable = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).rlike(r"\p{L}"))
    if labelled is not None:
        usable = usable.where(labelled)
    usable = usable.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    counts = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy("lang").collect()}
    if not counts:
        return LanguageModel(np.zeros((0, DIMENSIONS)), [])
    each = max(1, rows // len(counts))
    share = F.create_map(*[F.lit(v) for lang, n in counts.items() for v in (lang, min(1.0, 1.2 * each / n))])
    chosen = usable.withColumn("place", place(F.col("id"), seed)).where(F.col("place") < share[F.col("lang")] * 2.0**32)

    def batch(texts):
        found = [features(t).astype(np.float32) for t in texts]
        at = [np.flatnonzero(x).astype(np.int32) for x in found]
        return [at, [x[i] for x, i in zip(found, at, strict=True)]]

    sample = arrow_map(chosen, batch, ["text"], "at array<int>, value array<float>", keep=["lang", "place", "id"]).toArrow().combine_chunks()
    head = list(zip(*(sample.column(c).to_pylist() for c in ("lang", "place", "id")), range(sample.num_rows), strict=True))
    order: dict[str, list[int]] = {}
    for lang, _, _, row in sorted(head, key=lambda r: (r[0], r[1], r[2] is None, r[2] or 0)):
        if len(mine := order.setdefault(lang, [])) < each:
            mine.append(row)
    x = np.zeros((sum(map(len, order.values())), DIMENSIONS), dtype=np.float32)
    labels = []
    at, value = sample.column("at"), sample.column("value")
    for lang, rows_of in sorted(order.items()):
        for row in rows_of:
            x[len(labels), at[row].values.to_numpy()] = value[row].values.to_numpy()
            labels.append(lang)
    del sample, at, value
    return LanguageModel(x, labels)


def identify(docs: DataFrame, model: LanguageModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score) of each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def batch(texts):
        predict = shared.value.predict
        return list(zip(*map(predict, texts))) or [[], []]

    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return arrow_map(source, batch, ["text"], "lang_pred string, score double", keep=["id"]).withColumnRenamed("id", id_col)


def keep_identified(docs: DataFrame, model: LanguageModel, *, text_col: str = "text", least: float = 0.2) -> DataFrame:
    """Rows whose language is found with a score of ``least`` or more, all columns unchanged.

    A score is the product of two chances that each belong to a winner. With two families of two languages no text with a letter falls
    under the default; with more classes, a text that no machine is sure of does.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return arrow_filter(docs, lambda texts: [s >= least and c != UNDETERMINED for c, s in map(shared.value.predict, texts)], text_col)


def language_id(docs: DataFrame, *, modulus: int = 4, remainder: int = 2) -> DataFrame:
    """(doc_id, held_out, lang_pred, score); learns from the rows that are not held out."""
    model = fit(docs, labelled=~held_out(F.col("doc_id"), modulus, remainder))
    return identify(docs, model).select("doc_id", held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "lang_pred", "score")
