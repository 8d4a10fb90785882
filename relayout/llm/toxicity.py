"""Toxicity: a learned lexicon, matched with misspellings by an automaton, and scores of the matches' surroundings.

Words and word beginnings that speak for the toxic class in a bounded sample of labelled rows form the lexicon. A Levenshtein
automaton of each term, intersected with the trie of all terms, is made deterministic while it runs, so that a word costs a
few table look-ups however many terms there are. A match counts for less if it stands between quotation marks or after a word of
reporting; a logistic model weighs plain, quoted and misspelled matches, their density and the densest window.

Defined results: null and empty texts have no match and get the model's score for that; without labelled rows of both classes
only the score of no match remains, 0. Whole texts are read, whatever their length; equal texts have equal scores; an empty table
gives an empty result. Only the named id, text and label columns are read.
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_left

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, arrow_filter, arrow_map, held_out, stored
from .mixing import place

#: Letters and digits, and signs that stand for a letter inside a word.
TOKEN = re.compile(r"[^\W_]+(?:[*@$#+!]+[^\W_]+)*")
#: Labelled rows in the sample, at most about; tokens of a window.
SAMPLE_ROWS, WINDOW = 8000, 40
#: Letters of the shortest word and of the shortest and longest beginning that can be a term.
SHORTEST, STEM, LONGEST = 2, 5, 12
OTHER = "\0"
#: Words of reporting, and opening and closing quotation marks.
REPORTING = frozenset("said says wrote writes called quoted quote reported sagte schrieb nannte dit écrit appelé dijo escribió llamó".split())
OPENING, CLOSING, EITHER = "«“„‹‘", "»”›", '"'
MARKS = re.compile(f"[\n{OPENING}{CLOSING}{EITHER}]")


class LexiconAutomaton:
    """``match(word)``: 0 for none, else 1 + index of the best term, negative if it needed an edit.

    ``terms``: (text, is_beginning, edits). A beginning accepts every word that starts with it.
    """

    def __init__(self, terms: list[tuple[str, bool, int]]):
        self.terms = terms
        self.children: list[dict[str, int]] = [{}]
        self.ends: list[list[int]] = [[]]
        self.allowed = [0]  # most edits of a term at or below the node
        for index, (text, _, edits) in enumerate(terms):
            node = 0
            self.allowed[0] = max(self.allowed[0], edits)
            for c in text:
                if c not in self.children[node]:
                    self.children[node][c] = len(self.children)
                    self.children.append({})
                    self.ends.append([])
                    self.allowed.append(0)
                node = self.children[node][c]
                self.allowed[node] = max(self.allowed[node], edits)
            self.ends[node].append(index)
        self.alphabet = frozenset(c for kids in self.children for c in kids)
        self.reset()
        self.memo = Memo(self.match, 300_000)

    def reset(self) -> None:
        self.number: dict[frozenset, int] = {}
        self.states: list[frozenset] = []
        self.steps: list[dict[str, int]] = []
        self.final: list[int] = []
        self.caught: list[int] = []
        self.start = self.state({(0, 0)})

    def state(self, positions: set[tuple[int, int]]) -> int:
        """Number of the state with these (node, edits) and what skipping term letters adds; -1 if there are none."""
        least: dict[int, int] = {}
        todo = list(positions)
        while todo:
            node, edits = todo.pop()
            if edits > self.allowed[node] or least.get(node, 99) <= edits:
                continue
            least[node] = edits
            todo += [(kid, edits + 1) for kid in self.children[node].values()]
        key = frozenset(least.items())
        if not key:
            return -1
        if key not in self.number:
            self.number[key] = len(self.states)
            self.states.append(key)
            self.steps.append({})
            reached = sorted((edits, index) for node, edits in key for index in self.ends[node] if edits <= self.terms[index][2])
            signed = [-(i + 1) if edits else i + 1 for edits, i in reached]
            self.final.append(signed[0] if signed else 0)
            self.caught.append(next((s for s in signed if self.terms[abs(s) - 1][1]), 0))
        return self.number[key]

    def step(self, at: int, c: str) -> int:
        onward = set()
        for node, edits in self.states[at]:
            onward.add((node, edits + 1))
            onward.update((kid, edits + (letter != c)) for letter, kid in self.children[node].items())
        self.steps[at][c] = to = self.state(onward)
        return to

    def match(self, word: str) -> int:
        if len(self.states) > 50_000:
            self.reset()
        at, alphabet = self.start, self.alphabet
        for c in word:
            if c not in alphabet:
                c = OTHER
            to = self.steps[at].get(c)
            at = self.step(at, c) if to is None else to
            if at < 0:
                return 0
            if self.caught[at]:
                return self.caught[at]
        return self.final[at]


def term_set(text: str | None) -> set[tuple[str, bool]]:
    """Words of a text, and their beginnings."""
    found = set()
    for word in set(TOKEN.findall((text or "").lower())):
        if SHORTEST <= len(word) <= 24:
            found.add((word, False))
        found.update((word[:k], True) for k in range(STEM, min(len(word), LONGEST + 1)))
    return found


def quoted(text: str, places: list[int]) -> list[bool]:
    """Whether each of the ascending places stands between quotation marks of its line; one pass over the marks.

    A mark of ``OPENING`` closes what the low mark „ opened; a straight mark opens and closes by turns.
    """
    out: list[bool] = []
    depth, straight, low = 0, False, False
    marks = MARKS.finditer(text)
    mark = next(marks, None)
    for at in places:
        while mark is not None and mark.start() < at:
            c = mark.group()
            if c == "\n":
                depth, straight, low = 0, False, False
            elif c == EITHER:
                straight = not straight
            elif c in CLOSING or (low and c in "“‘"):
                depth, low = max(0, depth - 1), False
            else:
                depth, low = depth + 1, c == "„"
            mark = next(marks, None)
        out.append(straight or depth > 0)
    return out


class ToxicityModel:
    def __init__(self, terms: list[tuple[str, bool, int]], weights: list[float]):
        self.terms, self.weights = terms, np.asarray(weights)
        self.coefficients = None
        self._automaton = None

    def __getstate__(self):
        return self.__dict__ | {"_automaton": None}

    @property
    def automaton(self) -> LexiconAutomaton:
        if self._automaton is None:
            self._automaton = LexiconAutomaton(self.terms)
        return self._automaton

    def features(self, text: str | None) -> np.ndarray:
        """Plain, quoted and misspelled matches, densest window and share of the words; all damped."""
        low = (text or "").lower()
        found = list(map(self.automaton.memo.__getitem__, TOKEN.findall(low)))
        at = [i for i, m in enumerate(found) if m]
        out = np.zeros(6)
        if not at:
            return out
        words, spans = zip(*((m.group(), m.start()) for m in TOKEN.finditer(low)), strict=True)
        spoken_of = quoted(low, [spans[i] for i in at])
        plain = reported = misspelled = 0.0
        strength = []
        for i, inside in zip(at, spoken_of, strict=True):
            weight = self.weights[abs(found[i]) - 1]
            calm = inside or not REPORTING.isdisjoint(words[max(0, i - 4) : i])
            if calm:
                reported += weight
            elif found[i] < 0:
                misspelled += weight
            else:
                plain += weight
            strength.append(weight * (0.25 if calm else 0.5 if found[i] < 0 else 1.0))
        sums = np.concatenate([[0.0], np.cumsum(strength)])
        window = max(sums[bisect_left(at, i + WINDOW)] - sums[k] for k, i in enumerate(at))
        kinds = len({abs(found[i]) for i in at})
        out[:] = np.log1p([plain, reported, misspelled, window, 100 * sums[-1] / len(found), kinds])
        return out

    def score(self, text: str | None) -> float:
        if self.coefficients is None:
            return 0.0
        z = float(self.features(text) @ self.coefficients[1:] + self.coefficients[0])
        return 1 / (1 + np.exp(-z)) if z > -30 else 0.0


def logistic(x: np.ndarray, y: np.ndarray, prior: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Coefficients, constant first, drawn towards ``prior``; Newton steps."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w = prior.copy()
    hold = np.r_[1e-3, np.full(x.shape[1] - 1, ridge)]
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (p - y) + hold * (w - prior)
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(hold), gradient)
        w -= np.clip(step, -2, 2)
        if abs(step).max() < 1e-9:
            break
    return w


def choose_terms(counts: list[tuple[str, bool, int, int]], toxic: int, clean: int) -> tuple[list, list]:
    """Lexicon from (term, is_beginning, toxic rows, clean rows): surely more frequent in toxic rows, no term implied by a shorter one."""
    rated = []
    for term, beginning, a, b in counts:
        odds = np.log((a + 0.5) / (toxic + 1)) - np.log((b + 0.5) / (clean + 1))
        if odds - 2 * np.sqrt(1 / (a + 0.5) + 1 / (b + 0.5)) >= 1.5:
            rated.append((odds, term, beginning))
    words = {term: a for term, beginning, a, _ in counts if not beginning}
    alone = {word[:k]: a for word, a in sorted(words.items(), key=lambda w: w[1]) for k in range(STEM, len(word) + 1)}
    rows = {term: a for term, beginning, a, _ in counts if beginning}
    chosen: dict[tuple[str, bool], float] = {}
    for odds, term, beginning in sorted(rated, key=lambda r: (len(r[1]), not r[2], r[1])):
        if beginning and alone.get(term, 0) >= 0.8 * rows[term]:
            continue  # one word makes up the beginning: that word is the term
        if not any((term[:k], True) in chosen for k in range(STEM, len(term) + (not beginning))):
            chosen[term, beginning] = float(odds)
    best = sorted(chosen, key=lambda t: (-chosen[t], t))
    return [(t, b, edits_for(t, b)) for t, b in best], [chosen[t] for t in best]


def edits_for(term: str, beginning: bool) -> int:
    """Edits that a match may need: one from five letters of a word or nine of a beginning on, two from nine letters of a word on."""
    return int(len(term) >= 9) if beginning else (len(term) >= 5) + (len(term) >= 9)


def labelled_sample(docs: DataFrame, labels: DataFrame, *, modulus: int | None, remainder: int, rows: int, seed: int) -> DataFrame:
    """(text, toxic) of about ``rows`` labelled documents, one of each group of texts that share their two least word digests."""
    usable = labels.where("toxic is not null and doc_id is not null")
    if modulus:
        usable = usable.where(~held_out(F.col("doc_id"), modulus, remainder))
    share = min(1.0, rows / max(1, usable.count()))
    ids = usable.select(F.col("doc_id").alias("label_id"), "toxic").where(place(F.col("doc_id"), seed) < share * 2.0**32)
    if share < 1 or rows <= 100_000:
        ids = F.broadcast(ids.limit(2 * rows))

    def batch(texts):
        return [[zlib.crc32(" ".join(sorted({w for w in TOKEN.findall((t or "").lower())}, key=lambda w: zlib.crc32(w.encode()))[:2]).encode()) for t in texts]]

    joined = docs.select(F.col("doc_id").alias("id"), F.col("text").alias("text")).join(ids, F.col("id") == F.col("label_id")).drop("label_id")
    marked = arrow_map(joined, batch, ["text"], "mark long", keep=["id", "toxic", "text"])
    first = marked.groupBy("mark", "toxic").agg(F.min_by(F.struct("id", "text"), F.struct("id", "text")).alias("row"))
    return stored(first.select("row.text", (F.col("toxic") > 0).cast("int").alias("toxic")), name="labelled")


def fit(docs: DataFrame, labels: DataFrame, *, modulus: int | None = 3, remainder: int = 1, rows: int = SAMPLE_ROWS, seed: int = 5) -> ToxicityModel:
    """Lexicon and weights from labelled rows outside the held-out part. The driver gets term counts and six numbers a row."""
    sample = labelled_sample(docs, labels, modulus=modulus, remainder=remainder, rows=rows, seed=seed)
    sizes = {r["toxic"]: r["n"] for r in sample.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(sizes) < 2:
        return ToxicityModel([], [])

    def terms_of(batches):
        import pyarrow as pa

        for b in batches:
            counts: dict[tuple[str, bool], list[int]] = {}
            for text, toxic in zip(b.column("text").to_pylist(), b.column("toxic").to_pylist(), strict=True):
                for t in term_set(text):
                    counts.setdefault(t, [0, 0])[1 - toxic] += 1
            keys = list(counts)
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.bool_()), *(pa.array([counts[k][i] for k in keys], pa.int64()) for i in (0, 1))],
                names=["term", "beginning", "a", "b"],
            )

    counted = (
        sample.mapInArrow(terms_of, "term string, beginning boolean, a long, b long")
        .groupBy("term", "beginning")
        .agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
        .where("a >= 4 and a > 2 * b * {}".format(sizes[1] / sizes[0]))
        .orderBy(F.desc("a"), "term", "beginning")  # the sample bounds the terms
    )
    terms, weights = choose_terms([tuple(r) for r in counted.collect()], sizes[1], sizes[0])
    model = ToxicityModel(terms, weights)

    def batch(texts):
        return [[model.features(t) for t in texts]]

    found = arrow_map(sample, batch, ["text"], "x array<double>", keep=["toxic"]).toArrow()
    x = np.array(found.column("x").to_pylist())
    y = np.array(found.column("toxic").to_pylist(), dtype=float)
    prior = np.array([-3.0, 1.0, 0.2, 0.5, 0.5, 0.2, 0.5])
    order = np.lexsort((*x.T, y))
    model.coefficients = logistic(x[order], y[order], prior)
    return model


def score(docs: DataFrame, model: ToxicityModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def batch(texts):
        return [list(map(shared.value.score, texts))]

    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return arrow_map(source, batch, ["text"], "score double", keep=["id"]).withColumnRenamed("id", id_col)


def keep_clean(docs: DataFrame, model: ToxicityModel, *, text_col: str = "text", least: float = 0.7) -> DataFrame:
    """Rows that score under ``least``, all columns unchanged."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return arrow_filter(docs, lambda texts: [shared.value.score(t) < least for t in texts], text_col)


def toxicity(docs: DataFrame, labels: DataFrame, *, modulus: int = 3, remainder: int = 1, threshold: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted)."""
    out = score(docs, fit(docs, labels, modulus=modulus, remainder=remainder))
    return out.select("doc_id", held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
