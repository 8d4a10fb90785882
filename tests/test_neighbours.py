"""Neighbouring texts beside brute force."""

from collections import Counter

import numpy as np
import pytest

from relayout.operators import neighbours
from relayout.queries import queries


def brute(rows):
    by = {}
    for v, text in rows:
        if v is not None and text is not None and len(text) >= 4:
            by.setdefault(v, Counter()).update(text[i : i + 4] for i in range(len(text) - 3))
    ids = sorted(by)
    dots = {a: sum(n * by[b][g] for g, n in by[a].items()) for a, b in zip(ids, ids[1:], strict=False)}
    return {v: x for v, x in dots.items() if x}


@pytest.mark.parametrize("letters", [1 << 16, 12, 3])
def test_dots_of_neighbours(spark, tmp_path, monkeypatch, letters):
    """Odd ids and texts, ids of several rows, letters beyond the table; ranges of few texts; one shuffle, of texts."""
    monkeypatch.setattr(neighbours, "LETTERS", letters)
    monkeypatch.setattr(neighbours.common_grams, "__kwdefaults__", {"rows": 5})
    rng = np.random.default_rng(4)
    word = lambda n: "".join(rng.choice(list("ab\u00e9\U0001f600"), n))
    rows = [(int(v), word(int(n))) for v, n in zip(rng.integers(-40, 40, 90), rng.integers(0, 30, 90), strict=True)]
    rows += [(None, "abab"), (3, None), (500, "zzzz"), (501, "yyyy"), (502, "yyyyy"), (503, "".join(map(chr, range(97, 117)))), (504, "cdefg" * 3), (9000, "abc")]
    spark.createDataFrame([(v, t, "en", "x") for v, t in rows], "doc_id long, text string, lang string, source string").write.parquet(str(tmp_path / "documents.parquet"))
    out = queries()["map_sparse_dot"](spark, str(tmp_path))
    assert sorted(map(tuple, out.collect())) == sorted(brute(rows).items())
    assert out._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0].count("Exchange ") == 1


def test_no_texts(spark):
    assert neighbours.common_grams(spark.createDataFrame([], "doc_id long, text string")).count() == 0
