"""Mixing, near duplicates, languages, toxicity and the pipeline on small fixtures, against brute force."""

import random
import re
import time
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from oracle import compare
from relayout.llm import common, embedding_duplicates, language_id, mixing, near_duplicates, queries, toxicity
from relayout.llm.common import connected_components


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_sql(spark, data, name):
    compare(spark, data, queries.queries()[name], queries.oracle_sql()[name])


def reach(n, links):
    low = list(range(n))
    for _ in range(n):
        for a, b in links:
            low[a] = low[b] = min(low[a], low[b])
    return low


def test_components(spark):
    rng = random.Random(3)
    links = [(rng.randrange(80), rng.randrange(80)) for _ in range(50)] + [(i, i + 1) for i in range(60, 79)]
    df = spark.createDataFrame(links, "a long, b long")
    found = {r.node: r.component for r in connected_components(df).collect()}
    low = reach(80, links)
    assert all(found.get(i, i) == low[i] for i in range(80))
    assert connected_components(df.where("false")).count() == 0


def test_components_of_few_edges_take_no_rounds(spark, monkeypatch):
    """The driver holds the plans of rounds; as many as a group's links need made it outgrow its memory."""
    rng = random.Random(4)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i + 1, i) for i in range(200, 299)] + [(7, 7), (0, 5), (5, 0)]
    df = spark.createDataFrame(links, "a long, b long").repartition(5)
    written = []
    monkeypatch.setattr(common, "stored", lambda df, f=common.stored, **k: written.append(1) or f(df, **k))
    found = {r.node: r.component for r in connected_components(df).collect()}
    assert len(written) == 2
    low = reach(300, links)
    assert found == {i: low[i] for i in range(300) if low[i] != i}
    assert found == {r.node: r.component for r in connected_components(df, few=0).collect() if r.node != r.component}
    assert len(written) > 4
    monkeypatch.setattr(common, "HOT", 5)
    star = spark.createDataFrame([(0, i) for i in range(1, 60)] + [(100, 101), (101, 59)], "a long, b long")
    assert {r.component for r in connected_components(star, few=0).collect()} == {0}


def near_texts():
    rng = random.Random(5)
    base = [" ".join(rng.choice("abcdefghij") + str(rng.randrange(40)) for _ in range(60)) for _ in range(6)]
    texts = ["", None, "one two", "one TWO", "  ", base[0], base[0], base[0].upper()]
    for b in base:
        for k in range(8):
            w = b.split()
            for _ in range(k):
                w[rng.randrange(len(w))] = f"new{rng.randrange(1000)}"
            texts.append(" ".join(w))
    return texts


def brute_components(texts):
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    links = [(i, j) for i in range(len(sets)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j])]
    return [len(s) for s in sets], reach(len(sets), links)


def test_near_duplicates_by_brute_force(spark, monkeypatch):
    texts = near_texts()
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, component_id string")
    sizes, low = brute_components(texts)
    for blocks in (1500, 3):
        monkeypatch.setattr(near_duplicates, "BLOCK_ROWS", blocks)
        for r in near_duplicates.near_duplicates(df).collect():
            assert (r.n_shingles, r.component_id, r.kept) == (sizes[r.doc_id], low[r.doc_id], low[r.doc_id] == r.doc_id)
    kept = near_duplicates.keep_one_each(df)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == sorted(set(low))
    assert near_duplicates.near_duplicates(df.where("false")).count() == 0


def test_sketches_merge_and_estimate():
    rng = np.random.default_rng(2)
    x = rng.integers(0, 2**63, 900, dtype=np.uint64)
    a, b = np.sort(x[:700]), np.sort(x[200:])
    ka, kb = near_duplicates.sketch(a), near_duplicates.sketch(b)
    assert (near_duplicates.merge(ka, kb) == near_duplicates.sketch(np.sort(x))).all()
    assert abs(near_duplicates.cardinality(ka) - 700) < 250
    got = near_duplicates.likeliest(np.array([(ka > kb).sum()]), np.array([(ka < kb).sum()]), np.array([700.0]), np.array([700.0]))[0]
    assert abs(got - 500 / 900) < 0.2


def test_embeddings_by_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(7)
    centre = rng.standard_normal((5, 16))
    vectors = [(centre[i % 5] + 0.25 * rng.standard_normal(16)).tolist() for i in range(60)] + [centre[0].tolist()] * 3
    rows = [(i, v, i % 2) for i, v in enumerate(vectors)]
    odd = [(100, None, 0), (101, [0.0] * 16, 0), (102, [float("nan")] + [1.0] * 15, 0), (103, [None] + [1.0] * 15, 0), (104, vectors[0], None), (105, [1.0, 2.0], 0)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>, label int")
    x = np.array(vectors, dtype=np.float32).astype(float)
    unit = x / np.linalg.norm(x, axis=1)[:, None]
    near = unit @ unit.T >= 0.93
    links = [(i, j) for i in range(63) for j in range(63) if i != j and near[i, j] and i % 2 == j % 2]
    low, count = reach(63, links), defaultdict(int)
    for i, _ in links:
        count[i] += 1
    for blocks in (2000, 4):
        monkeypatch.setattr(embedding_duplicates, "BLOCK_ROWS", blocks)
        for r in embedding_duplicates.embedding_duplicates(df).collect():
            want = (count[r.vec_id], low[r.vec_id]) if r.vec_id < 63 else (0, r.vec_id)
            assert (r.n_links, r.component_id) == want
    assert embedding_duplicates.embedding_duplicates(df.where("false")).count() == 0


def test_estimates_are_unbiased_and_bounds_hold():
    rng = np.random.default_rng(4)
    unit = embedding_duplicates.unit_vectors(rng.standard_normal((300, 64)).tolist())
    codes = embedding_duplicates.Codes(unit, *embedding_duplicates.coded(unit))
    every = slice(0, 300)
    cosine = unit @ unit.T
    assert abs((codes.estimate(every) - cosine).mean()) < 0.01
    assert (codes.estimate(every) + codes.spread >= cosine - 1e-9).mean() > 1 - 1e-4
    assert codes.undecided(every, 0.93)[cosine >= 0.93].all()
    assert codes.undecided(every, 0.93).mean() < 0.5  # most pairs need no exact cosine


def test_recall_of_embeddings():
    """Ids divisible by 50 against all rows: bands and bounds beside exact cosines."""
    import duckdb

    table = duckdb.sql("select vec_id, embedding, label from '/root/testdata/sf0.1/embeddings.parquet'").fetchall()
    unit = embedding_duplicates.unit_vectors([v for _, v, _ in table])
    rng = np.random.default_rng(5)
    unit = np.vstack([unit, embedding_duplicates.unit_vectors((unit[:400] + 0.04 * rng.standard_normal((400, 64))).tolist())])
    codes = embedding_duplicates.Codes(unit, *embedding_duplicates.coded(unit))
    bands = embedding_duplicates.band_codes(unit, *embedding_duplicates.bands_for(len(unit)))
    found = wanted = 0
    for i in range(0, len(unit), 50):
        near = np.flatnonzero(unit @ unit[i] >= 0.93)
        near = near[near != i]
        wanted += len(near)
        found += int(((bands[near] == bands[i]).any(axis=1) & codes.undecided(slice(i, i + 1), 0.93)[0, near]).sum())
    assert wanted and found >= 0.9 * wanted


def test_equal_ids_stand_for_themselves(spark):
    texts = [(1, "a b c d e f g"), (1, "other words stand here in this text"), (2, "a b c d e f g"), (None, "a b c d e f g"), (3, ""), (3, None), (3, "")]
    df = spark.createDataFrame([(i, t, "en", "s", "x") for i, t in texts], "doc_id long, text string, lang string, source string, digest string")
    out = near_duplicates.near_duplicates(df).collect()
    assert len(out) == 7 and sorted((r.doc_id or 0, r.n_shingles, r.component_id or 0) for r in out) == [(0, 3, 1), (1, 3, 1), (1, 3, 1), (2, 3, 1), (3, 0, 3), (3, 0, 3), (3, 0, 3)]
    kept = sorted((r.doc_id, r.text or "") for r in near_duplicates.keep_one_each(df).collect())
    assert kept == [(1, "a b c d e f g"), (1, "other words stand here in this text"), (3, ""), (3, "")]
    assert near_duplicates.keep_one_each(df).columns == df.columns
    assert mixing.mix_report(df).count() == 7
    vectors = spark.createDataFrame([(1, [1.0, 0.0], 1), (1, [1.0, 0.01], 1), (None, [1.0, 0.0], 1), (2, [0.0, 1.0], 1)], "vec_id long, embedding array<float>, label int")
    found = sorted((r.vec_id or 0, r.n_links, r.component_id or 0) for r in embedding_duplicates.embedding_duplicates(vectors).collect())
    assert found == [(0, 2, 1), (1, 2, 1), (1, 2, 1), (2, 0, 2)]


def test_frequent_keys_join_alike(spark, monkeypatch):
    from relayout.llm import common

    monkeypatch.setattr(common, "HOT", 5)
    rows = spark.createDataFrame([(k, i) for k, n in ((1, 40), (2, 3), (3, 5), (4, 1)) for i in range(n)], "k long, v long")
    keys = rows.groupBy("k").agg(F.max("v").alias("top"), F.count(F.lit(1)).alias("n"))
    got = common.hub_join(rows, keys, "k", times="n", total=49)
    assert sorted(map(tuple, got.collect())) == sorted((r.k, r.v, {1: 39, 2: 2, 3: 4, 4: 0}[r.k]) for r in rows.collect())
    star = spark.createDataFrame([(0, i) for i in range(1, 60)] + [(100, 101), (101, 59)], "a long, b long")
    assert {r.component for r in connected_components(star).collect()} == {0}


def test_water_filling_and_takes(spark):
    rows = [(i, "w " * (1 + i % 7), s) for i, s in enumerate(["a"] * 40 + ["b"] * 5 + [None] * 10 + ["c"])] + [(1000, None, "a"), (None, "w w", "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("copies", F.lit("x"))
    out = mixing.takes(df).collect()
    total = sum(r.size for r in out)
    by = defaultdict(list)
    for r in out:
        by[r.source].append(r)
        assert r.whole * r.size + r.extra <= 2 * r.size
    assert abs(sum(rs[0].target for rs in by.values()) - 1.5 * total) < 1e-6
    for rs in by.values():
        assert rs[0].target <= 2 * rs[0].source_size
        assert abs(sum(r.whole * r.size + r.extra for r in rs) - rs[0].target) <= 7
    assert mixing.mix(df).columns == df.columns
    assert sorted(map(str, mixing.takes(df).collect())) == sorted(map(str, out))
    assert mixing.takes(df.where("false")).count() == 0


def test_language_accuracy_on_held_out_rows(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    found = language_id.language_id(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert found.where("lang = lang_pred").count() >= 0.95 * found.count()
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 --"), (4, "é")], "doc_id long, text string")
    model = language_id.fit(docs)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language_id.identify(odd, model).collect()}
    assert got[1] == got[2] == got[3] == ("und", 0.0) and got[4][0] != "und"
    assert language_id.identify(odd, language_id.fit(docs.where("false"))).where("lang_pred = 'und'").count() == 4


def test_automaton_by_brute_force():
    terms = [("stupid", False, 1), ("moron", False, 1), ("achkeit", True, 0), ("scum", False, 0)]
    automaton = toxicity.LexiconAutomaton(terms)

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, last = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    rng = random.Random(1)
    for _ in range(3000):
        word = list(rng.choice(["stupid", "moron", "achkeiten", "scum", "morning"]))
        for _ in range(rng.randrange(3)):
            at = rng.randrange(len(word) + 1)
            word[at : at + rng.randrange(2)] = rng.choice(["", "x", "o"])
        word = "".join(word)
        want = any(word.startswith(t) if beginning else distance(word, t) <= k for t, beginning, k in terms)
        assert bool(automaton.match(word)) == want, word


def test_quotation_counts_less_than_abuse():
    model = toxicity.ToxicityModel([("idiot", False, 1)], [6.0])
    model.coefficients = np.array([-4.0, 1.5, 0.2, 0.5, 1.0, 0.2, 0.1])
    assert model.score("you idiot, what an idiot") > model.score('she said "idiot" once') > model.score("all fine")
    assert model.score(None) == model.score("")


def remainder(doc_id, modulus):
    return None if doc_id is None else zlib.crc32(str(doc_id).encode()) % modulus


def test_toxicity_on_held_out_rows(spark, data):
    data = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("documents", "labels"))
    out = toxicity.toxicity(docs, labels)
    rows = out.join(labels, "doc_id", "left").collect()
    assert out.count() == docs.count() and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) and r.held_out == (remainder(r.doc_id, 3) == 1) for r in rows)
    spare = [r for r in rows if r.held_out and r.toxic is not None]
    bad, good = [r.score for r in spare if r.toxic], [r.score for r in spare if not r.toxic]
    assert len(bad) > 5 and sum(x >= 0.7 for x in bad) >= 0.75 * len(bad) and sum(x >= 0.7 for x in good) <= 0.02 * len(good)
    assert np.mean([(b > g) + 0.5 * (b == g) for b in bad for g in good]) > 0.85  # about one toxic label in twenty is on a text without a term
    empty = toxicity.fit(docs, labels.where("false"))
    assert empty.score("idiot") == 0.0


def test_misspelled_stem_and_signs():
    terms = [("beleidigung", True, toxicity.edits_for("beleidigung", True)), ("stupid", False, toxicity.edits_for("stupid", False)), ("disgusting", False, toxicity.edits_for("disgusting", False))]
    match = toxicity.LexiconAutomaton(terms).match
    for text in ("beleidigungen", "beleidgungen", "st*pid", "disgsuting", "stupid"):
        (word,) = toxicity.TOKEN.findall(text)
        assert match(word), text
    assert not match("beleidigt") and not match("stood")


def test_quotation_state_is_carried_along_a_line():
    line = "„" + "x " * 400 + "idiot“ idiot \n idiot"
    places = [m.start() for m in re.finditer("idiot", line)]
    assert toxicity.quoted(line, places) == [True, False, False]
    model = toxicity.ToxicityModel([("idiot", False, 1)], [6.0])
    model.coefficients = np.ones(7)
    began = time.perf_counter()
    model.score("idiot " * 300_000)
    assert time.perf_counter() - began < 20


def odd_documents(spark):
    long = "the word of " * 60_000
    rows = [(None, None), (1, ""), (2, long), (2, long), (3, "the the the"), (3, "le la les"), (4, "123"), (None, "the of and")]
    rows = [(i, t, "en" if i != 4 else None, "s", 0, 1, "n", "k") for i, t in rows]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, toxic int, label_id long, mark string, place string")


def test_odd_rows_and_clashing_columns(spark):
    df, none = odd_documents(spark), odd_documents(spark).where("false")
    labels = spark.createDataFrame([(1, 0), (2, 1), (3, 0), (3, 1), (None, 1), (4, None)], "doc_id long, toxic int")
    for docs in (df, none):
        scored = toxicity.toxicity(docs, labels).collect()
        assert len(scored) == docs.count()
        model = toxicity.fit(docs, labels, modulus=None)
        kept = toxicity.keep_clean(docs, model)
        assert kept.columns == docs.columns and kept.count() <= docs.count()
        found = language_id.language_id(docs).collect()
        assert len(found) == docs.count() and all(r.held_out == (remainder(r.doc_id, 4) == 2) for r in found)
        stay = language_id.keep_identified(docs, language_id.fit(docs))
        assert stay.columns == docs.columns and stay.count() == docs.where(r"text rlike '[a-z]'").count()
        mixed = mixing.mix(docs)
        assert mixed.columns == docs.columns
        coded = corpus_pipeline.encode_bytes(spark, docs, "")
        assert coded.count() == docs.count()
    one = {(r.doc_id, r.lang_pred, r.score) for r in language_id.language_id(df).collect() if r.doc_id == 2}
    assert len(one) == 1  # equal texts, equal results


def test_pipeline_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "toxicity", "near_duplicates", "mixing", "encoding"]
    out = corpus_pipeline.STAGES[2][1](spark, docs, data)
    want = {r.doc_id for r in near_duplicates.near_duplicates(docs).where("kept").collect()}
    assert out.columns == docs.columns and {r.doc_id for r in out.collect()} == want
    assert corpus_pipeline.STAGES[3][1](spark, docs, data).columns == docs.columns
    final = corpus_pipeline.run(spark, data)
    assert final.count() > 0 and set(final.columns) == {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"}
