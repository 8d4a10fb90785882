"""Whole jobs beside brute force: what frequent keys and long texts add is not left out."""

from collections import Counter, defaultdict

import pytest

from relayout import queries
from relayout.queries import sample_queries
from relayout.sources import graphs


@pytest.fixture(scope="module")
def hot(spark, tmp_path_factory):
    """70 documents that share one line, two of which share another; two documents that share nothing."""
    folder = str(tmp_path_factory.mktemp("hot"))
    texts = ["the one line that seventy documents have in common\n" + f"own line number {i} " * 9 for i in range(70)]
    texts[3] += "\na line that only two of the documents have in common"
    texts[5] += "\na line that only two of the documents have in common"
    texts += ["alone " * 20, "short"]
    rows = [(i, t, ["de", "en", "es", "fr"][i % 4], "s") for i, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 0, 0) for i in range(9)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder


PAIRS = {(a, b) for a in range(70) for b in range(70) if a != b}


def pairs(df):
    got = [(r.src, r.dst) for r in df.collect()]
    assert len(got) == len(set(got))
    return set(got)


def test_line_of_many_documents_is_kept(spark, hot):
    q = queries.queries()
    assert pairs(q["graph_overlap"](spark, hot)) == PAIRS
    assert pairs(q["graph_citation"](spark, hot)) == {(a, b) for a, b in PAIRS if a > b}
    assert pairs(q["graph_labelled_overlap"](spark, hot)) == {(a, b) for a, b in PAIRS if max(a, b) < 9}
    assert {r.doc_id for r in q["join_anti_isolated"](spark, hot).collect()} == {70, 71}
    assert {r.vid: r.n_lines for r in q["shared_lines"](spark, hot).collect()} == {i: 1 + (i in (3, 5)) for i in range(70)}


def test_training_graph_keeps_line_of_many_documents(spark, hot):
    assert pairs(sample_queries.workload(spark, hot)[0]) == PAIRS


def test_blocks_meet_once(spark, hot):
    members = graphs._used_lines(spark, hot)
    assert pairs(graphs.sharing_in_blocks(members, "line", size=7)) == PAIRS


def test_grams_of_whole_texts(spark, hot):
    docs = [(r.doc_id, r.lang, r.text) for r in spark.read.parquet(f"{hot}/documents.parquet").collect()]
    grams = {i: [t[k : k + 4] for k in range(len(t) - 3)] for i, _, t in docs}
    got = queries.queries()["map_gram_counts"](spark, hot).collect()
    assert {r.doc_id: r.grams for r in got} == {i: len(set(g)) for i, g in grams.items()}
    want = Counter((lang, g) for i, lang, _ in docs for g in grams[i])
    assert {(r.lang, r.gram): r.n for r in queries.queries()["str_4grams"](spark, hot).collect()} == want


def test_customers_of_all_parts(spark, data):
    items = spark.read.parquet(f"{data}/lineitem.parquet").select("l_orderkey", "l_partkey").collect()
    buyer = {r.o_orderkey: r.o_custkey for r in spark.read.parquet(f"{data}/orders.parquet").select("o_orderkey", "o_custkey").collect()}
    bought = defaultdict(set)
    for r in items:
        if r.l_orderkey in buyer:
            bought[r.l_partkey].add(buyer[r.l_orderkey])
    want = {(a, b) for some in bought.values() for a in some for b in some if a != b}
    assert pairs(queries.queries()["graph_customers"](spark, data)) == want


def test_pairs_are_made_once_and_not_shuffled(spark, hot, data):
    """Keys in common more than once, blocks of a few members; the plan has no shuffle after the pairs are made."""
    rows = [(i, f"k{k}") for i in range(40) for k in range(1, 6) if i % k == 0]
    members = graphs.counted(spark.createDataFrame(rows, "id long, key string"), "key")
    for size in (1, 7, 1000):
        assert pairs(graphs.sharing_few(members, "key", size=size)) == {(a, b) for a in range(40) for b in range(40) if a != b}
        assert pairs(graphs.sharing_few(members, "key", size=size, ordered=True)) == {(a, b) for a in range(40) for b in range(a)}
    for name in ("set_one_way", "graph_copage"):
        df = queries.queries()[name](spark, hot if name == "set_one_way" else data)
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan.split("SortMergeJoin")[0].split("Final Plan")[-1]


def test_pairs_of_ids_with_the_same_keys(spark):
    """Classes of many ids and of one, classes that share some keys, in blocks of any size; every pair once."""
    rows = [(i, k) for i in range(30) for k in ((0, 1) if i % 3 else (1, 2))] + [(30, 0), (31, 7), (32, 7), (33, 8), (34, 2), (34, 7)]
    by = {}
    for i, k in rows:
        by.setdefault(f"t{k}", set()).add(i)
    want = {(a, b, 1.0) for some in by.values() for a in some for b in some if a != b}
    members = graphs.counted(spark.createDataFrame([(i, f"t{k}") for i, k in rows], "id long, key string").distinct(), "key")
    for size in (3, 1000):
        out = graphs.sharing_alike(members, "key", size=size, rows=100)
        got = [tuple(r) for r in out.select("src", "dst", "w").collect()]
        assert len(got) == len(want)
        assert set(got) == want
    assert graphs.sharing_alike(members.limit(0), "key").count() == 0


def test_classes_of_documents_are_all_pairs(spark, hot):
    """The training graph by classes: a line of seventy documents, one within it, and a document of no other; among some documents too."""
    for among, most in ((None, 70), (spark.range(9), 9)):
        made = graphs.overlap_tiles(spark, hot, 4, among)
        assert made.ids.tolist() == list(range(most))
        assert made.names.tolist() == [0]
        assert made.tiles.count() == 0
