"""Training on a small graph whose classes its features show."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from relayout.operators import normalize, sampling
from relayout.sources import features
from relayout.training import experiments, train
from relayout.training.engine import Relayout


def workload(spark, n=60):
    v = spark.range(n).withColumnRenamed("id", "vid")
    edges = v.select(F.col("vid").alias("src"), ((F.col("vid") + 3) % n).alias("dst"), F.lit(1.0).alias("w"))
    own = F.transform(F.sequence(F.lit(0), F.lit(5)), lambda f: F.when(f % 3 == F.col("vid") % 3, 1.0).otherwise(0.0) + (F.col("vid") * 7 + f * 13) % 5 / 20.0)
    labels = v.select("vid", (F.col("vid") % 3).cast("int").alias("y"), features.split_of(F.col("vid")).alias("split"))
    return edges, v.select("vid", own.alias("h")), 6, labels


CONFIG = train.Config(hidden=8, classes=3, parts=2, epochs=3, rate=0.1)


def test_full_batch_learns_and_tries_the_pareto_orders(spark):
    edges, h, width, labels = workload(spark)
    edges = normalize.normalize(normalize.add_loops(edges, h.select("vid")))
    history = train.fit_full(edges, h, width, labels, CONFIG)
    assert history.epochs[-1]["loss"] < history.epochs[0]["loss"]
    assert history.order in train.candidates(CONFIG.widths(width))
    assert [e["updates"] for e in history.epochs] == [1, 2, 3]


def test_updates_by_subgraph_and_in_parallel(spark):
    edges, h, width, labels = workload(spark)
    batches = sampling.random_vertices(h.select("vid"), 3, 1)
    config = train.Config(hidden=8, classes=3, parts=2, epochs=1, rate=0.1, order="DSDS")
    one = train.fit_subgraphs(edges, h, width, labels, batches, config)
    two = train.fit_subgraphs(edges, h, width, labels, batches, config, kind="data_parallel", workers=2)
    assert one.updates == 3 and two.updates == 2
    assert all(np.isfinite(w).all() for w in one.weights + two.weights)


def collected(edges, bands, labels):
    """The graph as arrays: n, ends, weights, features, classes of training rows (-1 elsewhere)."""
    rows = sorted((r.vid, r.h) for r in bands.collect())
    index = {v: i for i, (v, _) in enumerate(rows)}
    e = [(index[r.src], index[r.dst], r.w) for r in edges.collect()]
    y = np.full(len(rows), -1)
    for r in labels.collect():
        if r.split == "train" and r.y is not None and r.vid in index:
            y[index[r.vid]] = r.y
    src, dst, w = (np.array(x) for x in zip(*e, strict=True))
    return len(rows), src.astype(int), dst.astype(int), w.astype(float), np.array([h for _, h in rows]), y


def by_hand(graphs, config, width, epochs, workers=1):
    """(losses, weights, updates): an update after each ``workers`` graphs, from their mean gradient."""
    weights, optimizer = train.initial_weights(config.widths(width), config.seed), train.OPTIMIZERS[config.optimizer](config.rate)
    losses, updates = [], 0
    for _ in range(epochs):
        some = []
        for first in range(0, len(graphs), workers):
            made = [train.local_pass(*g, weights) for g in graphs[first : first + workers] if (g[5] >= 0).any()]
            weights = optimizer.step(weights, [np.mean([m[0][l] for m in made], axis=0) for l in range(len(weights))])
            some.append(np.mean([m[1] for m in made]))
            updates += 1
        losses.append(float(np.mean(some)))
    return losses, weights, updates


def close(a, b):
    return all(np.allclose(x, y, atol=1e-9) for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("options", [{"order": "DSDS"}, {"order": "SDDS", "optimizer": "sgd"}, {"order": "DSSD", "replicas": 1}, {"order": "SSSS", "replicas": 2, "parts": 4}, {"order": "DSDSDS", "layers": 3}])
def test_full_batch_by_numpy(spark, options):
    edges, h, width, labels = workload(spark)
    normal = normalize.normalize(normalize.add_loops(edges, h.select("vid"))).persist()
    config = train.Config(**({"hidden": 8, "classes": 3, "parts": 2, "epochs": 2, "rate": 0.1} | options))
    history = train.fit_full(normal, h, width, labels, config)
    losses, weights, updates = by_hand([collected(normal, h, labels)], config, width, 2)
    assert np.allclose([e["loss"] for e in history.epochs], losses, atol=1e-9) and close(history.weights, weights) and history.updates == updates


def subgraphs(spark):
    edges, h, width, labels = workload(spark)
    batches = sampling.random_vertices(h.select("vid"), 4, 1)
    graphs = []
    for number in sorted(r.batch_id for r in batches.select("batch_id").distinct().collect()):
        batch = batches.where(F.col("batch_id") == number)
        own = h.join(batch.select("vid"), "vid", "left_semi").select("vid", "h")
        inner = normalize.normalize(normalize.add_loops(sampling.induced(edges, batch), own.select("vid")))
        graphs.append(collected(inner, own, labels))
    return edges, h, width, labels, batches, graphs


def test_subgraphs_by_numpy(spark):
    edges, h, width, labels, batches, graphs = subgraphs(spark)
    config = train.Config(hidden=8, classes=3, parts=2, epochs=2, rate=0.1, order="DSDS")
    for kind, workers in (("relayout", 1), ("data_parallel", 2)):
        history = train.fit_subgraphs(edges, h, width, labels, batches, config, kind=kind, workers=workers)
        losses, weights, updates = by_hand(graphs, config, width, 2, workers)
        assert history.updates == updates == (8 if workers == 1 else 4)
        assert close(history.weights, weights) and np.allclose([e["loss"] for e in history.epochs], losses, atol=1e-9)


def test_masked_training_draws_its_edges_from_the_seed(spark):
    edges, h, width, labels = workload(spark)
    mask = lambda e, epoch: sampling.masked_edges(e, seed=3, epoch=epoch, probability=0.5)
    config = train.Config(hidden=8, classes=3, parts=2, epochs=2, rate=0.1, order="DSDS", replicas=1)
    history = train.fit_full(edges, h, width, labels, config, mask=mask)
    weights, optimizer = train.initial_weights(config.widths(width), 0), train.OPTIMIZERS["adam"](0.1)
    for epoch in range(2):
        some = normalize.normalize(normalize.add_loops(mask(edges, epoch), h.select("vid")))
        gradients, loss = train.local_pass(*collected(some, h, labels), weights)
        weights = optimizer.step(weights, gradients)
        assert abs(history.epochs[epoch]["loss"] - loss) < 1e-9
    assert close(history.weights, weights)


def test_trials_need_epochs(spark):
    edges, h, width, labels = workload(spark)
    with pytest.raises(ValueError, match="do not try"):
        train.fit_full(edges, h, width, labels, train.Config(hidden=3, classes=2, epochs=1))


def test_replicas_by_memory(spark):
    edges, h, width, labels = workload(spark)
    for memory_, replicas in ((1e9, 4), (1_300.0, 1)):
        net = Relayout(edges, parts=4, replicas="auto", worker_memory=memory_, vertices=60, widths=(6, 8, 3))
        assert net.replicas == replicas


def test_experiment_rows(spark):
    edges, h, width, labels = workload(spark)
    rows = experiments.epochs(spark, "ring", edges, h.select("vid"), (8, 4, 3), 2)
    made = spark.createDataFrame(rows, experiments.RUN)
    assert {r.scheme for r in made.collect()} == set(experiments.SCHEMES)
    assert all(r.seconds > 0 and r.exchange_bytes > 0 for r in made.collect())
    assert experiments.speedups(made).count() == 4 and experiments.ratios(made).count() == 5
    each = experiments.epochs(spark, "ring", edges, h.select("vid"), (8, 4, 3), 2, orders=["DSDS", "SSSS"])
    assert [r[2] for r in each] == ["DSDS", "SSSS"] and each[0][10] < each[1][10]


def test_what_the_caller_keeps_stays_and_subgraphs_are_made_once(spark, monkeypatch):
    edges, h, width, labels, batches, _ = subgraphs(spark)
    frames = [df.persist() for df in (edges, h, labels, batches)]
    made = []
    for name in ("_subgraph", "_parallel_inputs"):
        monkeypatch.setattr(train, name, lambda *a, f=getattr(train, name): made.append(f.__name__) or f(*a))
    config = train.Config(hidden=8, classes=3, parts=2, epochs=2, rate=0.1, order="DSDS")
    for kind in ("relayout", "data_parallel"):
        train.fit_subgraphs(edges, h, width, labels, batches, config, kind=kind)
    assert all(df.storageLevel.useMemory for df in frames)
    assert sorted(made) == ["_parallel_inputs"] * 2 + ["_subgraph"] * 4
    for df in frames:
        df.unpersist()


def test_accuracy_runs_share_one_net(spark, monkeypatch):
    """The whole graph is normalised and loaded once, and each epoch's accuracy is that of its own weights."""
    edges, h, width, labels, batches, _ = subgraphs(spark)
    normal = normalize.normalize(normalize.add_loops(edges, h.select("vid"))).persist()
    loaded, shares = [], []
    monkeypatch.setattr(train, "load", lambda *a, f=train.load: loaded.append(f(*a)) or loaded[-1])
    config = train.Config(hidden=8, classes=3, parts=2, epochs=3, rate=0.1, order="DSDS")
    rows = experiments.accuracy(spark, "ring", edges, h, width, labels, batches, config, lambda e, b: normal).collect()
    assert len(loaded) == 1 and len(rows) == 9
    for epochs in (1, 2, 3):
        weights = by_hand([collected(normal, h, labels)], config, width, epochs)[1]
        net = Relayout(normal, parts=2)
        shares.append(train.accuracy(train.predict(net, "DSDS", h, weights), labels))
        net.close()
    assert [r.accuracy for r in sorted(rows, key=lambda r: r.epoch) if r.run == "full"] == shares


def test_settled_frames_stand_without_what_made_them(spark, tmp_path, monkeypatch):
    """Without a checkpoint folder a frame is only kept; with one its rows are read from there, and what was kept for it goes."""
    from pyspark import SparkContext

    from relayout.session import settled

    base = spark.range(100).selectExpr("id % 7 as k", "id").persist()
    held = [base]
    monkeypatch.setattr(SparkContext, "getCheckpointDir", lambda self: None)
    assert settled(base.groupBy("k").count(), held).storageLevel.useMemory
    assert held == [base]
    monkeypatch.undo()
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    got = settled(base.groupBy("k").count(), held)
    assert held == [] and not base.storageLevel.useMemory
    assert "Exchange" not in got._jdf.queryExecution().analyzed().toString()
    assert {(r["k"], r["count"]) for r in got.collect()} == {(k, 15 if k < 2 else 14) for k in range(7)}
    got.unpersist()


def test_standard_grams_are_those_of_long_form(spark):
    """A row for each id: repeated ids, texts too short for a gram or null, a null id; buckets that no training text has."""
    text = ["the quick brown fox", "jumps over", None, "abc", "", "lazy dogs sleep", "the quick brown dog jumps"]
    docs = spark.createDataFrame([(i // 2 if i % 5 else i, text[i % 7]) for i in range(40)] + [(None, "some text")], "doc_id long, text string")
    v = docs.select(F.col("doc_id").alias("vid")).distinct()
    training = v.where(features.split_of(F.col("vid")) == "train")
    counts = features.gram_counts(docs, 16)
    total = counts.groupBy("vid").agg(F.sum("n").alias("total"))
    long = counts.join(total, "vid").select("vid", "fid", (F.col("n") / F.col("total")).alias("val"))
    want = {r.vid: r.h for r in features.bands_of(features.standardised(long, training, training.count()), v, 16).collect()}
    rows = features.standard_grams(docs, 16).collect()
    assert len(rows) == len(want)
    assert all(np.allclose(r.h, want[r.vid], atol=1e-9) for r in rows)


def test_local_pass_takes_the_narrower_side_first():
    """Gradients and loss of layers that widen and that narrow, against the sparse product first; no wide matrix is aggregated."""
    rng = np.random.default_rng(1)
    a = rng.random((7, 7))
    a += a.T
    h, y, weights = rng.normal(size=(7, 6)), np.array([0, 1, -1, 0, 1, 1, -1]), [rng.normal(size=s) for s in ((6, 3), (3, 5), (5, 2))]
    seen = []
    gradients, loss = train.local_pass(7, None, None, None, h, y, weights, product=lambda x: seen.append(x.shape[1]) or a @ x)
    assert max(seen) == 3
    at = [h]
    for l, w in enumerate(weights):
        at.append(a @ at[-1] @ w if l == 2 else np.maximum(a @ at[-1] @ w, 0))
    p = np.exp(at[-1]) / np.exp(at[-1]).sum(axis=1, keepdims=True)
    used = y >= 0
    assert abs(loss + np.log(p[used, y[used]]).mean()) < 1e-12
    g = np.where(used[:, None], (p - np.eye(2)[y]) / used.sum(), 0)
    for l in (2, 1, 0):
        assert np.allclose(gradients[l], (a @ at[l]).T @ g)
        g = a @ g @ weights[l].T * (at[l] > 0)
