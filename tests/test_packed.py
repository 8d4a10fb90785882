"""Adjacencies too large to be broadcast: as tiles, beside SQL and brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from oracle import compare
from relayout import queries
from relayout.operators import layout, packed, products
from relayout.training.engine import Relayout

NAMES = [
    "layer_sparse_first", "layer_dense_first", "backward_sparse_first", "backward_dense_first", "forward2_DS", "forward2_SD", "schemes_agree",
    "epoch_gradients_9", "epoch_gradients_R2", "epoch_gradients_R4", "epoch_gradients3_DDSSDD",
]


@pytest.mark.parametrize("name", NAMES)
def test_no_large_adjacency_is_broadcast(spark, data, monkeypatch, name):
    monkeypatch.setattr(products, "BROADCAST_EDGES", 10)
    made = []
    place = packed.place
    monkeypatch.setattr(packed, "place", lambda *a, **k: made.append(1) or place(*a, **k))
    compare(spark, data, queries.queries()[name], queries.oracle_sql()[name])
    assert made


def test_bytes_of_numbers():
    for x in ([5], [0, 255], [-7, 1 << 40, 3], [9, 9], [-(1 << 62), 1 << 61]):
        assert packed.stretch(packed.squeeze(np.array(x, dtype=np.int64))).tolist() == x


@pytest.mark.parametrize("agg", ["sum", "mean", "max", "min"])
@pytest.mark.parametrize("replicas", [1, 2, 4])
def test_tiles_multiply_as_rows_do(spark, monkeypatch, agg, replicas):
    """Sparse ids, weights of their own, ends without a row."""
    monkeypatch.setattr(packed, "TILE", 20)
    monkeypatch.setattr(packed, "CHUNK", 7)
    monkeypatch.setattr(products, "BROADCAST_EDGES", 10)
    rng = np.random.default_rng(1)
    rows = [(int(a) * 1000, int(b) * 1000, float(w)) for a, b, w in zip(rng.integers(0, 30, 200), rng.integers(0, 40, 200), rng.normal(size=200), strict=True)]
    bands = spark.createDataFrame([(v * 1000, [float(v), 1.5, -v / 7, 2.0, 3.0]) for v in range(2, 35)], "vid long, h array<double>")
    edges = spark.createDataFrame(rows, "src long, dst long, w double")
    for back in (False, True):
        net = Relayout(edges, parts=4, replicas=replicas, agg=agg)
        from relayout.training.engine import Matrix, Pass

        got = {(r.vid, r.fid): r.val for r in layout.long_slices(net.sparse(Matrix(5, bands=bands), Pass(), back=back).slices, 5).collect()}
        own = products.reverse(edges) if back else edges
        want = {(r.vid, r.fid): r.val for r in layout.long_slices(products.sparse_product(own, layout.to_slices(bands, 5, 4), agg=agg), 5).collect()}
        assert got.keys() == want.keys()
        assert all(abs(got[k] - want[k]) < 1e-12 for k in want)
        net.close()


def test_cuts_are_balanced(spark):
    edges = spark.createDataFrame([(i, j, 1.0) for i in range(40) for j in range(i)], "src long, dst long, w double")
    assert packed.cuts(packed.pack(edges), 4) == layout.panel_cuts(edges, 4)


@pytest.mark.parametrize("spread", [1, 1 << 40])
def test_tiles_of_shared_keys(spark, monkeypatch, spread):
    """Repeated rows, nulls, a key of many ids, ids far apart; small chunks; the tiles serve both ways and are not split by panel."""
    for name, n in (("RANGE", 40), ("KEYS", 50), ("PAIRS", 30), ("TILE", 25)):
        monkeypatch.setattr(packed, name, n)
    monkeypatch.setattr(products, "BROADCAST_EDGES", 10)
    rng = np.random.default_rng(2)
    rows = [(int(i) * spread - 7, int(k)) for i, k in zip(rng.integers(0, 60, 300), rng.integers(0, 90, 300), strict=True)]
    rows += rows[:20] + [(i * spread - 7, -5) for i in range(40)] + [(None, 1), (3, None)]
    by = {}
    for i, k in rows:
        if i is not None and k is not None:
            by.setdefault(k, set()).add(i)
    want = {(a, b) for some in by.values() for a in some for b in some if a != b}
    made = packed.sharing(spark.createDataFrame(rows, "id long, key long"), 4)
    got = [(r.src, r.dst, r.w) for r in packed.unpack(made.tiles).collect()]
    assert len(got) == len(want)
    assert {(a, b) for a, b, _ in got} == want
    assert {w for *_, w in got} == {1.0}
    assert made.starts == sorted(made.starts)
    assert len(made.starts) % 4 == 0
    from relayout.training.engine import Matrix, Pass

    bands = spark.createDataFrame([(v * spread - 7, [float(v), 1.0]) for v in range(60)], "vid long, h array<double>")
    for replicas in (1, 2):
        net = Relayout(made, parts=4, replicas=replicas)
        for back in (False, True):
            out = {(r.vid, r.fid): r.val for r in layout.long_slices(net.sparse(Matrix(2, bands=bands), Pass(), back=back).slices, 2).collect()}
            assert out == {(v, f): sum((a + 7) / spread if f == 0 else 1.0 for a, b in want if b == v) for v in {b for _, b in want} for f in range(2)}
        assert len(net.placed) == 1
        net.close()
    assert packed.unpack(packed.sharing(spark.createDataFrame([], "id long, key long"), 4).tiles).count() == 0


@pytest.mark.parametrize("most", [10, 1 << 20])
def test_training_on_tiles_is_training_on_rows(spark, monkeypatch, most):
    """Full batch and both kinds of subgraphs, with vertices that have no edge."""
    from relayout.operators import normalize, sampling
    from relayout.sources import graphs
    from relayout.training import train

    monkeypatch.setattr(products, "BROADCAST_EDGES", most)
    rng = np.random.default_rng(3)
    members = spark.createDataFrame([(int(i), int(k)) for i, k in zip(rng.integers(0, 40, 60), rng.integers(0, 25, 60), strict=True)], "id long, key long").persist()
    bands = spark.createDataFrame([(v, rng.normal(size=6).tolist()) for v in range(44)], "vid long, h array<double>").persist()
    labels = spark.createDataFrame([(v, v % 3, "train" if v % 4 else "test") for v in range(44)], "vid long, y int, split string")
    config = train.Config(hidden=4, classes=3, order="DSDS", epochs=2, rate=0.1)
    rows, tiles = graphs.sharing(members, "key").persist(), packed.sharing(members, 4)
    whole = packed.normalised(tiles, bands.select("vid"))
    loops = normalize.normalize(normalize.add_loops(rows, bands.select("vid")))
    want = {(r.src, r.dst): r.w for r in loops.collect()}
    got = {(r.src, r.dst): r.w for r in packed.unpack(whole.tiles, whole.scale).collect()}
    assert got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) < 1e-12 for k in want)
    batches = sampling.random_vertices(bands.select("vid"), 2, 5)
    runs = [(train.fit_full(e, bands, 6, labels, config), train.fit_full(f, bands, 6, labels, config)) for e, f in [(whole, loops)]]
    for kind in ("relayout", "data_parallel"):
        runs.append(tuple(train.fit_subgraphs(e, bands, 6, labels, batches, config, kind=kind) for e in (tiles, rows)))
    for a, b in runs:
        assert a.updates == b.updates > 0
        assert all(np.allclose(x, y, atol=1e-10) for x, y in zip(a.weights, b.weights, strict=True))
        assert [e["accuracy"] for e in a.epochs] == [e["accuracy"] for e in b.epochs]
    members.unpersist()


def test_made_tiles_are_not_broadcast_as_rows(spark, monkeypatch):
    monkeypatch.setattr(packed, "FEW", 10)
    made = packed.sharing(spark.createDataFrame([(i, i // 4) for i in range(40)], "id long, key long"), 4)
    net = Relayout(made, parts=4)
    assert net.tiles is not None and net.replicate != "broadcast"
    net.close()


@pytest.mark.parametrize("spread", [1, 1 << 20, 1 << 33])
def test_keys_and_ids_of_any_range(spark, spread):
    """Keys and ids that fit one number together, and those that do not, negative ones among them; repeated rows."""
    rows = [((i * 7 % 30 - 9) * spread, (i % 11 - 5) * spread) for i in range(200)]
    by = {}
    for i, k in rows:
        by.setdefault(k, set()).add(i)
    want = {(a, b) for some in by.values() for a in some for b in some if a != b}
    got = [(r.src, r.dst) for r in packed.unpack(packed.sharing(spark.createDataFrame(rows + rows, "id long, key long"), 4).tiles).collect()]
    assert len(got) == len(want)
    assert set(got) == want


def test_distinct_pairs_are_sorted_not_hashed(monkeypatch):
    monkeypatch.setattr(np, "unique", None)
    x = np.array([5, 1, 5, 1 << 63, 0, 0], np.uint64)
    assert packed.ordered(x).tolist() == [0, 1, 5, 1 << 63]
    assert packed.ordered(np.zeros(0, np.uint64)).tolist() == []


def memberships(seed=4):
    """Common keys, keys within a common one, keys that overlap it, ids with the same keys, repeated rows, nulls and ids with a key of their own."""
    rng = np.random.default_rng(seed)
    rows = [(i, 0) for i in range(25)] + [(i, 1) for i in range(20, 34)] + [(i, 10 + i // 2) for i in range(20)] + [(i, 40 + i) for i in range(44)]
    return rows + [(int(i), 90 + int(k)) for i, k in zip(rng.integers(0, 40, 40), rng.integers(0, 20, 40), strict=True)] + [(3, 0), (None, 0), (3, None)]


def linked(rows):
    by = {}
    for i, k in rows:
        if i is not None and k is not None:
            by.setdefault(k, set()).add(i)
    return {(a, b) for some in by.values() for a in some for b in some if a != b}


def test_classes_stand_for_all_pairs(spark):
    """Pairs of classes, and of ids in one class, are the pairs of ids that share a key; keys within a common one make no class."""
    rows = memberships()
    made = packed.classed(spark.createDataFrame(rows, "id long, key long"), 4)
    tiles = {(r.src, r.dst) for r in packed.unpack(made.tiles).collect()}
    ids = {}
    for i, c in zip(made.ids.tolist(), made.names[made.of].tolist(), strict=True):
        ids.setdefault(c, []).append(i)
    got = {(a, b) for c in ids for d in ids if c == d or (c, d) in tiles for a in ids[c] for b in ids[d] if a != b}
    assert got == linked(rows)
    assert len(tiles) < len(got) / 2
    made = packed.classed(spark.createDataFrame([(i, 0) for i in range(30)] + [(i, 1 + i // 2) for i in range(30)], "id long, key long"), 4)
    assert len(made.names) == 1
    assert packed.unpack(made.tiles).count() == 0
    assert not len(packed.classed(spark.createDataFrame([(1, 1), (2, 2)], "id long, key long"), 4).ids)


def test_training_on_classes_is_training_on_rows(spark):
    """Full batch and both kinds of subgraphs, with vertices that have no edge, and every order; no pair of ids is made."""
    from relayout.operators import normalize, sampling
    from relayout.plans.orders import enumerate_orders
    from relayout.training import train

    rng = np.random.default_rng(3)
    rows = memberships()
    bands = spark.createDataFrame([(v, rng.normal(size=6).tolist()) for v in range(48)], "vid long, h array<double>").persist()
    labels = spark.createDataFrame([(v, v % 3, "train" if v % 4 else "test") for v in range(48)], "vid long, y int, split string")
    edges = spark.createDataFrame([(a, b, 1.0) for a, b in sorted(linked(rows))], "src long, dst long, w double").persist()
    made = packed.classed(spark.createDataFrame(rows, "id long, key long"), 4)
    whole = packed.normalised(made, bands.select("vid"))
    loops = normalize.normalize(normalize.add_loops(edges, bands.select("vid"))).persist()
    batches = sampling.random_vertices(bands.select("vid"), 2, 5)
    config = train.Config(hidden=4, classes=3, order="DSDS", epochs=2, rate=0.1)
    runs = [tuple(train.fit_full(e, bands, 6, labels, config) for e in (whole, loops))]
    for kind in ("relayout", "data_parallel"):
        runs.append(tuple(train.fit_subgraphs(e, bands, 6, labels, batches, config, kind=kind) for e in (made, edges)))
    for a, b in runs:
        assert a.updates == b.updates > 0
        assert all(np.allclose(x, y, atol=1e-10) for x, y in zip(a.weights, b.weights, strict=True))
        assert [e["accuracy"] for e in a.epochs] == [e["accuracy"] for e in b.epochs]
    weights = train.initial_weights((6, 4, 2), 0)
    net, other = Relayout(whole, parts=4), Relayout(loops, parts=4)
    up = bands.select("vid", F.slice("h", 1, 2).alias("h"))
    for order in enumerate_orders(2)[6:10:3]:
        assert all(np.allclose(x, y, atol=1e-10) for x, y in zip(net.epoch(order, bands, weights, up), other.epoch(order, bands, weights, up), strict=True))
    with pytest.raises(ValueError, match="by classes"):
        Relayout(made, parts=4)
