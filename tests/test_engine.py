"""Passes against dense NumPy: values, gradients, invariants, plan shapes, refusals."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from relayout.operators import baselines, layout, products
from relayout.plans.orders import order_of
from relayout.session import training_conf
from relayout.sources import features
from relayout.training import measures
from relayout.training.engine import Matrix, Pass, Relayout
from relayout.training.loss import Adam
from relayout.training.train import local_pass

LOOPED = [(0, 1), (0, 2), (1, 2), (2, 3), (3, 0)] + [(i, i) for i in range(4)]
W = [features.generated_weights(1, 4, 3), features.generated_weights(2, 3, 2)]
Y2 = [[-0.2353515625, 0.23828125], [0.1806640625, 0.720703125], [-0.630859375, 1.611328125]]
Y1 = [[-0.724609375, -0.1640625, 1.5380859375], [0.19921875, -0.234375, -0.384765625], [-0.009765625, 0.375, -0.4384765625], [0.1494140625, -0.375, 0.2158203125]]


@pytest.fixture(scope="module")
def toy(spark):
    edges = spark.createDataFrame([(a, b, 1.0) for a, b in LOOPED], "src long, dst long, w double")
    vertices = spark.range(4).withColumnRenamed("id", "vid")
    up = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0]), (2, [-1.0, 0.5]), (3, [0.25, 0.0])], "vid long, h array<double>")
    return edges, features.generated(vertices, 4), up


@pytest.mark.parametrize("number", [0, 5, 7, 10, 15])
def test_toy_gradients(spark, toy, number):
    edges, h, up = toy
    with training_conf(spark):
        for parts in (1, 3):
            y1, y2 = Relayout(edges, parts=parts).epoch(order_of(number), h, W, up)
            assert y2.tolist() == Y2 and y1.tolist() == Y1


def test_adjacency_once_a_slice_gives_the_same(spark, toy):
    edges, h, up = toy
    with training_conf(spark):
        y1, _ = Relayout(edges, parts=2, replicate="slices", kernel="sql").epoch("DSDS", h, W, up)
    assert y1.tolist() == Y1


def test_round_trip_and_padding(spark):
    v = spark.range(11).withColumnRenamed("id", "vid")
    for width, parts in ((7, 3), (2, 5), (8, 4)):
        h = features.generated(v, width)
        back = layout.to_bands(layout.to_slices(h, width, parts), width)
        assert back.exceptAll(h.select("vid", "h")).isEmpty() and back.count() == 11


def test_moved_elements_are_the_model(spark):
    v = spark.range(1000).withColumnRenamed("id", "vid")
    assert layout.moved_elements(v, 16, 4, 1000).first()[0] == 12_000


def test_exchanges(spark, toy):
    edges, h, _ = toy
    with training_conf(spark):
        one = products.sparse_product(edges, layout.to_slices(h, 4, 2))
        assert measures.exchanges(one) == 1
        cells = layout.panel_edges(edges, 4, 4, 2).persist()
        cells.count()
        assert measures.exchanges(products.sparse_product_grid(cells, layout.to_grid(h, 4, 4, 2))) == 1
        cells.unpersist()


def test_schemes_agree_on_edge_cases(spark):
    v = spark.range(9).withColumnRenamed("id", "vid")
    hub = [(i, 0, 1.0) for i in range(1, 8)] + [(3, 5, -0.5), (5, 3, 0.25)]  # vertex 8 is alone
    edges, h = spark.createDataFrame(hub, "src long, dst long, w double"), features.generated(v, 5)
    want = baselines.shuffle_join(edges, h, 5)
    for got in (
        layout.long_slices(products.sparse_product(edges, layout.to_slices(h, 5, 3)), 5),
        baselines.band_broadcast(edges, h, 5, 9, 4),
        baselines.replicated_band(edges, h, 5, 9, 4, 2),
        baselines.halo_exchange(edges, h, 5, 9, 4),
    ):
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_empty_graph(spark):
    v = spark.range(3).withColumnRenamed("id", "vid")
    edges = spark.createDataFrame([], "src long, dst long, w double")
    assert products.sparse_product(edges, layout.to_slices(features.generated(v, 4), 4, 2)).count() == 0


def test_refusals(spark, toy):
    edges, h, _ = toy
    with pytest.raises(ValueError, match="not linear"):
        Relayout(edges, parts=2, agg="max").forward("DS", h, W)
    with pytest.raises(ValueError, match="do not divide"):
        layout.to_grid(h, 4, 4, 3)


def test_activation_layouts(spark, toy):
    _, h, _ = toy
    a = layout.long_bands(products.activate(h, "tanh"))
    b = layout.long_slices(products.activate(layout.to_slices(h, 4, 2), "tanh"), 4)
    assert measures.largest_difference(a, b) == 0


def test_local_pass_matches_finite_differences():
    rng = np.random.default_rng(0)
    n, src, dst = 6, rng.integers(0, 6, 14), rng.integers(0, 6, 14)
    w, h, y = rng.random(14), rng.random((6, 4)), np.array([0, 1, -1, 1, 0, -1])
    weights = [rng.standard_normal((4, 3)), rng.standard_normal((3, 2))]
    gradients, _ = local_pass(n, src, dst, w, h, y, weights)
    for l in (0, 1):
        for at in ((0, 0), (2, 1)):
            moved = [x.copy() for x in weights]
            moved[l][at] += 1e-6
            up = local_pass(n, src, dst, w, h, y, moved)[1]
            moved[l][at] -= 2e-6
            down = local_pass(n, src, dst, w, h, y, moved)[1]
            assert abs((up - down) / 2e-6 - gradients[l][at]) < 1e-6


def test_adam_first_step_is_the_rate():
    (w,) = Adam(0.1).step([np.zeros(2)], [np.array([3.0, -2.0])])
    assert np.allclose(w, [-0.1, 0.1])


def test_backward_sides_agree(spark, toy):
    edges, _, up = toy
    net, held = Relayout(edges, parts=2, kernel="sql"), Pass()
    g = Matrix(2, bands=up)
    one = net.dense(net.sparse(g, held, back=True), W[1].T, held)
    two = net.sparse(net.dense(g, W[1].T, held), held, back=True)
    assert measures.largest_difference(layout.long_bands(one.bands), layout.long_slices(two.slices, 3)) == 0
    assert held.switched == [2, 2, 3] and F is not None
