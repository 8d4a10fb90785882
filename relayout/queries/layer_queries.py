"""Layouts, products, layers, passes; every order of the products gives the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines, layout, products
from ..plans.orders import enumerate_orders, order_of
from ..session import training_conf
from ..sources import features, graphs
from ..training.engine import Matrix, Pass, Relayout
from . import query
from .common import EDGES, HIDDEN, OUT, PARTS, PASS, W1, W2, WIDTH, dense, generated, gradient, gradients, inputs, parts, passes, relu, sparse, weights

N = "(SELECT count(*) FROM part)"


@query(f"SELECT (fid // 2)::INT AS slice, vid, max(CASE WHEN fid % 2 = 0 THEN val END) AS c0, max(CASE WHEN fid % 2 = 1 THEN val END) AS c1 FROM ({generated(WIDTH)}) GROUP BY fid // 2, vid")
def slices_from_bands(spark, sf_dir):
    return layout.to_slices(inputs(spark, sf_dir), WIDTH, PARTS)


@query(generated(10))
def bands_from_slices(spark, sf_dir):
    """There and back, with a width that the parts do not divide."""
    return layout.long_bands(layout.to_bands(layout.to_slices(inputs(spark, sf_dir, 10), 10, PARTS), 10))


@query(
    f"""SELECT (p * 2 + fid // 4)::INT AS cell, p::INT AS panel, (fid // 4)::INT AS slice, vid, max(CASE WHEN fid % 4 = 0 THEN val END) AS c0, max(CASE WHEN fid % 4 = 1 THEN val END) AS c1,
  max(CASE WHEN fid % 4 = 2 THEN val END) AS c2, max(CASE WHEN fid % 4 = 3 THEN val END) AS c3 FROM ({generated(WIDTH)}), range(2) r(p) GROUP BY p, fid // 4, vid"""
)
def grid_layout(spark, sf_dir):
    return layout.to_grid(inputs(spark, sf_dir), WIDTH, PARTS, 2)


@query(f"SELECT ({PARTS} - 1) * {N} * {WIDTH} // {PARTS} AS moved")
def moved_elements(spark, sf_dir):
    v = parts(spark, sf_dir)
    return layout.moved_elements(v, WIDTH, PARTS, v.count())


@query(
    f"""WITH d AS (SELECT dst, count(*) AS n FROM ({EDGES}) GROUP BY dst), c AS (SELECT dst, sum(n) OVER (ORDER BY dst) - n AS before, sum(n) OVER () AS total FROM d)
SELECT dst, least(before * 4 // total, 3)::INT AS panel FROM c"""
)
def balanced_panels(spark, sf_dir):
    return layout.balanced_cuts(graphs.copurchase(spark, sf_dir), 4)


def _product(agg):
    def run(spark, sf_dir):
        slices = layout.to_slices(inputs(spark, sf_dir), WIDTH, PARTS)
        out = layout.long_slices(products.sparse_product(graphs.copurchase(spark, sf_dir), slices, agg=agg), WIDTH)
        return out.withColumn("val", F.round("val", 9)) if agg == "mean" else out

    return run


for name in ("sum", "mean", "max", "min"):
    text = sparse(EDGES, generated(WIDTH), {"mean": "avg"}.get(name, name))
    query(f"SELECT vid, fid, round(val, 9) AS val FROM ({text})" if name == "mean" else text, f"sparse_{name}")(_product(name))

PRODUCT = sparse(EDGES, generated(WIDTH))


@query(PRODUCT)
def sparse_copartitioned(spark, sf_dir):
    """The adjacency is there once a slice instead of being broadcast."""
    edges = layout.slice_edges(graphs.copurchase(spark, sf_dir), PARTS)
    return layout.long_slices(products.sparse_product(edges, layout.to_slices(inputs(spark, sf_dir), WIDTH, PARTS)), WIDTH)


def _grid(replicas):
    def run(spark, sf_dir):
        v = parts(spark, sf_dir)
        cells = layout.panel_edges(graphs.copurchase(spark, sf_dir), v.count(), PARTS, replicas)
        return layout.long_slices(products.sparse_product_grid(cells, layout.to_grid(inputs(spark, sf_dir), WIDTH, PARTS, replicas)), WIDTH)

    return run


for r in (1, 2, 4):
    query(PRODUCT, f"sparse_grid_R{r}")(_grid(r))

_sized = lambda f, *more: lambda spark, sf_dir: f(graphs.copurchase(spark, sf_dir), inputs(spark, sf_dir), WIDTH, parts(spark, sf_dir).count(), PARTS, *more)
query(PRODUCT, "baseline_band_broadcast")(_sized(baselines.band_broadcast))
query(PRODUCT, "baseline_replicated_band")(_sized(baselines.replicated_band, 2))
query(PRODUCT, "baseline_halo_exchange")(_sized(baselines.halo_exchange))


@query(PRODUCT)
def baseline_shuffle_join(spark, sf_dir):
    return baselines.shuffle_join(graphs.copurchase(spark, sf_dir), inputs(spark, sf_dir), WIDTH)


PART = f"least(floor({{}} * 4.0 / {N}), 3)"


@query(f"SELECT count(*) * {WIDTH} AS moved FROM (SELECT DISTINCT {PART.format('dst')} AS p, src FROM ({EDGES}) WHERE {PART.format('src')} <> {PART.format('dst')})")
def halo_volume(spark, sf_dir):
    rows = baselines.halo_rows(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir).count(), PARTS)
    return rows.agg((F.count(F.lit(1)) * WIDTH).alias("moved"))


@query(
    f"""SELECT {PART.format('dst')}::INT AS part, count(*) AS nonzeros, count(*) FILTER ({PART.format('src')} <> {PART.format('dst')}) AS cut,
  count(DISTINCT CASE WHEN {PART.format('src')} <> {PART.format('dst')} THEN src END) AS halo FROM ({EDGES}) GROUP BY 1"""
)
def edge_cut(spark, sf_dir):
    return baselines.cut_quality(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir).count(), PARTS)


def _dense(kernel):
    return lambda spark, sf_dir: layout.long_bands(products.dense_product(inputs(spark, sf_dir), W1, kernel=kernel))


query(dense(generated(WIDTH), weights(1, WIDTH, HIDDEN)), "dense_product")(_dense("arrow"))
query(dense(generated(WIDTH), weights(1, WIDTH, HIDDEN)), "dense_product_sql")(_dense("sql"))
for kind, text in {"relu": "greatest(val, 0.0)", "tanh": "round(tanh(val), 9)", "sigmoid": "round(1 / (1 + exp(-val)), 9)"}.items():
    query(f"SELECT vid, fid, {text} AS val FROM ({generated(WIDTH)})", f"activate_{kind}")(
        lambda spark, sf_dir, kind=kind: layout.long_bands(products.activate(inputs(spark, sf_dir), kind)).withColumn("val", F.round("val", 9))
    )


def _net(spark, sf_dir) -> Relayout:
    return Relayout(graphs.copurchase(spark, sf_dir), parts=PARTS, kernel="sql")


def _long(m: Matrix):
    return layout.long_slices(m.slices, m.width) if m.bands is None else layout.long_bands(m.bands)


def _layer(first: str):
    """One layer; sparse first ends in row bands, dense first in column slices."""

    def run(spark, sf_dir):
        net, held = _net(spark, sf_dir), Pass()
        h = Matrix(WIDTH, bands=inputs(spark, sf_dir))
        z = net.dense(net.sparse(h, held), W1, held) if first == "S" else net.sparse(net.dense(h, W1, held), held)
        return _long(Matrix(z.width, *(None if df is None else products.activate(df) for df in z)))

    return run


ONE_LAYER = f"{PASS} SELECT vid, fid, val FROM h1"
query(ONE_LAYER, "layer_sparse_first")(_layer("S"))
query(ONE_LAYER, "layer_dense_first")(_layer("D"))


def _backward(first: str):
    """The gradient at the first layer's output before its mask, from the generated upstream gradient."""

    def run(spark, sf_dir):
        net, held = _net(spark, sf_dir), Pass()
        g = Matrix(OUT, bands=inputs(spark, sf_dir, OUT))
        down = net.dense(net.sparse(g, held, back=True), W2.T, held) if first == "S" else net.sparse(net.dense(g, W2.T, held), held, back=True)
        return _long(down)

    return run


query(f"{PASS} SELECT vid, fid, val FROM d1", "backward_sparse_first")(_backward("S"))
query(f"{PASS} SELECT vid, fid, val FROM d1", "backward_dense_first")(_backward("D"))


def _gradient(source: str):
    """The second layer's weight gradient: from the forward product, from the backward product, or computed again."""

    def run(spark, sf_dir):
        net, held = _net(spark, sf_dir), Pass()
        h1 = Matrix(HIDDEN, bands=products.activate(net.dense(net.sparse(Matrix(WIDTH, bands=inputs(spark, sf_dir)), held), W1, held).bands))
        g2 = Matrix(OUT, bands=inputs(spark, sf_dir, OUT))
        if source == "reuse":
            return products.gradient_parts(h1.bands, net.bands(net.sparse(g2, held, back=True), held).bands)
        if source == "recompute":  # the narrower side
            return products.gradient_parts(h1.bands, net.bands(net.sparse(g2, Pass(), back=True), held).bands)
        return products.gradient_parts(net.bands(net.sparse(h1, held), held).bands, g2.bands)

    return run


for source in ("memo", "reuse", "recompute"):
    query(f"{PASS} SELECT i, j, val FROM y2", f"weight_grad_{source}")(_gradient(source))


def _forward(order: str):
    def run(spark, sf_dir):
        out = _net(spark, sf_dir).forward(order, inputs(spark, sf_dir), [W1, W2], Pass(keeping=False), memoize=False).outputs[-1]
        return _long(out)

    return run


for order in ("SS", "SD", "DS", "DD"):
    query(f"{PASS} SELECT vid, fid, val FROM z2", f"forward2_{order}")(_forward(order))

W3 = features.generated_weights(3, OUT, 2)


@query(
    f"""{PASS}, h2 AS ({relu('FROM z2')}), t3 AS ({sparse('FROM e', 'FROM h2')}), w3 AS ({weights(3, OUT, 2)})
SELECT vid, fid, val FROM ({dense('FROM t3', 'FROM w3')})"""
)
def forward3(spark, sf_dir):
    out = _net(spark, sf_dir).forward("DSD", inputs(spark, sf_dir), [W1, W2, W3], Pass(keeping=False), memoize=False).outputs[-1]
    return _long(out)


def _epoch(order: str, widths: tuple[int, ...] = (WIDTH, HIDDEN, OUT), **options):
    def run(spark, sf_dir):
        with training_conf(spark):
            # tiles are counted, and kept, by the net itself
            edges = graphs.copurchase(spark, sf_dir).persist() if "replicate" in options else graphs.copurchase_tiles(spark, sf_dir, PARTS)
            net = Relayout(edges, parts=PARTS, **options)
            given = [features.generated_weights(l, a, b) for l, (a, b) in enumerate(zip(widths, widths[1:], strict=False), 1)]
            found = net.epoch(order, net.load(inputs(spark, sf_dir, widths[0]), widths[0]), given, inputs(spark, sf_dir, widths[-1]))
            net.close()
            if "replicate" in options:
                edges.unpersist()
        rows = [(l, i, j, float(x) + 0.0) for l, y in enumerate(found, 1) for i, row in enumerate(y) for j, x in enumerate(row)]
        return spark.createDataFrame(rows, "layer int, i int, j int, val double")

    return run


TWO = PASS + gradients(2)
for number in range(len(enumerate_orders(2))):
    query(TWO, f"epoch_gradients_{number}")(_epoch(order_of(number)))
for r in (1, 2, 4):
    query(TWO, f"epoch_gradients_R{r}")(_epoch("DSDS", replicas=r))
query(TWO, "epoch_gradients_copies")(_epoch("SDSD", replicate="slices"))
for order in ("SDSDSD", "DSDSDS", "DDSSDD"):
    query(passes((WIDTH, HIDDEN, OUT, 2)) + gradients(3), f"epoch_gradients3_{order}")(_epoch(order, (WIDTH, HIDDEN, OUT, 2)))


def _volumes_sql() -> str:
    """Charged columns of each order, and where the engine departs from them: by number, with a > b > c the widths."""
    from .plan_queries import _costs_sql

    table = _costs_sql([("net", WIDTH, HIDDEN, OUT)])
    departs = f"CASE id WHEN 6 THEN {HIDDEN} WHEN 9 THEN {HIDDEN} WHEN 14 THEN -{HIDDEN} WHEN 15 THEN -{HIDDEN} ELSE 0 END"
    extra = f"CASE WHEN id IN (6, 9) THEN {HIDDEN} ELSE 0 END"
    return f"SELECT id, ord, comm AS charged, (comm + {departs})::BIGINT AS switched, {extra}::BIGINT AS extra, sparse, (({PARTS} - 1) * {N} * (comm + {departs}) // {PARTS})::BIGINT AS moved FROM ({table})"


@query(_volumes_sql())
def order_volumes(spark, sf_dir):
    """What passes of all orders send, the gradient at the input included, beside what the model charges.

    Two orders need the first layer's output in a layout in which it is nowhere at hand, only for the mask: that is ``extra``. Two have a
    gradient at hand in slices that the model changes to them.
    """
    from ..plans.costs import order_cost
    from ..training.train import elements

    n, rows = parts(spark, sf_dir).count(), []
    with training_conf(spark):
        net = Relayout(graphs.copurchase(spark, sf_dir).persist(), parts=PARTS, kernel="sql")  # it keeps bands dealt by vertex
        h, up = net.load(inputs(spark, sf_dir), WIDTH), inputs(spark, sf_dir, OUT)
        for number in range(16):
            run = net.measured(order_of(number), h, [W1, W2], up, input_gradient=True)
            cost = order_cost(order_of(number), (WIDTH, HIDDEN, OUT))
            rows.append((number, order_of(number), cost.comm, sum(run.switched), sum(run.extra), sum(run.sparse), elements(run, n, PARTS, PARTS)))
        net.close()
        net.forward_edges.unpersist()
    return spark.createDataFrame(rows, "id int, ord string, charged long, switched long, extra long, sparse long, moved long")


@query(
    f"""WITH v(graph, n) AS (SELECT 'parts', {N} UNION ALL SELECT 'typed', (SELECT count(*) FROM part) + (SELECT count(*) FROM supplier)),
m AS (SELECT graph, n * 3 * ({WIDTH} + {HIDDEN} + {HIDDEN} + {OUT}) AS band, n * ({WIDTH} + 4 * {HIDDEN} + 2 * {OUT}) // 2 + n * ({WIDTH} + 2 * {HIDDEN} + {OUT}) AS replicated, 3 * n * (4 * {HIDDEN}) // 4 AS own FROM v)
SELECT round(exp(avg(ln(band::DOUBLE / own))), 9) AS band_broadcast, round(exp(avg(ln(replicated::DOUBLE / own))), 9) AS replicated_band FROM m"""
)
def speedup_geomean(spark, sf_dir):
    """Geometric means over two graphs of the elements that passes of the baselines send, over those of the order with least volume."""
    from ..training.train import elements

    rows = []
    supplies = graphs.typed(spark, sf_dir).where("rel = 'supplies'")
    at = lambda c: F.when(F.col(c) >= graphs.SUPPLIERS, F.col(c) - graphs.SUPPLIERS + parts(spark, sf_dir).count()).otherwise(F.col(c)).alias(c)
    both = supplies.select(at("src"), at("dst"), "w")
    several = {
        "parts": (graphs.copurchase(spark, sf_dir), parts(spark, sf_dir)),
        "typed": (both.union(products.reverse(both)), parts(spark, sf_dir).union(graphs.vertices(spark, sf_dir, "supplier", "s_suppkey").select(F.col("vid") + parts(spark, sf_dir).count()))),
    }
    with training_conf(spark):
        for name, (edges, vertices) in several.items():
            edges, vertices = edges.persist(), vertices.persist()
            n, moved = vertices.count(), {}
            for scheme, replicas, order in (("band", 1, "SSSS"), ("replicated", 2, "SSSS"), ("own", PARTS, "DSDS")):
                net = Relayout(edges, parts=PARTS, replicas=replicas, kernel="sql")
                run = net.measured(order, net.load(features.generated(vertices, WIDTH), WIDTH), [W1, W2], features.generated(vertices, OUT), input_gradient=True)
                moved[scheme] = elements(run, n, PARTS, replicas)
                net.close()
            edges.unpersist()
            vertices.unpersist()
            rows.append((name, moved["band"] / moved["own"], moved["replicated"] / moved["own"]))
    ratios = spark.createDataFrame(rows, "graph string, band_broadcast double, replicated_band double")
    mean = lambda c: F.round(F.exp(F.avg(F.log(c))), 9).alias(c)
    return ratios.agg(mean("band_broadcast"), mean("replicated_band"))


@query(
    f"""WITH x AS (SELECT vid, max(exp(val)) AS top, sum(exp(val)) AS total, max(CASE WHEN fid = vid * 48271 % {OUT} THEN exp(val) END) AS own
  FROM ({generated(OUT)}) GROUP BY vid) SELECT vid, round(-ln(own / total), 9) AS loss FROM x WHERE vid * 48271 % 10 < 6"""
)
def softmax_loss(spark, sf_dir):
    from ..training.loss import softmax_xent

    v = parts(spark, sf_dir)
    labels = v.select("vid", features.generated_labels(F.col("vid"), OUT).alias("y"), features.split_of(F.col("vid")).alias("split"))
    out = softmax_xent(inputs(spark, sf_dir, OUT), labels, 1)
    return out.join(labels.where("split = 'train'").select(F.col("vid").alias("v")), F.col("vid") == F.col("v")).select("vid", F.round("loss", 9).alias("loss"))


ORDERS = "SELECT o_orderkey AS vid FROM orders"


@query(
    f"""WITH g AS ({gradient(generated(4, ORDERS), generated(3, ORDERS))}), w AS ({weights(1, 4, 3)})
SELECT i, j, round(w.w - 0.01 * coalesce(g.val / (sqrt(g.val * g.val) + 1e-8), 0), 9) AS val FROM w LEFT JOIN g USING (i, j)"""
)
def adam_step(spark, sf_dir):
    """A first step by the gradient of one dense layer over all orders."""
    from ..training.loss import Adam

    v = graphs.vertices(spark, sf_dir, "orders", "o_orderkey")
    found = products.weight_gradient(features.generated(v, 4), features.generated(v, 3), (4, 3))
    (w,) = Adam(0.01).step([features.generated_weights(1, 4, 3)], [found])
    return spark.createDataFrame([(i, j, round(float(x), 9)) for i, row in enumerate(w) for j, x in enumerate(row)], "i int, j int, val double")


@query(f"{PASS} SELECT vid, arg_max(fid, val * 1000 - fid)::INT AS predicted FROM z2 GROUP BY vid")
def predict(spark, sf_dir):
    from ..training.train import predict as run

    return run(_net(spark, sf_dir), "SDSD", inputs(spark, sf_dir), [W1, W2])


@query(f"{PASS} SELECT (SELECT count(*) FROM z2) AS places, 0.0::DOUBLE AS gap")
def schemes_agree(spark, sf_dir):
    """Largest difference of the forward pass between two orders, and how many places there are."""
    from ..training.measures import largest_difference

    a, b = _forward("SS")(spark, sf_dir).persist(), _forward("DD")(spark, sf_dir)
    out = spark.createDataFrame([(a.count(), largest_difference(a, b))], "places long, gap double")
    a.unpersist()
    return out
