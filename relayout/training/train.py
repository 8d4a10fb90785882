"""Training: full batch, one subgraph after another, data-parallel subgraphs; choice of the order by cost model and trial epochs."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import layout, normalize, packed, sampling
from ..plans.costs import order_cost
from ..plans.orders import enumerate_orders, pareto_of
from ..session import ship, tidy, training_conf, trim
from .engine import Matrix, Pass, Relayout
from .loss import OPTIMIZERS, softmax_xent


@dataclass
class Config:
    hidden: int = 16
    layers: int = 2
    classes: int = 4
    parts: int = 4
    epochs: int = 5
    rate: float = 0.01
    optimizer: str = "adam"
    order: str | None = None
    trial_epochs: int = 1
    seed: int = 0
    activation: str = "relu"
    replicas: int | str | None = None
    worker_memory: float = 4e9

    def widths(self, features: int) -> tuple[int, ...]:
        return (features, *[self.hidden] * (self.layers - 1), self.classes)


@dataclass
class History:
    order: str = ""
    candidates: list[str] = field(default_factory=list)
    weights: list[np.ndarray] = field(default_factory=list)
    epochs: list[dict] = field(default_factory=list)
    updates: int = 0
    replicas: int = 0

    def frame(self, spark, run: str) -> DataFrame:
        rows = [(run, e["epoch"], e["order"], e["seconds"], e["loss"], e["accuracy"], e["moved"], e["updates"]) for e in self.epochs]
        return spark.createDataFrame(rows, "run string, epoch int, ord string, seconds double, loss double, accuracy double, moved long, updates int")


def initial_weights(widths: tuple[int, ...], seed: int) -> list[np.ndarray]:
    rng = np.random.default_rng(seed)
    return [rng.uniform(-1, 1, (a, b)) * np.sqrt(6 / (a + b)) for a, b in zip(widths, widths[1:], strict=False)]


def candidates(widths: tuple[int, ...]) -> list[str]:
    """Orders that no other beats in both moved and sparse columns."""
    costs = [(o, c.comm, c.sparse) for o in enumerate_orders(len(widths) - 1) for c in [order_cost(o, widths)]]
    return [o for o, *_ in pareto_of(costs)]


def predict(net: Relayout, order: str, features: DataFrame | Matrix, weights: list[np.ndarray]) -> DataFrame:
    """(vid, predicted) of all vertices."""
    run = net.forward(order, features, weights, Pass(keeping=False), memoize=False)
    return _predicted(net.bands(run.outputs[-1], run).bands)


def accuracy(predicted: DataFrame, labels: DataFrame, split: str = "test") -> float:
    met = predicted.join(labels.where(F.col("split") == split).withColumnRenamed("vid", "y_vid"), F.col("vid") == F.col("y_vid"))
    return float(met.agg(F.avg((F.col("predicted") == F.col("y")).cast("double"))).first()[0] or 0.0)


def _predicted(bands: DataFrame) -> DataFrame:
    return bands.select("vid", (F.array_position("h", F.array_max("h")) - 1).cast("int").alias("predicted"))


def _epoch(net, order, features, labels, weights, rows, *, told: dict | None = None):
    """(gradients, loss, what the pass counted). ``told`` gets the accuracy of the weights as they were, and the seconds that it took."""
    run = net.forward(order, features, weights)
    logits = net.bands(run.outputs[-1], run).bands
    found = softmax_xent(logits, labels, rows).persist()
    loss = float(found.agg(F.sum("loss")).first()[0] or 0.0) / rows
    if told is not None:
        began = time.perf_counter()
        told |= {"accuracy": accuracy(_predicted(logits), labels), "seconds": time.perf_counter() - began}
    net.backward(order, run, found.select("vid", "h"), weights, loose=True)
    gradients = [run.gradients[l] for l in range(1, len(weights) + 1)]
    run.release()
    found.unpersist()
    return gradients, loss, run


def _keep(*frames: DataFrame) -> list[DataFrame]:
    """Keeps the frames that nobody has kept, and gives those: what a caller keeps stays when a run ends."""
    new = [df for df in frames if not df.storageLevel.useMemory]
    for df in new:
        df.persist()
    return new


@dataclass
class Loaded:
    """A net on a graph, and its inputs in both layouts, made once for several runs."""

    net: Relayout
    inputs: Matrix
    vertices: int


def load(edges: DataFrame | packed.Made, features: DataFrame, width: int, config: Config) -> Loaded:
    vertices = features.count()
    net = _net_of(edges, config, config.widths(width), vertices)
    return Loaded(net, net.load(features, width), vertices)


def _materialised(*frames: DataFrame) -> None:
    """Makes kept frames now, so that no epoch's time holds it."""
    for df in frames:
        df.count()


def reads_slices(order: str, widths: tuple[int, ...]) -> bool:
    """Whether a pass reads its input in column slices: a sparse product comes first, or is repeated on the input going back."""
    return order[0] == "S" or (order[-1] == "D" and widths[0] <= widths[1])


def _layouts(inputs: Matrix, orders: list[str], widths: tuple[int, ...]) -> list[DataFrame]:
    """The layouts of the input that some order reads, and its bands."""
    return [inputs.bands, *([inputs.slices] if any(reads_slices(o, widths) for o in orders) else [])]


def fit_full(
    edges: DataFrame | packed.Made,
    features: DataFrame,
    width: int,
    labels: DataFrame,
    config: Config,
    *,
    watch: bool = True,
    mask: Callable[[DataFrame, int], DataFrame] | None = None,
    loaded: Loaded | None = None,
) -> History:
    """Full-batch epochs. Without an order, each Pareto order is timed in real epochs first, and the fastest stays.

    With ``watch`` an epoch's accuracy is read from the next one's forward pass, which has its weights; the last takes a pass of its own.

    ``mask(edges, epoch)`` gives the edges of an epoch, as ``sampling.masked_edges`` does from a shared seed; they are normalised anew.
    """
    spark, tiled = features.sparkSession, isinstance(edges, packed.Made)
    if tiled and mask is not None:
        raise ValueError("a mask takes edges, not tiles")
    with training_conf(spark):
        kept = _keep(*([] if tiled else [edges]), labels)
        widths = config.widths(width)
        history = History(candidates=[config.order] if config.order else candidates(widths))
        if len(history.candidates) > 1 and config.epochs < len(history.candidates) * config.trial_epochs:
            raise ValueError(f"{config.epochs} epochs do not try {len(history.candidates)} orders for {config.trial_epochs}")
        whole = loaded or load(edges, features, width, config)
        net, inputs, vertices = whole.net, whole.inputs, whole.vertices
        rows = max(1, labels.where("split = 'train' and y is not null").count())
        _materialised(*([] if tiled else [edges]), *_layouts(inputs, history.candidates, widths))
        weights, optimizer = initial_weights(widths, config.seed), OPTIMIZERS[config.optimizer](config.rate)
        spent: dict[str, float] = {}
        for epoch in range(config.epochs):
            trial = epoch // config.trial_epochs
            order = history.candidates[trial] if trial < len(history.candidates) and len(history.candidates) > 1 else min(spent, key=spent.get) if spent else history.candidates[0]
            own, given = net, inputs
            if mask is not None:
                some = normalize.normalize(normalize.add_loops(mask(edges, epoch), inputs.bands.select("vid"))).persist()
                _materialised(some)
                own = _net_of(some, config, widths, vertices)
                given = inputs if own.panels == 1 else own.load(features, width)  # the panels are those of these edges
            watched = {} if watch and mask is None and history.epochs else None
            began = time.perf_counter()
            gradients, loss, run = _epoch(own, order, given, labels, weights, rows, told=watched)
            weights = optimizer.step(weights, gradients)
            seconds = time.perf_counter() - began
            if watched:
                history.epochs[-1]["accuracy"] = watched["accuracy"]
                seconds -= watched["seconds"]
            spent[order] = min(seconds, spent.get(order, seconds))
            history.updates += 1
            moved = elements(run, vertices, config.parts, own.replicas)
            history.epochs.append({"epoch": epoch, "order": order, "seconds": seconds, "loss": loss, "accuracy": float("nan"), "moved": moved, "updates": history.updates})
            if own is not net:
                own.close()
                some.unpersist()
            tidy(spark)
        if watch and mask is None and history.epochs:
            history.epochs[-1]["accuracy"] = accuracy(predict(net, history.epochs[-1]["order"], inputs, weights), labels)
        history.weights, history.order, history.replicas = weights, min(spent, key=spent.get), net.replicas
        if loaded is None:
            net.close()
        for df in kept:
            df.unpersist()
    return history


def _normal(edges: DataFrame | packed.Made, vertices: DataFrame) -> DataFrame | packed.Made:
    """With loops, normalised, kept."""
    if isinstance(edges, packed.Made):
        return packed.normalised(edges, vertices)
    return normalize.normalize(normalize.add_loops(edges, vertices)).persist()


def _kept(edges: DataFrame | packed.Made) -> DataFrame:
    return edges.tiles if isinstance(edges, packed.Made) else edges


def _induced(edges: DataFrame | packed.Made, batch: DataFrame) -> DataFrame | packed.Made:
    if isinstance(edges, packed.Made):
        return packed.induced(edges, np.sort(batch.select("vid").distinct().toPandas()["vid"].to_numpy(dtype=np.int64)))
    return sampling.induced(edges, batch)


def _net_of(edges: DataFrame | packed.Made, config: Config, widths: tuple[int, ...], vertices: int) -> Relayout:
    return Relayout(edges, parts=config.parts, activation=config.activation, replicas=config.replicas, worker_memory=config.worker_memory, vertices=vertices, widths=widths)


def elements(run: Pass, vertices: int, parts: int, replicas: int) -> int:
    """Elements that a pass sent: its changes of layout inside replica groups, its sparse products' rows to the other panels, and bands dealt again."""
    switched, realigned = sum(run.switched), sum(run.realigned)
    return int((replicas - 1) * vertices * switched // replicas + (parts // replicas - 1) * vertices * sum(run.sparse) + (parts - 1) * vertices * realigned // parts)


def fit_subgraphs(
    edges: DataFrame | packed.Made, features: DataFrame, width: int, labels: DataFrame, batches: DataFrame, config: Config, *, kind: str = "relayout", workers: int = 2, loaded: Loaded | None = None
) -> History:
    """Epochs over sampled subgraphs (batch_id, vid).

    ``relayout``: one subgraph at a time over all workers, an update after each. ``data_parallel``: as many at once as there are workers,
    each in one task, and an update with their mean gradient. Subgraphs are made in the first epoch and kept for the others. ``loaded``:
    the whole graph, normalised, on which accuracy is taken.
    """
    spark = features.sparkSession
    with training_conf(spark):
        kept = _keep(_kept(edges), features, labels, batches)
        widths = config.widths(width)
        order = config.order or candidates(widths)[0]
        weights, optimizer = initial_weights(widths, config.seed), OPTIMIZERS[config.optimizer](config.rate)
        history = History(order=order, candidates=[order])
        numbers = sorted(r["batch_id"] for r in batches.select("batch_id").distinct().collect())
        whole = loaded
        if whole is None:
            normal = _normal(edges, features.select("vid"))
            if _kept(normal) is not _kept(edges):
                kept.append(_kept(normal))
            whole = load(normal, features, width, config)
        net, inputs, vertices = whole.net, whole.inputs, whole.vertices
        _materialised(_kept(edges), labels, batches, *_layouts(inputs, [order], widths))
        made: dict = {}
        for epoch in range(config.epochs):
            began, losses, moved = time.perf_counter(), [], 0
            if kind == "relayout":
                for number in numbers:
                    if number not in made:
                        made[number] = _subgraph(edges, features, width, labels, batches.where(F.col("batch_id") == number), config, vertices)
                    part = made[number]
                    if part is None:
                        continue
                    gradients, loss, run = _epoch(part.net, order, part.inputs, part.labels, weights, part.rows)
                    weights = optimizer.step(weights, gradients)
                    history.updates += 1
                    losses.append(loss)
                    moved += elements(run, part.vertices, config.parts, part.net.replicas)
                    del run
                    tidy(spark)
            else:
                for first in range(0, len(numbers), workers):
                    if first not in made:
                        made[first] = _parallel_inputs(edges, features, labels, batches.where(F.col("batch_id").isin(numbers[first : first + workers])))
                    gradients, loss = _parallel_step(*made[first], weights, config.activation)
                    if gradients is None:
                        continue
                    weights = optimizer.step(weights, gradients)
                    history.updates += 1
                    losses.append(loss)
            seconds = time.perf_counter() - began
            share = accuracy(predict(net, order, inputs, weights), labels)
            history.epochs.append(
                {"epoch": epoch, "order": order, "seconds": seconds, "loss": float(np.mean(losses)) if losses else 0.0, "accuracy": share, "moved": moved, "updates": history.updates}
            )
            tidy(spark)
        history.weights = weights
        for part in made.values():
            if isinstance(part, Subgraph):
                part.close()
            elif part is not None:
                for df in part[:2]:
                    if df is not None:
                        df.unpersist()
        if loaded is None:
            net.close()
        for df in kept:
            df.unpersist()
    return history


@dataclass
class Subgraph(Loaded):
    labels: DataFrame
    rows: int
    graph: DataFrame | None  # none where it is the whole graph's

    def close(self) -> None:
        self.net.close()
        for df in (self.graph, self.labels):
            if df is not None:
                df.unpersist()


def _subgraph(edges, features, width, labels, batch, config, vertices) -> Subgraph | None:
    """A batch's own graph with its inputs and labels, kept; none without a training row."""
    batch = batch.select(F.col("vid").alias("b_vid"))
    own = features.join(batch, F.col("vid") == F.col("b_vid"), "left_semi")
    some = labels.join(batch, F.col("vid") == F.col("b_vid"), "left_semi").persist()
    rows = some.where("split = 'train' and y is not null").count()
    if not rows:
        some.unpersist()
        return None
    inner = _normal(_induced(edges, batch.withColumnRenamed("b_vid", "vid")), own.select("vid"))
    net = _net_of(inner, config, config.widths(width), vertices)
    inputs = net.load(own, width)
    return Subgraph(net, inputs, inputs.bands.count(), some, rows, None if _kept(inner) is _kept(edges) else _kept(inner))


class Pieces:
    """A matrix as the blocks of rows in which it came; it is multiplied from either side, not put together."""

    def __init__(self, blocks: list[np.ndarray]):
        self.blocks = blocks
        self.shape = sum(map(len, blocks)), blocks[0].shape[1]

    def __matmul__(self, w: np.ndarray) -> np.ndarray:
        return np.concatenate([b @ w for b in self.blocks])

    def transposed(self, g: np.ndarray) -> np.ndarray:
        """The transposed matrix times ``g``."""
        ends = np.cumsum([len(b) for b in self.blocks])
        return sum(b.T @ g[end - len(b) : end] for b, end in zip(self.blocks, ends, strict=True))


def local_pass(n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray, h: np.ndarray, y: np.ndarray, weights: list[np.ndarray], *, product: Callable | None = None):
    """(gradients, loss) of a whole net on one small graph; y < 0 where a row does not count. ReLU inside, none at the end.

    ``product`` multiplies by a graph with every edge in both directions that is not given as arrays."""

    def aggregate(x, at, to):
        if product is not None:
            return product(x)
        out = np.zeros((n, x.shape[1]))
        np.add.at(out, to, w[:, None] * x[at])
        return out

    outputs, sums = [h], []
    for l, weight in enumerate(weights):
        narrower = weight.shape[1] < weight.shape[0]  # then the sparse product comes last, and no wide sum is held
        if not narrower and isinstance(outputs[-1], Pieces):
            outputs[-1] = np.concatenate(outputs[-1].blocks)
        sums.append(None if narrower else aggregate(outputs[-1], src, dst))
        z = aggregate(outputs[-1] @ weight, src, dst) if narrower else sums[-1] @ weight
        outputs.append(np.maximum(z, 0) if l < len(weights) - 1 else z)
    z = outputs[-1]
    p = np.exp(z - z.max(axis=1, keepdims=True))
    p /= p.sum(axis=1, keepdims=True)
    used = np.flatnonzero(y >= 0)
    loss = -np.log(np.maximum(p[used, y[used]], 1e-300)).sum() / max(1, len(used))
    g = np.zeros_like(p)
    g[used] = p[used]
    g[used, y[used]] -= 1
    g /= max(1, len(used))
    gradients: list[np.ndarray] = []
    for l in range(len(weights) - 1, -1, -1):
        back = aggregate(g, dst, src) if sums[l] is None else None
        left = outputs[l] if sums[l] is None else sums[l]
        gradients.insert(0, left.transposed(back) if isinstance(left, Pieces) else left.T @ (g if back is None else back))
        if l:
            g = (aggregate(g @ weights[l].T, dst, src) if back is None else back @ weights[l].T) * (outputs[l] > 0)
    return gradients, loss


def _parallel_classed(edges: packed.Classed, features, labels, group) -> tuple[DataFrame, None, Broadcast]:
    """(nodes and tiles of each subgraph in one partition, none, classes of the vertices), kept: every subgraph has all tiles."""
    y = F.when(F.col("split") == "train", F.coalesce("y", F.lit(-1))).otherwise(-1)
    numbers = sorted(r["batch_id"] for r in group.select("batch_id").distinct().collect())
    place = F.array_position(F.array(*map(F.lit, numbers)), F.col("batch_id")) - 1
    nodes = group.select(place.cast("int").alias("at"), F.col("vid").alias("b_vid")).join(features, F.col("vid") == F.col("b_vid"))
    nodes = nodes.join(labels.select(F.col("vid").alias("y_vid"), y.cast("int").alias("y")), F.col("vid") == F.col("y_vid"), "left")
    empty = [F.lit(None).cast(kind).alias(c) for c, kind in (("n", "long"), ("src", "binary"), ("dst", "binary"), ("w", "binary"))]
    nodes = nodes.select("at", "vid", "h", F.coalesce("y", F.lit(-1)).alias("y"), *empty)
    each = F.explode(F.sequence(F.lit(0), F.lit(len(numbers) - 1))).alias("at")
    tiles = edges.tiles.select(each, F.lit(None).cast("long").alias("vid"), F.lit(None).cast("array<double>").alias("h"), F.lit(-1).alias("y"), "n", "src", "dst", "w")
    both = nodes.union(tiles).repartitionById(len(numbers), F.col("at"))
    return both.persist(), None, features.sparkSession.sparkContext.broadcast((edges.ids, edges.of, edges.names))


def _classed_steps(known: Broadcast, weights):
    """The pass of a subgraph whose rows and tiles stand in a partition."""
    import pyarrow as pa

    def run(batches):
        ids, of, names = known.value
        vid, h, y, tiles = [], [], [], []
        for b in batches:
            own = b.filter(b.column(4).is_null())
            if own.num_rows:
                vid.append(own.column(1).to_numpy(zero_copy_only=False))
                h.append(own.column(2).flatten().to_numpy(zero_copy_only=False).reshape(own.num_rows, -1))
                y.append(own.column(3).to_numpy(zero_copy_only=False))
            other = b.filter(b.column(4).is_valid())
            tiles += zip(*(other.column(k).to_pylist() for k in range(4, 8)), strict=True)
        if not vid:
            return
        vid, y = np.concatenate(vid), np.concatenate(y)
        if not (y >= 0).any():
            return
        at = np.minimum(np.searchsorted(ids, vid), max(0, len(ids) - 1))
        own = np.where(ids[at] == vid, of[at], -1) if len(ids) else np.full(len(vid), -1)
        gradients, loss = local_pass(len(vid), None, None, None, Pieces(h), y, weights, product=packed.classed_product(tiles, names, own))
        columns = [[0], [0], [0], [loss]]
        for l, g in enumerate(gradients, 1):
            i, j = np.indices(g.shape)
            for c, x in zip(columns, (np.full(g.size, l), i.ravel(), j.ravel(), g.ravel()), strict=True):
                c.extend(x.tolist())
        h.clear()
        tiles = own = other = b = None
        trim()
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, [pa.int32()] * 3 + [pa.float64()], strict=True)], names=["layer", "i", "j", "val"])

    return run


def _parallel_inputs(edges, features, labels, group) -> tuple[DataFrame, DataFrame | None, bool | Broadcast]:
    """(nodes, links, whether these are tiles) of several subgraphs, kept."""
    if isinstance(edges, packed.Classed):
        return _parallel_classed(edges, features, labels, group)
    tiled = isinstance(edges, packed.Made)
    y = F.when(F.col("split") == "train", F.coalesce("y", F.lit(-1))).otherwise(-1)
    group = group.select(F.col("batch_id").alias("batch"), "vid")
    nodes = group.join(features.withColumnRenamed("vid", "f_vid"), F.col("vid") == F.col("f_vid")).join(labels.select(F.col("vid").alias("y_vid"), y.cast("int").alias("y")), F.col("vid") == F.col("y_vid"), "left")
    nodes = nodes.select("batch", "vid", "h", F.coalesce("y", F.lit(-1)).alias("y"))
    if tiled:
        numbers = [r["batch"] for r in group.select("batch").distinct().collect()]
        each = [_induced(edges, group.where(F.col("batch") == b)).tiles.select(F.lit(b).alias("batch_e"), "n", "src", "dst", "w") for b in numbers]
        links = reduce(DataFrame.union, each)
    else:
        links = sampling.induced_batches(edges, group.withColumnRenamed("batch", "batch_id")).select(F.col("batch_id").alias("batch_e"), "src", "dst", "w")
    return nodes.repartition("batch").persist(), links.repartition("batch_e").persist(), tiled


def _parallel_step(nodes, links, tiled, weights, activation):
    """Mean gradient and loss of several subgraphs, each computed in one task."""
    if activation != "relu":
        raise ValueError("data-parallel subgraphs are computed with ReLU")
    ship(nodes.sparkSession)
    sizes = [w.shape for w in weights]

    def one(key, nodes, links):
        import pandas as pd

        nodes = nodes.sort_values("vid")
        y = nodes["y"].to_numpy()
        empty = pd.DataFrame({"layer": [], "i": [], "j": [], "val": []})
        if not (y >= 0).any():
            return empty
        n = len(nodes)
        if tiled:
            ids = nodes["vid"].to_numpy(dtype=np.int64)
            held = list(zip(*(links[c] for c in ("n", "src", "dst", "w")), strict=True))
            into = np.ones(n)
            into += packed.local_product(held, ids, np.ones(n), np.ones((n, 1)))[:, 0]
            factor = 1 / np.sqrt(into)
            multiply = lambda x: packed.local_product(held, ids, factor, x) + x * (factor * factor)[:, None]
            return told(*local_pass(n, None, None, None, np.stack(nodes["h"]), y, weights, product=multiply))
        index = {v: i for i, v in enumerate(nodes["vid"])}
        src, dst, w = ([index[v] for v in links["src"]], [index[v] for v in links["dst"]], links["w"].to_numpy()) if len(links) else ([], [], np.zeros(0))
        src, dst, w = np.r_[np.array(src, int), np.arange(n)], np.r_[np.array(dst, int), np.arange(n)], np.r_[w, np.ones(n)]
        into, out = np.bincount(dst, w, n), np.bincount(src, w, n)
        return told(*local_pass(n, src, dst, w / np.sqrt(into[dst] * out[src]), np.stack(nodes["h"]), y, weights))

    def told(gradients, loss):
        import pandas as pd

        rows = [pd.DataFrame({"layer": 0, "i": [0], "j": [0], "val": [loss]})]
        for l, g in enumerate(gradients, 1):
            i, j = np.indices(g.shape)
            rows.append(pd.DataFrame({"layer": l, "i": i.ravel(), "j": j.ravel(), "val": g.ravel()}))
        return pd.concat(rows)

    kind = "layer int, i int, j int, val double"
    made = nodes.mapInArrow(_classed_steps(tiled, weights), kind) if links is None else nodes.groupBy("batch").cogroup(links.groupBy("batch_e")).applyInPandas(one, kind)
    rows = made.groupBy("layer", "i", "j").agg(F.avg("val").alias("val")).collect()
    if not rows:
        return None, 0.0
    gradients = [np.zeros(s) for s in sizes]
    loss = 0.0
    for r in rows:
        if r["layer"]:
            gradients[r["layer"] - 1][r["i"], r["j"]] = r["val"]
        else:
            loss = r["val"]
    return gradients, loss


__all__ = ["Config", "History", "accuracy", "candidates", "fit_full", "fit_subgraphs", "initial_weights", "layout", "local_pass", "predict"]
