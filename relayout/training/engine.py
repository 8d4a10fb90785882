"""Runs an order on DataFrames: forward and backward passes that change layout only where the next product asks for it."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import layout, packed, products
from ..plans import memory


@dataclass
class Matrix:
    """A dense matrix that is at hand in row bands, in column slices (or their cells), or in both."""

    width: int
    bands: DataFrame | None = None
    slices: DataFrame | None = None
    free: bool = False  # an input: both layouts are made once a run, and no pass is charged for them
    loose: bool = False  # its bands come from an Arrow map, which hides how they are dealt: a join deals them again

    @property
    def df(self) -> DataFrame:
        return self.slices if self.bands is None else self.bands

    def __iter__(self):
        return iter((self.bands, self.slices))


@dataclass
class Pass:
    """What one pass holds and counts, in columns: ``switched`` for every change of layout, ``extra`` for those among them that the
    cost model does not charge, ``realigned`` for row bands that are dealt by vertex again, ``sparse`` for every sparse product."""

    outputs: list[Matrix] = field(default_factory=list)  # H0..HL
    saved: dict[int, Matrix] = field(default_factory=dict)
    gradients: dict[int, np.ndarray] = field(default_factory=dict)
    switched: list[int] = field(default_factory=list)
    extra: list[int] = field(default_factory=list)
    realigned: list[int] = field(default_factory=list)
    sparse: list[int] = field(default_factory=list)
    kept: list[DataFrame] = field(default_factory=list)
    keeping: bool = True  # off where a result is computed once and later
    down: Matrix | None = None  # the gradient at the input, if asked for

    def release(self) -> None:
        for df in self.kept:
            df.unpersist()
        self.kept.clear()


class Relayout:
    """Products of one net on one graph. ``edges`` go from src to dst; going back they are reversed.

    ``replicas`` copies of the adjacency: as many as ``parts``, and it is broadcast (up to ``products.BROADCAST_EDGES`` counted edges) or
    there once a slice; fewer, and it is cut into parts / replicas row panels of about equally many non-zeros, and each sparse product
    sends its rows to the other panels. ``auto`` takes the most replicas that fit ``worker_memory`` bytes.

    With ``replicate="auto"`` more edges than that are held as tiles (``packed``), made once; unless ``replicas`` says otherwise there is
    one copy of them, since on such graphs the dense matrix is the smaller side to send. ``edges`` may be such tiles of a graph with
    every edge in both directions (``packed.sharing``): the same copy of them serves both ways, and only up to ``packed.FEW`` edges are
    broadcast, since the driver would hold them as rows. Of a graph by classes (``packed.classed``) there is a copy a slice: its tiles
    are few beside the edges, and no row of the matrix is sent to another panel.
    """

    def __init__(
        self,
        edges: DataFrame | packed.Made,
        *,
        parts: int,
        kernel: str = "arrow",
        activation: str = "relu",
        agg: str = "sum",
        replicate: str = "auto",
        replicas: int | str | None = None,
        worker_memory: float = 4e9,
        vertices: int | None = None,
        widths: tuple[int, ...] = (),
    ):
        self.placed: dict[tuple, DataFrame] = {}
        self.held: list[DataFrame] = []
        self.tiles: DataFrame | None = None
        count, made, self.classes = None, None, None
        if isinstance(edges, packed.Classed):
            if edges.scale is None or agg != "sum" or replicas not in (None, "auto", parts):
                raise ValueError("a graph by classes is normalised, goes with sums, and is there once a slice")
            self.classes, self.tiles, self.scale, self.both_ways = edges, edges.tiles, edges.scale, True
            self.parts, self.replicas, self.panels, self.cuts = parts, parts, 1, []
            self.kernel, self.activation, self.agg, self.replicate = kernel, activation, agg, "slices"
            return
        if isinstance(edges, packed.Made):
            made, edges = edges, packed.unpack(edges.tiles, edges.scale)
            if made.scale is not None and agg != "sum":
                raise ValueError(f"factors of both ends go with sums, not with {agg}")
        self.both_ways, self.scale = made is not None, made and made.scale
        if replicate == "auto" or replicas == "auto":
            edges, count = self._counted(edges, made)
        if replicate == "auto" and self.tiles is not None and replicas is None:
            replicas = 1
        if replicas == "auto":
            replicas = memory.max_replicas(vertices or 0, count, widths, parts, worker_memory)
        self.replicas = parts if replicas is None else replicas
        layout.check_grid(parts, self.replicas)
        if replicate == "auto":
            replicate = "slices" if self.tiles is not None else "broadcast"
        self.parts, self.kernel, self.activation, self.agg, self.replicate = parts, kernel, activation, agg, replicate
        self.forward_edges, self.backward_edges = edges, products.reverse(edges)
        self.panels = parts // self.replicas
        self.cuts = [] if self.panels == 1 else layout.panel_cuts(edges, self.panels) if self.tiles is None else made.cuts(self.panels) if made else packed.cuts(self.tiles, self.panels)

    # ---- what stays for a whole run

    def _counted(self, edges: DataFrame, made: packed.Made | None) -> tuple[DataFrame, int]:
        """The edges and their number. Kept edges are counted as they are; others are packed, so that they are made once."""
        if made is None and edges.storageLevel.useMemory:
            count = edges.count()
            if count <= products.BROADCAST_EDGES:
                return edges, count
        tiles = (packed.pack(edges) if made is None else made.tiles).persist(StorageLevel.MEMORY_AND_DISK)
        count = tiles.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        self.held.append(tiles)
        if count > (products.BROADCAST_EDGES if made is None else min(packed.FEW, products.BROADCAST_EDGES)):
            self.tiles = tiles
        return packed.unpack(tiles, made and made.scale), count

    def _stay(self, df: DataFrame) -> DataFrame:
        df.persist(StorageLevel.MEMORY_AND_DISK)
        self.held.append(df)
        return df

    def load(self, features: DataFrame, width: int) -> Matrix:
        """The input in both layouts, kept until ``close``."""
        bands = self._stay(features.select("vid", "h").repartition("vid"))
        return Matrix(width, bands, self._stay(self._to_slices(bands, width)), free=True)

    def close(self) -> None:
        for df in self.held:
            df.unpersist()
        self.held.clear()
        self.placed.clear()

    def _tiles(self, width: int, back: bool):
        if self.classes is not None:
            if self.parts not in self.classes.placed:
                self.classes.placed[self.parts] = packed.place(self.tiles, [], self.parts, self.parts)
            return self.classes.placed[self.parts]
        copies = self.replicas if self.panels > 1 else layout.slice_count(width, self.parts)
        key = ("tiles", self.panels > 1 and back, copies)
        if key not in self.placed:
            self.placed[key] = packed.place(self.tiles, self.cuts, self.parts, self.replicas, back=key[1], copies=copies)
        return self.placed[key]

    def _edges(self, width: int, back: bool) -> DataFrame:
        edges = self.backward_edges if back else self.forward_edges
        if self.panels > 1:
            key = ("cells", back)
            if key not in self.placed:
                self.placed[key] = self._stay(layout.panel_edges(edges, self.cuts, self.parts, self.replicas))
            return self.placed[key]
        if self.replicate == "slices":
            key = (layout.slice_count(width, self.parts), back)
            if key not in self.placed:
                self.placed[key] = self._stay(layout.slice_edges(edges, key[0], self.parts))
            return self.placed[key]
        return edges

    # ---- layouts

    def _to_slices(self, bands: DataFrame, width: int) -> DataFrame:
        if self.panels > 1:
            return layout.to_cells(bands, width, self.cuts, self.parts, self.replicas)
        return layout.to_slices(bands, width, self.parts)

    def slices(self, m: Matrix, run: Pass, *, extra: bool = False, reused: bool = False) -> Matrix:
        if m.slices is None:
            m.slices = self._to_slices(m.bands, m.width)
            self._charge(m, run, extra)
            if reused:
                self.keep(m.slices, run)
        return m

    def bands(self, m: Matrix, run: Pass, *, extra: bool = False, reused: bool = False) -> Matrix:
        if m.bands is None:
            m.bands, m.loose = layout.to_bands(m.slices, m.width), False
            self._charge(m, run, extra)
            if reused:
                self.keep(m.bands, run)
        return m

    @staticmethod
    def _charge(m: Matrix, run: Pass, extra: bool) -> None:
        if not m.free:
            run.switched.append(m.width)
            if extra:
                run.extra.append(m.width)

    def keep(self, df: DataFrame, run: Pass) -> DataFrame:
        """Kept results are spilled to disk when memory is short, and made again from their lineage when an executor is lost."""
        if run.keeping:
            df.persist(StorageLevel.MEMORY_AND_DISK)
            run.kept.append(df)
        return df

    def aligned(self, m: Matrix, run: Pass) -> DataFrame:
        """The row bands dealt by vertex, as a join wants them; dealt once where an Arrow map has hidden it."""
        if m.loose:
            m.bands, m.loose = self.keep(m.bands.repartition("vid"), run), False
            run.realigned.append(m.width)
        return m.bands

    def gradient(self, left: Matrix, right: Matrix, shape: tuple[int, int], run: Pass) -> np.ndarray:
        return products.weight_gradient(self.aligned(left, run), self.aligned(right, run), shape)

    # ---- products

    def sparse(self, m: Matrix, run: Pass, *, back: bool = False) -> Matrix:
        m = self.slices(m, run)
        run.sparse.append(m.width)
        if self.tiles is not None:
            back = back and not self.both_ways
            return Matrix(m.width, slices=packed.product(self._tiles(m.width, back), m.slices, self.parts, self.replicas, agg=self.agg, back=back, scale=self.scale, classes=self.classes is not None))
        edges = self._edges(m.width, back)
        if self.panels > 1:
            return Matrix(m.width, slices=products.sparse_product_grid(edges, layout.spread(m.slices, self.parts, self.replicas), agg=self.agg))
        return Matrix(m.width, slices=products.sparse_product(edges, m.slices, agg=self.agg, broadcast=self.replicate == "broadcast"))

    def dense(self, m: Matrix, w: np.ndarray, run: Pass) -> Matrix:
        m = self.bands(m, run)
        return Matrix(w.shape[1], bands=products.dense_product(m.bands, w, kernel=self.kernel), loose=self.kernel == "arrow")

    def _each(self, m: Matrix, f) -> Matrix:
        return Matrix(m.width, *(None if df is None else f(df) for df in m), loose=m.loose)

    def forward(self, order: str, features: DataFrame | Matrix, weights: list[np.ndarray], run: Pass | None = None, *, memoize: bool = True) -> Pass:
        run = run or Pass()
        h = features if isinstance(features, Matrix) else Matrix(weights[0].shape[0], bands=features, free=True)
        run.outputs.append(h)
        for l, w in enumerate(weights, 1):
            if order[l - 1] == "S":
                self.slices(h, run, reused=True)
                t = self.bands(self.sparse(h, run), run, reused=memoize)
                if memoize:
                    run.saved[l] = t
                z = self.dense(t, w, run)
            else:
                if self.agg in ("max", "min"):
                    raise ValueError(f"{self.agg} is not linear: the dense product may not come first")
                self.bands(h, run, reused=True)
                z = self.sparse(self.dense(h, w, run), run)
            self.keep(z.df, run)
            h = self._each(z, lambda df: products.activate(df, self.activation)) if l < len(weights) else z
            run.outputs.append(h)
        return run

    def backward(self, order: str, run: Pass, upstream: DataFrame, weights: list[np.ndarray], *, input_gradient: bool = False, loose: bool = False) -> Pass:
        """Weight gradients from the gradient at the last layer's output, given in row bands; ``loose`` if they are not dealt by vertex."""
        layers = len(weights)
        g = Matrix(weights[-1].shape[1], bands=upstream, loose=loose)
        self.keep(g.bands, run)
        for l in range(layers, 0, -1):
            w, left = weights[l - 1], run.outputs[l - 1]
            dense_first = order[2 * layers - l] == "D"
            onward = l > 1 or input_gradient
            again_of_left = dense_first and l not in run.saved and w.shape[0] <= w.shape[1]
            again_of_g = dense_first and l not in run.saved and not again_of_left
            if l < layers:
                g = self._masked(g, run.outputs[l], run, bands=dense_first and (onward or not again_of_g), slices=not dense_first or again_of_g)
            if not dense_first:
                ag = self.bands(self.sparse(g, run, back=True), run, reused=True)
                if left.bands is None and l in run.saved and g.bands is not None:
                    run.gradients[l] = self.gradient(run.saved[l], g, w.shape, run)
                else:
                    run.gradients[l] = self.gradient(self.bands(left, run, extra=True, reused=True), ag, w.shape, run)
                down = self.dense(ag, w.T, run) if onward else None
            else:
                if l in run.saved:
                    run.gradients[l] = self.gradient(run.saved[l], self.bands(g, run, reused=True), w.shape, run)
                elif again_of_left:
                    again = self.bands(self.sparse(self.slices(left, run, reused=True), run), run)
                    run.gradients[l] = self.gradient(again, self.bands(g, run, reused=True), w.shape, run)
                else:
                    again = self.bands(self.sparse(self.slices(g, run, reused=True), run, back=True), run)
                    run.gradients[l] = self.gradient(self.bands(left, run, extra=True, reused=True), again, w.shape, run)
                down = self.sparse(self.dense(g, w.T, run), run, back=True) if onward else None
            if down is None:
                break
            g = down
            if l > 1:
                self.keep(g.df, run)
        else:
            run.down = g
        return run

    def _masked(self, g: Matrix, h: Matrix, run: Pass, *, bands: bool, slices: bool) -> Matrix:
        """The gradient times the derivative, which is read from the layer's output.

        Done where both are at hand; else in the layout that the gradient is to take anyway; only if the output is in neither is the output
        changed too.
        """
        if not self._meet(g, h):
            if g.slices is None and slices and not bands:
                self.slices(g, run)
                g.bands = None
            elif g.bands is None and bands and not slices:
                self.bands(g, run)
                g.slices = None
            elif g.slices is None:
                self.bands(h, run, extra=True, reused=True)
            else:
                self.slices(h, run, extra=True, reused=True)
        if g.bands is not None and h.bands is not None:
            made = Matrix(g.width, bands=products.mask_gradient(self.aligned(g, run), self.aligned(h, run), self.activation))
        else:
            made = Matrix(g.width, slices=products.mask_gradient(g.slices, h.slices, self.activation))
        self.keep(made.df, run)
        return made

    @staticmethod
    def _meet(g: Matrix, h: Matrix) -> bool:
        return (g.bands is not None and h.bands is not None) or (g.slices is not None and h.slices is not None)

    def epoch(self, order: str, features: DataFrame | Matrix, weights: list[np.ndarray], upstream: DataFrame, *, input_gradient: bool = False) -> list[np.ndarray]:
        """Weight gradients of one pass with a given upstream gradient."""
        run = self.measured(order, features, weights, upstream, input_gradient=input_gradient)
        return [run.gradients[l] for l in range(1, len(weights) + 1)]

    def measured(self, order: str, features: DataFrame | Matrix, weights: list[np.ndarray], upstream: DataFrame, *, input_gradient: bool = False) -> Pass:
        """The same, with what the pass counted. The logits are made in row bands, where a loss would read them."""
        run = self.forward(order, features, weights)
        self.keep(self.bands(run.outputs[-1], run).bands, run).count()
        self.backward(order, run, upstream, weights, input_gradient=input_gradient)
        run.release()
        return run
