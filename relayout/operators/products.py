"""Sparse and dense products that need no exchange in their layout, activations, weight gradients."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import ship
from .layout import columns_of

#: Edges up to which the adjacency is sent whole to every worker.
BROADCAST_EDGES = 5_000_000
AGGREGATES = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}


def reverse(edges: DataFrame) -> DataFrame:
    """The transposed adjacency: a projection."""
    return edges.select(*[c for c in edges.columns if c not in ("src", "dst", "w")], F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def sparse_product(edges: DataFrame, slices: DataFrame, *, agg: str = "sum", broadcast: bool | None = None) -> DataFrame:
    """out[dst] = agg over edges of w * h[src], slice by slice.

    The slices stay where they are: the edges are broadcast, if there are no more than ``BROADCAST_EDGES`` (counted here unless the caller
    did), or are there once a slice (``slice_edges``), where a merge join keeps both sides in place.
    """
    columns = columns_of(slices)
    made = [AGGREGATES[agg](F.col("w") * F.col(c)).alias(c) for c in columns]
    if "slice" in edges.columns:
        dealt = edges.select(F.col("slice").alias("slice_e"), "src", "dst", "w").hint("merge")
        met = slices.join(dealt, (F.col("slice") == F.col("slice_e")) & (F.col("vid") == F.col("src"))).select("slice", "dst", "w", *columns)
    else:
        if broadcast is None:
            broadcast = edges.count() <= BROADCAST_EDGES
        met = slices.join(F.broadcast(edges) if broadcast else edges, slices.vid == edges.src).select("slice", "dst", "w", *columns)
    return met.groupBy("slice", "dst").agg(*made).withColumnRenamed("dst", "vid")


def sparse_product_grid(cells: DataFrame, grid: DataFrame, *, agg: str = "sum") -> DataFrame:
    """The same on a grid: each cell joins its panel's edges with its slice. Both sides are dealt by cell, and stay there."""
    columns = columns_of(grid)
    made = [AGGREGATES[agg](F.col("w") * F.col(c)).alias(c) for c in columns]
    dealt = cells.select(F.col("cell").alias("cell_e"), "src", "dst", "w").hint("merge")  # a broadcast would lose where the rows are
    met = grid.join(dealt, (F.col("cell") == F.col("cell_e")) & (F.col("vid") == F.col("src")))
    return met.groupBy("cell", "slice", "dst").agg(*made).withColumnRenamed("dst", "vid")


def _literal(column: np.ndarray) -> Column:
    return F.array(*[F.lit(float(x)) for x in column])


def dense_product(bands: DataFrame, weights: np.ndarray, *, kernel: str = "arrow") -> DataFrame:
    """h W for every row; narrow. ``arrow`` multiplies blocks of rows; ``sql`` keeps the partitioning, for joins that follow."""
    if kernel == "sql":
        dot = lambda w: F.aggregate(F.zip_with("h", w, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
        return bands.withColumn("h", F.array(*[dot(_literal(weights[:, j])) for j in range(weights.shape[1])]))
    return map_rows(bands, lambda h: h @ weights, "h", "h")


def map_rows(bands: DataFrame, f, source: str, target: str, *, drop: tuple[str, ...] = ()) -> DataFrame:
    """Replaces or adds an array column by f(block of rows); all other columns go through."""
    import pyarrow as pa

    ship(bands.sparkSession)
    names = [c for c in bands.columns if c != target and c not in drop]
    schema = ", ".join([f"`{c}` {bands.schema[c].dataType.simpleString()}" for c in names] + [f"{target} array<double>"])

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            column = b.column(b.schema.get_field_index(source))
            block = column.flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
            out = np.ascontiguousarray(f(block), dtype=np.float64)
            offsets = pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * out.shape[1])
            made = pa.ListArray.from_arrays(offsets, pa.array(out.ravel()))
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in names], made], names=[*names, target])

    return bands.mapInArrow(run, schema)


ACTIVATIONS = {
    "relu": lambda c: F.greatest(c, F.lit(0.0)),
    "identity": lambda c: c,
    "tanh": F.tanh,
    "sigmoid": lambda c: 1 / (1 + F.exp(-c)),
}
#: Of the activation's result, so that a layer's output serves for its mask.
DERIVATIVES = {
    "relu": lambda h: F.when(h > 0, 1.0).otherwise(0.0),
    "identity": lambda h: F.lit(1.0),
    "tanh": lambda h: 1 - h * h,
    "sigmoid": lambda h: h * (1 - h),
}


def activate(df: DataFrame, kind: str = "relu") -> DataFrame:
    """The activation in either layout; nothing moves."""
    f = ACTIVATIONS[kind]
    if "h" in df.columns:
        return df.withColumn("h", F.transform("h", f))
    return df.withColumns({c: f(F.col(c)) for c in columns_of(df)})


def mask_gradient(gradient: DataFrame, after: DataFrame, kind: str = "relu") -> DataFrame:
    """gradient * derivative at the activation's result ``after``, both in one layout."""
    d = DERIVATIVES[kind]
    if "h" in gradient.columns:
        other = after.select(F.col("vid").alias("z_vid"), F.col("h").alias("z"))
        joined = gradient.join(other, F.col("vid") == F.col("z_vid"))
        return joined.select("vid", F.zip_with("h", "z", lambda g, z: g * d(z)).alias("h"))
    columns = columns_of(gradient)
    keys = [k for k in ("cell", "slice", "vid") if k in gradient.columns]
    other = after.select(*[F.col(k).alias(f"z_{k}") for k in keys], *[F.col(c).alias(f"z_{c}") for c in columns]).hint("merge")
    same = F.lit(True)
    for k in keys:
        same = same & (F.col(k) == F.col(f"z_{k}"))
    return gradient.join(other, same).select(*keys, *[(F.col(c) * d(F.col(f"z_{c}"))).alias(c) for c in columns])


def gradient_parts(left: DataFrame, right: DataFrame) -> DataFrame:
    """(i, j, val): left^T right of row bands. Every task adds up its rows' outer products; only those small tables are shuffled."""
    import pyarrow as pa

    ship(left.sparkSession)
    both = left.select("vid", F.col("h").alias("x")).join(right.select(F.col("vid").alias("vid_r"), F.col("h").alias("y")), F.col("vid") == F.col("vid_r")).select("x", "y")

    def run(batches):
        total = None
        for b in batches:
            if b.num_rows:
                x, y = (b.column(k).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1) for k in (0, 1))
                total = x.T @ y if total is None else total + x.T @ y
        if total is not None:
            i, j = np.indices(total.shape)
            yield pa.RecordBatch.from_arrays([pa.array(i.ravel().astype(np.int32)), pa.array(j.ravel().astype(np.int32)), pa.array(total.ravel())], names=["i", "j", "val"])

    return both.mapInArrow(run, "i int, j int, val double").groupBy("i", "j").agg((F.sum("val") + F.lit(0.0)).alias("val"))


def weight_gradient(left: DataFrame, right: DataFrame, shape: tuple[int, int]) -> np.ndarray:
    """The small weight gradient on the driver."""
    out = np.zeros(shape)
    for r in gradient_parts(left, right).collect():
        out[r["i"], r["j"]] = r["val"]
    return out
