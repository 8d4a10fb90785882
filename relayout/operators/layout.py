"""Layouts of a dense matrix and the changes between them.

Row bands: (vid, h array<double>). Column slices: (slice, vid, c0..), each slice in one partition. Grid: (cell, panel, slice, vid, c0..),
cell = panel * R + slice; a grid product leaves each row in its own panel's cells only. A change of layout divides rows into chunks, sends every chunk to its owner once, and merges; its volume does not
grow with the number of workers.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Columns of a slice that still compile into one generated stage.
WIDEST = 64


def slice_width(width: int, parts: int) -> int:
    """Columns a slice; widths under the number of parts make narrower and fewer slices."""
    k = math.ceil(width / parts)
    if k > WIDEST:
        raise ValueError(f"slices of {k} columns; use {math.ceil(width / WIDEST)} or more parts")
    return k


def slice_count(width: int, parts: int) -> int:
    return math.ceil(width / slice_width(width, parts))


def columns_of(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c[0] == "c" and c[1:].isdigit()]


def _chunks(width: int, parts: int) -> Column:
    k, n = slice_width(width, parts), slice_count(width, parts)
    rows = [F.struct(*[(F.get("h", F.lit(s * k + i)) if s * k + i < width else F.lit(0.0)).alias(f"c{i}") for i in range(k)]) for s in range(n)]
    return F.posexplode(F.array(*rows)).alias("slice", "chunk")


def to_slices(bands: DataFrame, width: int, parts: int) -> DataFrame:
    """Row bands to column slices: one exchange."""
    k = slice_width(width, parts)
    return bands.select("vid", _chunks(width, parts)).select("slice", "vid", *[F.col(f"chunk.c{i}").alias(f"c{i}") for i in range(k)]).repartitionById(parts, F.col("slice"))


def to_bands(slices: DataFrame, width: int) -> DataFrame:
    """Column slices to row bands: one exchange, by vertex. The chunks of a vertex are as many as there are slices."""
    chunk = F.struct("slice", F.array(*columns_of(slices)).alias("x"))
    merged = F.flatten(F.transform(F.array_sort(F.collect_list(chunk)), lambda s: s["x"]))
    return slices.groupBy("vid").agg(F.slice(merged, 1, width).alias("h"))


def check_grid(parts: int, replicas: int) -> None:
    if not 1 <= replicas <= parts or parts % replicas:
        raise ValueError(f"{replicas} replicas do not divide {parts} workers")


def to_grid(bands: DataFrame, width: int, parts: int, replicas: int) -> DataFrame:
    """Row bands to a grid of parts/replicas panels and ``replicas`` slices; every panel gets all rows of its slices.

    What is sent is the change inside the replica groups and the rows for the other panels, in one exchange.
    """
    check_grid(parts, replicas)
    k = slice_width(width, replicas)
    panel = F.explode(F.sequence(F.lit(0), F.lit(parts // replicas - 1))).alias("panel")
    rows = bands.select("vid", _chunks(width, replicas)).select("slice", "vid", "chunk", panel)
    cell = (F.col("panel") * replicas + F.col("slice")).cast("int")
    return rows.select(cell.alias("cell"), "panel", "slice", "vid", *[F.col(f"chunk.c{i}").alias(f"c{i}") for i in range(k)]).repartitionById(parts, F.col("cell"))


def to_cells(bands: DataFrame, width: int, cuts: list[int], parts: int, replicas: int) -> DataFrame:
    """Row bands to cells (cell, panel, slice, vid, c0..) that hold each row once a slice, in its own panel: what a grid product leaves."""
    check_grid(parts, replicas)
    k = slice_width(width, replicas)
    rows = bands.select("vid", _chunks(width, replicas)).select("slice", "vid", "chunk", panel_by(F.col("vid"), cuts).alias("panel"))
    cell = (F.col("panel") * replicas + F.col("slice")).cast("int")
    return rows.select(cell.alias("cell"), "slice", "vid", *[F.col(f"chunk.c{i}").alias(f"c{i}") for i in range(k)]).repartitionById(parts, F.col("cell"))


def spread(cells: DataFrame, parts: int, replicas: int) -> DataFrame:
    """Each row of the cells to all panels of its slice: one exchange of (parts / replicas - 1) times the matrix."""
    panel = F.explode(F.sequence(F.lit(0), F.lit(parts // replicas - 1))).alias("panel")
    rows = cells.drop("cell").select("*", panel)
    return rows.withColumn("cell", (F.col("panel") * replicas + F.col("slice")).cast("int")).repartitionById(parts, F.col("cell"))


def panel_of(vid: Column, vertices: int, panels: int) -> Column:
    """Panels of equally many ids."""
    return F.least(F.floor(vid * panels / vertices), F.lit(panels - 1)).cast("int")


def panel_by(vid: Column, cuts: list[int]) -> Column:
    """Panels by the ids at which the second, third, ... begin."""
    panel = F.lit(0)
    for cut in cuts:
        panel = panel + (vid >= cut).cast("int")
    return panel.cast("int")


def panel_cuts(edges: DataFrame, panels: int) -> list[int]:
    """The ids at which panels begin, the first left out, so that panels have about equally many non-zeros by both ends."""
    both = edges.select("dst").union(edges.select(F.col("src").alias("dst")))
    starts = balanced_cuts(both, panels).groupBy("panel").agg(F.min("dst").alias("start")).where("panel > 0")
    found = {r["panel"]: r["start"] for r in starts.collect()}
    cuts: list[int] = []
    for panel in range(panels - 1, 0, -1):  # a panel without vertices begins where the next does
        cuts.insert(0, found.get(panel, cuts[0] if cuts else 1 << 62))
    return cuts


def balanced_cuts(edges: DataFrame, panels: int) -> DataFrame:
    """(dst, panel): panels of about equally many non-zeros, by cumulative in-degree in order of the ids.

    The degrees are ranged and summed a range at a time, so no window holds all vertices.
    """
    degree = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("n"))
    from pyspark.sql import Window

    block = F.floor(F.col("dst") / 4096)
    blocks = degree.groupBy(block.alias("block")).agg(F.sum("n").alias("total"))
    before = blocks.withColumn("before", F.sum("total").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)))
    total = blocks.agg(F.sum("total").alias("all"))
    inside = degree.withColumn("block", block).withColumn("own", F.sum("n").over(Window.partitionBy("block").orderBy("dst")) - F.col("n"))
    placed = inside.join(before.select("block", F.coalesce("before", F.lit(0)).alias("before")), "block").crossJoin(F.broadcast(total))
    return placed.select("dst", F.least(F.floor((F.col("before") + F.col("own")) * panels / F.col("all")), F.lit(panels - 1)).cast("int").alias("panel"))


def panel_edges(edges: DataFrame, vertices: int | list[int], parts: int, replicas: int) -> DataFrame:
    """(cell, panel, src, dst, w): each row panel once for every slice.

    ``vertices``: their number, for panels of equally many ids, or the cuts of ``panel_cuts``.
    """
    check_grid(parts, replicas)
    panel = panel_by(F.col("dst"), vertices) if isinstance(vertices, list) else panel_of(F.col("dst"), vertices, parts // replicas)
    each = F.explode(F.sequence(F.lit(0), F.lit(replicas - 1))).alias("slice")
    rows = edges.select(panel.alias("panel"), "src", "dst", "w", each)
    return rows.select((F.col("panel") * replicas + F.col("slice")).cast("int").alias("cell"), "panel", "src", "dst", "w").repartitionById(parts, F.col("cell"))


def slice_edges(edges: DataFrame, copies: int, parts: int | None = None) -> DataFrame:
    """(slice, src, dst, w): a copy of all edges for every slice, dealt as the slices are; to be kept, so that it is sent once a run."""
    each = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("slice")
    return edges.select(each, "src", "dst", "w").repartitionById(parts or copies, F.col("slice"))


def long_slices(slices: DataFrame, width: int) -> DataFrame:
    """(vid, fid, val) of column slices or a grid, padding dropped."""
    columns = columns_of(slices)
    k = len(columns)
    out = slices.select("slice", "vid", F.posexplode(F.array(*columns)).alias("i", "val"))
    return out.select("vid", (F.col("slice") * k + F.col("i")).cast("int").alias("fid"), (F.col("val") + F.lit(0.0)).alias("val")).where(F.col("fid") < width)


def long_bands(bands: DataFrame) -> DataFrame:
    out = bands.select("vid", F.posexplode("h").alias("fid", "val"))
    return out.select("vid", "fid", (F.col("val") + F.lit(0.0)).alias("val"))


def moved_elements(bands: DataFrame, width: int, parts: int, vertices: int) -> DataFrame:
    """(moved): elements whose owner changes from equal row bands to column slices; padding does not count."""
    k = slice_width(width, parts)
    owner = panel_of(F.col("vid"), vertices, parts)
    each = F.explode(F.sequence(F.lit(0), F.lit(slice_count(width, parts) - 1))).alias("slice")
    true_width = F.least(F.lit(k), F.lit(width) - F.col("slice") * k)
    return bands.select(owner.alias("band"), each).where("band <> slice").agg(F.coalesce(F.sum(true_width), F.lit(0)).cast("long").alias("moved"))
