"""Adjacencies too large to be sent whole: tiles of many edges as arrays of bytes, multiplied by numpy. A tile serves both directions."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
from pyspark import RDD, Broadcast, StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship, trim
from .layout import check_grid, columns_of

#: Edges of a tile and rows of a chunk of the dense matrix.
TILE, CHUNK = 1 << 18, 1 << 16
#: Edges up to which a graph that was made as tiles is sent whole instead.
FEW = 500_000
TILES = "n long, src binary, dst binary, w binary"


def squeeze(x: np.ndarray) -> bytes:
    """Whole numbers as their least one and the bytes that the others need above it."""
    low = int(x.min())
    above = (x - low).astype("<u8")
    size = max(1, (int(above.max()).bit_length() + 7) // 8)
    return np.int64(low).tobytes() + bytes([size]) + above.view(np.uint8).reshape(-1, 8)[:, :size].tobytes()


def stretch(b: bytes) -> np.ndarray:
    size = b[8]
    part = np.frombuffer(b, np.uint8, offset=9).reshape(-1, size)
    out = np.zeros((len(part), 8), np.uint8)
    out[:, :size] = part
    return out.view("<i8").ravel() + np.frombuffer(b, "<i8", 1)[0]


def _tile(src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> tuple:
    at = np.argsort(dst, kind="stable")
    return _sorted_tile(src[at], dst[at], w[at])


def _sorted_tile(src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> tuple:
    """A tile of edges that are in order of ``dst``, whose steps are kept apart from where they begin."""
    same = (w == w[0]).all()
    return len(src), squeeze(src), np.int64(dst[0]).tobytes() + squeeze(np.diff(dst, prepend=dst[0])), (w[:1] if same else w).tobytes()


def _edges(tile) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n, src, dst, w = tile
    weights = np.frombuffer(w, "<f8")
    return stretch(src), np.cumsum(stretch(dst[8:])) + np.frombuffer(dst, "<i8", 1)[0], weights if len(weights) == n else np.broadcast_to(weights, n)


def pack(edges: DataFrame) -> DataFrame:
    """(n, src, dst, w): tiles of the edges, each partition's on their own; nothing is shuffled."""
    import pyarrow as pa

    ship(edges.sparkSession)

    def run(batches):
        held, rows = [], 0

        def made():
            columns = [np.concatenate([h[k] for h in held]) for k in range(3)]
            n, *body = _tile(*columns)
            return pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), *[pa.array([b], pa.binary()) for b in body]], names=["n", "src", "dst", "w"])

        for b in batches:
            if b.num_rows:
                held.append([b.column(k).to_numpy(zero_copy_only=False) for k in range(3)])
                rows += b.num_rows
            if rows >= TILE:
                yield made()
                held, rows = [], 0
        if rows:
            yield made()

    some = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("w").cast("double"))
    return some.where("src is not null and dst is not null and w is not null").mapInArrow(run, TILES)


def unpack(tiles: DataFrame, scale: Broadcast | None = None) -> DataFrame:
    """(src, dst, w) of the tiles."""
    import pyarrow as pa

    def run(batches):
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                src, dst, w = _edges(row)
                if scale is not None:
                    w = w * scale.value[1][np.searchsorted(scale.value[0], src)] * scale.value[1][np.searchsorted(scale.value[0], dst)]
                for at in range(0, len(src), CHUNK):
                    yield pa.RecordBatch.from_arrays([pa.array(x[at : at + CHUNK]) for x in (src, dst, w)], names=["src", "dst", "w"])

    return tiles.mapInArrow(run, "src long, dst long, w double")


#: Rows of (id, key) that a range of ids has at most about, that meet by key in a task, and pairs that are made at a time.
RANGE, KEYS, PAIRS = 1 << 18, 1 << 20, 1 << 21


@dataclass
class Made:
    """Tiles of a graph with every edge in both directions, each within one of the ranges of ``dst`` that begin at ``starts``."""

    tiles: DataFrame
    starts: list[int]
    scale: Broadcast | None = None  # (ids in order, a factor each): what stands beside an edge is w times the factors of both ends

    def cuts(self, panels: int) -> list[int]:
        return [self.starts[len(self.starts) * p // panels] for p in range(1, panels)]


def ranges(members: DataFrame, rows: int, low: int, high: int, count: int, *, steps: int = 1 << 16) -> list[int]:
    """Where ``count`` ranges of ids with about equally many rows begin, from counts of ``steps`` equal ranges at most."""
    width = (high - low) // steps + 1
    met = sorted((r["step"], r["n"]) for r in members.groupBy(F.expr(f"(id - {low}L) div {width}L").alias("step")).agg(F.count(F.lit(1)).alias("n")).collect())
    step, n = np.array(met, dtype=np.int64).T
    at = (np.cumsum(n) - n) * count // rows
    return [low, *(int(low + step[np.flatnonzero(at >= p)[0]] * width) if (at >= p).any() else high + 1 for p in range(1, count))]


def ordered(x: np.ndarray) -> np.ndarray:
    """Distinct whole numbers in order, sorted in place; ``np.unique`` hashes them, which takes many times as long."""
    x.sort()
    return x[np.r_[True, x[1:] != x[:-1]][: len(x)]]


def runs(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, .. size[0] of them, then those of the next."""
    before = np.cumsum(size) - size
    return np.repeat(start - before, size) + np.arange(int(size.sum()))


def sharing(members: DataFrame, parts: int) -> Made:
    """The graph of different ids that share a key, from (id, key), whole numbers; weights one, as ``graphs.sharing`` gives it.

    Rows meet by key; a key's ids then go, as one list, to every range of ids that has some of them, and the pairs of a range are made,
    and made distinct, where its tiles stay. No pair is shuffled.
    """
    import pyarrow as pa

    spark = members.sparkSession
    ship(spark)
    members = members.select(F.col("id").cast("long").alias("id"), F.col("key").cast("long").alias("key")).where("id is not null and key is not null")
    rows, low, high = members.agg(F.count(F.lit(1)), F.min("id"), F.max("id")).first()
    count = parts * max(-(-rows // parts // RANGE), min(8, -(-rows // parts // 4096)), 1)
    starts = ranges(members, rows, low, high, count) if rows else [0] * count
    groups = max(1, -(-rows // KEYS))
    begin = np.array(starts, dtype=np.int64)

    def by_key(batches):
        def made(held):
            key, ids = (np.concatenate([h[k] for h in held]) for k in range(2))
            group = (key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(groups)
            at = np.argsort(key)
            at = at[np.argsort(group[at].astype(np.uint16) if groups < 1 << 16 else group[at], kind="stable")]
            key, ids, group = key[at], ids[at], group[at]
            for own in np.split(np.arange(len(key)), np.flatnonzero(np.diff(group)) + 1):
                k = key[own]
                body = np.int64(k[0]).tobytes() + squeeze(np.diff(k, prepend=k[0])), squeeze(ids[own])
                yield pa.RecordBatch.from_arrays([pa.array([int(group[own[0]])], pa.int32()), *[pa.array([b], pa.binary()) for b in body]], names=["at", "key", "id"])

        held, n = [], 0
        for b in batches:
            if b.num_rows:
                held.append((b.column(1).to_numpy(zero_copy_only=False), b.column(0).to_numpy(zero_copy_only=False)))
                n += b.num_rows
            if n >= KEYS:
                yield from made(held)
                held, n = [], 0
        if n:
            yield from made(held)

    def lists(batches):
        held = [(np.cumsum(stretch(k[8:])) + np.frombuffer(k, "<i8", 1)[0], stretch(i)) for b in batches for k, i in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)]
        if not held:
            return
        key, ids = (np.concatenate([h[k] for h in held]) for k in range(2))
        del held
        least, bits = int(key.min()), int(high - low).bit_length()
        if (int(key.max()) - least).bit_length() + bits < 64:  # both fit one number
            both = ordered((key - least << bits) | (ids - low))
            key, ids = (both >> bits) + least, (both & (1 << bits) - 1) + low
            del both
        else:
            at = np.lexsort((ids, key))
            key, ids = key[at], ids[at]
            new = np.r_[True, (key[1:] != key[:-1]) | (ids[1:] != ids[:-1])]
            key, ids = key[new], ids[new]
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        size = np.diff(np.r_[first, len(key)])
        line = np.repeat(np.arange(len(first)), size)
        some = size[line] > 1
        to, line = np.searchsorted(begin, ids[some], side="right") - 1, line[some]
        at = np.argsort(to, kind="stable")
        to, line = to[at], line[at]
        if not len(to):
            return
        edge = np.r_[0, np.flatnonzero(np.diff(to)) + 1, len(to)]
        for a, b in zip(edge, edge[1:], strict=False):
            own = line[a:b][np.r_[True, np.diff(line[a:b]) > 0]]  # the ids of a key are in order, so those of a range are next to each other
            part = (np.cumsum(size[own]) - size[own]) // PAIRS
            for some in np.split(own, np.flatnonzero(np.diff(part)) + 1):
                body = squeeze(size[some]), squeeze(ids[runs(first[some], size[some])])
                yield pa.RecordBatch.from_arrays([pa.array([int(to[a])], pa.int32()), *[pa.array([x], pa.binary()) for x in body]], names=["at", "size", "id"])

    def pairs(batches):
        held, n, fresh = [], 0, 0

        def distinct(some):
            if high - low < 1 << 32:
                return [ordered(np.concatenate([x for (x,) in some]))]
            dst, src = (np.concatenate([x[k] for x in some]) for k in range(2))
            at = np.lexsort((src, dst))
            dst, src = dst[at], src[at]
            new = np.r_[True, (dst[1:] != dst[:-1]) | (src[1:] != src[:-1])][: len(dst)]
            return [dst[new], src[new]]

        for b in batches:
            for to, s, i in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                size, ids = stretch(s), stretch(i)
                start = np.repeat(np.cumsum(size) - size, size)
                size = np.repeat(size, size)
                own = np.flatnonzero((ids >= begin[to]) & ((ids < begin[to + 1]) if to + 1 < len(begin) else True))
                part = (np.cumsum(size[own]) - size[own]) // PAIRS
                for some in np.split(own, np.flatnonzero(np.diff(part)) + 1):
                    dst, src = np.repeat(ids[some], size[some]), ids[runs(start[some], size[some])]
                    off = dst != src
                    dst, src = dst[off], src[off]
                    held.append([((dst - low).astype(np.uint64) << np.uint64(32)) | (src - low).astype(np.uint64)] if high - low < 1 << 32 else [dst, src])
                    fresh += len(dst)
                    if fresh > max(PAIRS, n):
                        held = [distinct(held)]
                        n, fresh = len(held[0][0]), 0
        if not held:
            return
        last = distinct(held)
        held = None
        for at in range(0, len(last[0]), TILE):
            some = [x[at : at + TILE] for x in last]
            dst, src = ((some[0] >> np.uint64(32)).astype(np.int64) + low, (some[0] & np.uint64(0xFFFFFFFF)).astype(np.int64) + low) if len(some) == 1 else some
            n, *body = _sorted_tile(src, dst, np.ones(len(dst)))
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), *[pa.array([x], pa.binary()) for x in body]], names=["n", "src", "dst", "w"])

    met = members.mapInArrow(by_key, "at int, key binary, id binary").repartitionById(groups, F.col("at"))
    sent = met.mapInArrow(lists, "at int, size binary, id binary").repartitionById(count, F.col("at"))
    return Made(sent.mapInArrow(pairs, TILES), starts)


@dataclass
class Classed(Made):
    """The same graph by classes of ids that have the same keys: tiles link classes, each by its least id, and each id of a class is
    linked to all others of its own and of linked classes. No pair of ids is made; a product adds rows up by class and hands them out."""

    ids: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))  # in order; ids that share no key are in no class
    of: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))  # the place of each among ``names``, -1 for none
    names: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    placed: dict = field(default_factory=dict)  # tiles as they are dealt, which graphs between some of the ids share


def leading(members: DataFrame) -> DataFrame:
    """Of distinct (id, key, n), n the ids of the key: (id, key) without keys whose every id has one common key, of at least as many ids.

    The pairs of the keys that stay are all pairs. An id's most frequent key, of equals the least, is the only one that is tried.
    """
    top = members.groupBy("id").agg(F.max_by("key", F.struct("n", F.negate("key"))).alias("top"))
    left = members.join(top, "id").groupBy("key").agg(F.min("top").alias("a"), F.max("top").alias("b")).where("a <> b or a = key").select("key")
    return members.join(left, "key", "left_semi").select("id", "key")


def classed(members: DataFrame, parts: int, held: list | None = None) -> Classed:
    """As ``sharing``, from (id, key), whole numbers, or from those distinct with n, the ids of a key, where it has two or more: pairs
    are made between classes of ids only. ``held`` gets what is kept for it."""
    if "n" not in members.columns:
        members = members.where("id is not null and key is not null").distinct().persist()
        members = members.join(members.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "key")
    members = members.select(F.col("id").cast("long").alias("id"), F.col("key").cast("long").alias("key"), "n").persist()
    lists = leading(members).groupBy("id").agg(F.array_sort(F.collect_list("key")).alias("keys"))
    some = lists.groupBy("keys").agg(F.min("id").alias("class"), F.collect_list("id").alias("ids")).persist()
    found = some.select("class", F.explode("ids").alias("id")).toPandas()
    at = np.argsort(found["id"].to_numpy(dtype=np.int64))
    ids, own = (found[c].to_numpy(dtype=np.int64)[at] for c in ("id", "class"))
    names, of = np.unique(own, return_inverse=True)
    linked = sharing(some.select(F.col("class").alias("id"), F.explode("keys").alias("key")), parts)
    if held is not None:
        held += [members, some]
    return Classed(linked.tiles, linked.starts, ids=ids, of=of.astype(np.int32), names=names)


def _classed_normalised(made: Classed, vertices: DataFrame) -> Classed:
    import pyarrow as pa

    ids = np.unique(vertices.select("vid").where("vid is not null").toPandas()["vid"].to_numpy(dtype=np.int64))
    own = induced(made, ids)
    of = np.full(len(ids), -1, dtype=np.int32)
    of[np.searchsorted(ids, own.ids)] = own.of
    names, context = made.names, made.tiles.sparkSession.sparkContext
    size = np.bincount(of[of >= 0], minlength=len(names)).astype(np.float64)
    sizes = context.broadcast((names, size))

    def degrees(batches):
        places = Places(sizes.value[0])
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                src, dst, _ = _edges(row)
                first = np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]])
                n = np.add.reduceat(sizes.value[1][places.of(src)], first)
                yield pa.RecordBatch.from_arrays([pa.array(places.of(dst[first]).astype(np.int64)), pa.array(n)], names=["at", "d"])

    found = made.tiles.persist(StorageLevel.MEMORY_AND_DISK).mapInArrow(degrees, "at long, d double").groupBy("at").agg(F.sum("d").alias("d")).toPandas()
    degree = size
    degree[found["at"].to_numpy(dtype=np.int64)] += found["d"].to_numpy(dtype=np.float64)
    factor = np.ones(len(ids))
    factor[of >= 0] = 1 / np.sqrt(degree[of[of >= 0]])
    return replace(made, ids=ids, of=of, scale=context.broadcast((ids, factor, of, names)))


def normalised(made: Made, vertices: DataFrame) -> Made:
    """With a loop at every vertex, and the factors of the symmetric normalisation, as ``normalize`` gives it row by row."""
    import pyarrow as pa

    if isinstance(made, Classed):
        return _classed_normalised(made, vertices)

    def degrees(batches):
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                _, dst, w = _edges(row)
                first = np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]])
                yield pa.RecordBatch.from_arrays([pa.array(dst[first]), pa.array(np.add.reduceat(w, first))], names=["vid", "d"])

    loops = vertices.select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit(1.0).alias("w"))
    tiles = made.tiles.union(pack(loops)).persist(StorageLevel.MEMORY_AND_DISK)
    found = tiles.mapInArrow(degrees, "vid long, d double").groupBy("vid").agg(F.sum("d").alias("d")).orderBy("vid").toPandas()
    factors = found["vid"].to_numpy(dtype=np.int64), 1 / np.sqrt(found["d"].to_numpy(dtype=np.float64))
    return Made(tiles, made.starts, tiles.sparkSession.sparkContext.broadcast(factors))


def induced(made: Made, vertices: np.ndarray) -> Made:
    """The edges between some vertices, given in order."""
    import pyarrow as pa

    if isinstance(made, Classed):
        some = Places(vertices).of(made.ids) >= 0
        return replace(made, ids=made.ids[some], of=made.of[some], scale=None)

    own = made.tiles.sparkSession.sparkContext.broadcast(vertices)

    def run(batches):
        places = Places(own.value)
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                src, dst, w = _edges(row)
                some = (places.of(src) >= 0) & (places.of(dst) >= 0)
                if some.any():
                    n, *body = _sorted_tile(src[some], dst[some], w[some])
                    yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), *[pa.array([x], pa.binary()) for x in body]], names=["n", "src", "dst", "w"])

    return Made(made.tiles.mapInArrow(run, TILES), made.starts)


def local_product(tiles: list[tuple], ids: np.ndarray, factor: np.ndarray, x: np.ndarray) -> np.ndarray:
    """The product of the tiles between ``ids``, in order, with a matrix in their order, in one task; factors as in ``Made``."""
    places, sums = Places(ids), Sums(len(ids), x.shape[1], "sum")
    columns = np.ascontiguousarray((x * factor[:, None]).T)
    for tile in tiles:
        src, dst, w = _edges(tile)
        at, to = places.of(src), places.of(dst)
        if (at < 0).any() or (to < 0).any():  # ends beyond the ids
            own = (at >= 0) & (to >= 0)
            at, to, w = at[own], to[own], w[own]
        sums.add(to, [w * c[at] for c in columns], ordered=True)
    return sums.value.T * factor[:, None]


def _links(tiles, places: Places, x: np.ndarray) -> np.ndarray:
    """Sums by class, a column in a row each, over the class itself and those that the tiles link to it."""
    sums = Sums(x.shape[1], len(x), "sum")
    sums.value += x
    for tile in tiles:
        src, dst, _ = _edges(tile)
        at, to = places.of(src), places.of(dst)
        sums.add(to, [c[at] for c in x], ordered=True)
    return sums.value


def by_class(of: np.ndarray, x: np.ndarray, classes: int) -> np.ndarray:
    """Sums by class of columns that stand in rows."""
    return np.stack([np.bincount(of, c, classes) for c in x]) if len(x) else np.zeros((0, classes))


def classed_product(tiles: list[tuple], names: np.ndarray, of: np.ndarray):
    """A function that multiplies a matrix, rows as ``of`` has their classes, by the normalised graph between them, in one task."""
    places, single = Places(names), of < 0
    inner = of[~single]
    degree = _links(tiles, places, by_class(inner, np.ones((1, len(inner))), len(names)))[0]
    factor = np.ones(len(of))
    factor[~single] = 1 / np.sqrt(degree[inner])

    def product(x):
        sums = np.stack([np.bincount(inner, c[~single] * factor[~single], len(names)) for c in x.T])
        y, out = _links(tiles, places, sums), x.copy()  # a vertex alone has only its loop
        for c, k in zip(y, range(x.shape[1]), strict=True):  # a column at a time: no second matrix is held
            out[~single, k] = c[inner] * factor[~single]
        return out

    return product


def cuts(tiles: DataFrame, panels: int, *, steps: int = 1 << 16) -> list[int]:
    """As ``layout.panel_cuts``, from counts of ``steps`` equal ranges of ids at most: two passes over the tiles, no row of an edge is made."""
    import pyarrow as pa

    def ends(batches):
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                src, dst, _ = _edges(row)
                yield pa.RecordBatch.from_arrays([pa.array([int(min(src.min(), dst.min()))]), pa.array([int(max(src.max(), dst.max()))])], names=["low", "high"])

    low, high = tiles.mapInArrow(ends, "low long, high long").agg(F.min("low"), F.max("high")).first()
    if low is None:
        return [1 << 62] * (panels - 1)
    width = (high - low) // steps + 1

    def counts(batches):
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                src, dst, _ = _edges(row)
                n = np.bincount((src - low) // width)
                m = np.bincount((dst - low) // width, minlength=len(n))
                m[: len(n)] += n
                at = np.flatnonzero(m)
                yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(m[at])], names=["step", "n"])

    met = sorted((r["step"], r["n"]) for r in tiles.mapInArrow(counts, "step long, n long").groupBy("step").agg(F.sum("n").alias("n")).collect())
    step, n = np.array(met, dtype=np.int64).T
    panel = (np.cumsum(n) - n) * panels // n.sum()
    return [int(low + step[np.flatnonzero(panel >= p)[0]] * width) if (panel >= p).any() else 1 << 62 for p in range(1, panels)]


def place(tiles: DataFrame, cuts: list[int], parts: int, replicas: int, *, back: bool = False, copies: int | None = None) -> RDD:
    """Tiles dealt by cell: those of a panel once a slice. Panels go by the end that a product adds up at."""
    check_grid(parts, replicas)
    starts = np.array(cuts, dtype=np.int64)
    copies = replicas if copies is None else copies

    def cells(row):
        if not back:  # most tiles lie in one panel, as the ends show
            first = np.frombuffer(row[2], "<i8", 1)[0]
            one, last = np.searchsorted(starts, [first, first + stretch(row[2][8:]).sum()], side="right")
            if one == last:
                for s in range(copies):
                    yield int(one) * replicas + s, ("tile", *row)
                return
        src, dst, w = _edges(tuple(row))
        panel = np.searchsorted(starts, src if back else dst, side="right")
        met = np.unique(panel)
        for p in met:
            own = panel == p
            body = _sorted_tile(*(x[own] for x in (src, dst, w))) if len(met) > 1 else tuple(row)
            for s in range(copies):
                yield int(p) * replicas + s, ("tile", *body)

    return tiles.rdd.flatMap(cells).partitionBy(parts, _own)


def _own(cell: int) -> int:
    return cell


class Places:
    """Positions of ids among given ones, -1 for others."""

    def __init__(self, ids: np.ndarray):
        self.ids, self.table = ids, None
        if len(ids) and ids[-1] - ids[0] < 8 * len(ids):
            self.table = np.full(ids[-1] - ids[0] + 1, -1, dtype=np.int32)
            self.table[ids - ids[0]] = np.arange(len(ids), dtype=np.int32)

    def of(self, x: np.ndarray) -> np.ndarray:
        if not len(self.ids):
            return np.full(len(x), -1)
        if self.table is not None:
            at = x - self.ids[0]
            inside = (at >= 0) & (at < len(self.table))
            return self.table[at] if inside.all() else np.where(inside, self.table[np.where(inside, at, 0)], -1)
        at = np.minimum(np.searchsorted(self.ids, x), len(self.ids) - 1)
        return np.where(self.ids[at] == x, at, -1)


class Sums:
    """Aggregates by place, added up a tile at a time."""

    def __init__(self, rows: int, columns: int, agg: str):
        self.agg, self.count = agg, np.zeros(rows, dtype=np.int64)
        self.value = np.full((columns, rows), {"max": -np.inf, "min": np.inf}.get(agg, 0.0))

    def add(self, at: np.ndarray, found: list[np.ndarray], *, ordered: bool = False) -> None:
        """``ordered``: equal places are next to each other."""
        if ordered and self.agg in ("sum", "mean"):
            first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]][: len(at)])
            self.count[at[first]] += np.diff(np.r_[first, len(at)])
            for out, x in zip(self.value, found, strict=True):
                if len(first):
                    out[at[first]] += np.add.reduceat(x, first)
            return
        self.count += np.bincount(at, minlength=len(self.count))
        for out, x in zip(self.value, found, strict=True):
            if self.agg in ("max", "min"):
                (np.maximum if self.agg == "max" else np.minimum).at(out, at, x)
            else:
                out += np.bincount(at, x, len(out))

    def result(self) -> tuple[np.ndarray, np.ndarray]:
        some = np.flatnonzero(self.count)
        value = self.value[:, some]
        return some, value / self.count[some] if self.agg == "mean" else value


def _multiply(columns: int, agg: str, back: bool, scale: Broadcast | None = None):
    def factor(ids):
        known, value = scale.value
        return value[np.searchsorted(known, ids)]

    def run(rows):
        blocks, places, cell, strays = [], None, -1, {}
        for cell, item in rows:
            if item[0] == "rows":
                if places is not None:
                    raise RuntimeError("rows of the matrix after a tile")
                blocks.append((np.frombuffer(item[1], "<i8"), np.frombuffer(item[2], "<f8").reshape(columns, -1)))
                continue
            if places is None:
                ids = np.concatenate([b[0] for b in blocks]) if blocks else np.zeros(0, np.int64)
                order = np.argsort(ids, kind="stable")
                h = np.concatenate([b[1] for b in blocks], axis=1)[:, order] if blocks else np.zeros((columns, 0))
                places, blocks = Places(ids[order]), []
                if scale is not None:
                    h *= factor(places.ids)
                sums = Sums(len(ids), columns, agg)
            src, dst, w = _edges(item[1:])
            if back:
                src, dst = dst, src
            at = places.of(src)
            if (at < 0).any():  # edges from vertices without a row
                own = at >= 0
                at, dst, w = at[own], dst[own], w[own]
            to = places.of(dst)
            found = [x[at] for x in h] if w.strides == (0,) and len(w) and w[0] == 1 else [w * x[at] for x in h]
            if (to < 0).any():  # vertices without a row of their own
                own = to >= 0
                for k in np.flatnonzero(~own):
                    strays.setdefault(int(dst[k]), []).append([x[k] for x in found])
                to, found = to[own], [x[own] for x in found]
            sums.add(to, found, ordered=not back)
        if places is None:
            return
        some, value = sums.result()
        ids = places.ids[some]
        if scale is not None:
            value = value * factor(ids)
        for at in range(0, len(ids), CHUNK):
            yield cell, ids[at : at + CHUNK].tobytes(), np.ascontiguousarray(value[:, at : at + CHUNK]).tobytes()
        if strays:
            how = {"sum": np.sum, "mean": np.mean, "max": np.max, "min": np.min}[agg]
            ids = np.array(sorted(strays), dtype="<i8")
            value = np.array([how(strays[int(v)], axis=0) for v in ids]).T
            yield cell, ids.tobytes(), (value if scale is None else value * factor(ids)).astype("<f8").tobytes()

    return run


def _multiply_classed(columns: int, known: Broadcast):
    """As ``_multiply`` with factors, where tiles link classes and a cell has all rows of its slice."""

    def run(rows):
        ids, factor, of, names = known.value
        x, own_cell, tile = np.zeros((columns, len(names))), None, None
        for cell, item in rows:
            if item[0] == "tile":
                tile = item
                break
            vid, h = np.frombuffer(item[1], "<i8"), np.frombuffer(item[2], "<f8").reshape(columns, -1)
            at, own_cell = np.minimum(np.searchsorted(ids, vid), max(0, len(ids) - 1)), cell
            own = (ids[at] == vid) & (of[at] >= 0)
            x += by_class(of[at[own]], h[:, own] * factor[at[own]], len(names))
            if not own.all():  # a vertex alone has only its loop
                yield cell, vid[~own].tobytes(), np.ascontiguousarray(h[:, ~own]).tobytes()
        if own_cell is None:
            return

        def tiles():
            if tile is not None:
                yield tile[1:]
            for _, item in rows:
                if item[0] == "rows":
                    raise RuntimeError("rows of the matrix after a tile")
                yield item[1:]

        y = _links(tiles(), Places(names), x)
        some = np.flatnonzero(of >= 0)
        for first in range(0, len(some), CHUNK):
            at = some[first : first + CHUNK]
            yield own_cell, ids[at].tobytes(), np.ascontiguousarray(y[:, of[at]] * factor[at]).tobytes()
        x = y = tile = None
        trim()

    return run


def product(placed: RDD, slices: DataFrame, parts: int, replicas: int, *, agg: str = "sum", back: bool = False, scale: Broadcast | None = None, classes: bool = False) -> DataFrame:
    """out[dst] = agg over edges of w * h[src], as ``sparse_product`` and ``sparse_product_grid`` give it.

    ``slices``: column slices, or cells that hold each row once a slice; the rows go to every panel of their slice in one exchange, and the
    tiles stay where they are. ``classes``: the tiles link classes, as those of ``Classed``.
    """
    import pyarrow as pa

    spark, columns, panels = slices.sparkSession, columns_of(slices), parts // replicas
    ship(spark)

    def chunks(batches):
        for b in batches:
            s = b.column(0).to_numpy(zero_copy_only=False)
            vid = b.column(1).to_numpy(zero_copy_only=False)
            h = np.stack([b.column(k).to_numpy(zero_copy_only=False) for k in range(2, 2 + len(columns))])
            for one in np.unique(s):
                own = s == one
                body = [pa.array([x], pa.binary()) for x in (vid[own].astype("<i8").tobytes(), np.ascontiguousarray(h[:, own]).tobytes())]
                yield pa.RecordBatch.from_arrays([pa.array([int(one)], pa.int32()), *body], names=["slice", "vid", "h"])

    def spread(row):
        for p in range(panels):
            yield p * replicas + row[0], ("rows", bytes(row[1]), bytes(row[2]))

    made = slices.select(F.col("slice").cast("int"), "vid", *columns).mapInArrow(chunks, "slice int, vid binary, h binary")
    met = made.rdd.flatMap(spread).partitionBy(parts, _own).union(placed).mapPartitions(_multiply_classed(len(columns), scale) if classes else _multiply(len(columns), agg, back, scale))
    k = len(columns)

    def rows(batches):
        for b in batches:
            for cell, vid, h in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                ids = np.frombuffer(vid, "<i8")
                values = np.frombuffer(h, "<f8").reshape(k, -1)
                at = [pa.array(np.full(len(ids), x, dtype=np.int32)) for x in ((cell, cell % replicas) if panels > 1 else (cell,))]
                yield pa.RecordBatch.from_arrays([*at, pa.array(ids), *[pa.array(x) for x in values]], names=[*keys, "vid", *columns])
        trim()

    keys = ["cell", "slice"] if panels > 1 else ["slice"]
    schema = ", ".join([*[f"{c} int" for c in keys], "vid long", *[f"{c} double" for c in columns]])
    return spark.createDataFrame(met, "cell int, vid binary, h binary", verifySchema=False).mapInArrow(rows, schema)
