"""What the operators share: Arrow maps over texts, bounded memos, shared intermediate tables, document splits."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import sys
import tempfile
import uuid
import weakref
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..session import ship


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def id_remainder(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus``; null ids give null."""
    return F.pmod(F.crc32(doc_id.cast("string")), F.lit(modulus))


def held_out(doc_id: Column, modulus: int, remainder: int) -> Column:
    """True for ids of the held-out part; a null id is never held out."""
    return F.coalesce(id_remainder(doc_id, modulus) == remainder, F.lit(False))


class Memo(dict):
    """Pure function memo of bounded size: ``memo[key]`` computes missing values, long keys are not kept.

    Two generations, each of half the entries and half the bytes allowed: what was not asked for during a whole generation is
    forgotten. Python workers live on from stage to stage; what one operator keeps is released when another begins.
    """

    known: weakref.WeakSet = weakref.WeakSet()

    def __init__(self, compute: Callable, limit: int = 1_000_000, longest: int = 48, most_bytes: int = 64_000_000):
        super().__init__()
        self.compute, self.half, self.longest, self.half_bytes = compute, limit // 2, longest, most_bytes // 2
        self.older: dict = {}
        self.held = 0
        self.owner = compute.__module__
        Memo.known.add(self)

    def __hash__(self):
        return id(self)

    def __eq__(self, other):
        return self is other

    def forget(self) -> None:
        self.clear()
        self.older, self.held = {}, 0

    def __missing__(self, key):
        value = self.older.get(key)
        if value is None:
            value = self.compute(key)
        if len(key) <= self.longest:
            if len(self) >= self.half or self.held >= self.half_bytes:
                self.older = dict(self)
                self.clear()
                self.held = 0
            self[key] = value
            self.held += ENTRY + sys.getsizeof(key) + sys.getsizeof(value)
        return value


#: Bytes of a dictionary's entry beside its key and value.
ENTRY = 100
_keepers: dict[str, Callable[[], None]] = {}
_at_work: list[str] = [""]


def on_release(owner: str, drop: Callable[[], None]) -> None:
    """``drop`` is called in a worker process when an operator of another module than ``owner`` begins there."""
    _keepers[owner] = drop


def begin(owner: str) -> None:
    """Releases what other operators kept in this worker process; nothing happens while the same one goes on."""
    if _at_work[0] == owner:
        return
    _at_work[0] = owner
    for memo in list(Memo.known):
        if memo.owner != owner:
            memo.forget()
    for module, drop in _keepers.items():
        if module != owner:
            drop()
    gc.collect()
    relieve()


def relieve() -> None:
    """Gives memory that is free back to the system."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def arrow_map(df: DataFrame, per_batch: Callable[..., list], inputs: list[str], outputs: str, keep: list[str] = ()) -> DataFrame:
    """``per_batch(*input columns as lists) -> list of output columns``, each batch; ``keep`` columns go through unchanged.

    A narrow map: no shuffle, memory bounded by one Arrow batch.
    """
    ship(df.sparkSession)
    kept = [df.schema[c] for c in keep]
    made = T._parse_datatype_string(outputs)
    schema = T.StructType([*kept, *made.fields])
    source = df.select(*keep, *[F.col(c) for c in inputs if c not in keep])
    return source.mapInArrow(_Batches(per_batch, inputs, list(keep), schema), schema)


class _Batches:
    def __init__(self, per_batch, inputs, keep, schema):
        self.per_batch, self.inputs, self.keep, self.schema = per_batch, inputs, keep, schema

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = to_arrow_schema(self.schema)
        n = len(self.keep)
        begin(self.per_batch.__module__)
        for batch in (part for whole in batches for part in portions(whole, self.inputs)):
            columns = self.per_batch(*(batch.column(c).to_pylist() for c in self.inputs))
            yield pa.RecordBatch.from_arrays(
                [batch.column(c).cast(schema.field(i).type) for i, c in enumerate(self.keep)]
                + [x.cast(schema.field(n + i).type) if isinstance(x, pa.Array) else pa.array(x, type=schema.field(n + i).type) for i, x in enumerate(columns)],
                schema=schema,
            )
        relieve()


#: Bytes of the input columns that are turned into Python objects at a time.
PORTION = 4_000_000


def portions(batch: pa.RecordBatch, columns: list) -> Iterator[pa.RecordBatch]:
    """Slices of a batch, each of about ``PORTION`` bytes in the columns, one row at least."""
    size = sum(batch.column(c).nbytes for c in columns)
    rows = max(1, batch.num_rows * PORTION // max(size, PORTION))
    if rows >= batch.num_rows:
        yield batch
        return
    for start in range(0, batch.num_rows, rows):
        yield batch.slice(start, rows)


def arrow_groups(df: DataFrame, keys: list[str], per_group: Callable[[pa.Table], list], outputs: str) -> DataFrame:
    """``per_group(rows of one key) -> list of output columns`` for each value of ``keys`` (longs or ints, never null).

    One shuffle and a sort by key; a partition's groups go by one after the other, so memory holds one group at a time.
    """
    ship(df.sparkSession)
    schema = T._parse_datatype_string(outputs)

    def run(batches):
        begin(per_group.__module__)
        made = to_arrow_schema(schema)
        pending: list[pa.RecordBatch] = []
        last = None

        def close():
            columns = per_group(pa.Table.from_batches(pending))
            return pa.RecordBatch.from_arrays([pa.array(x, type=f.type) for x, f in zip(columns, made, strict=True)], schema=made)

        for batch in batches:
            if not batch.num_rows:
                continue
            values = np.stack([batch.column(k).to_numpy().astype(np.int64) for k in keys])
            cuts = [0, *(np.flatnonzero((values[:, 1:] != values[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
            for start, end in zip(cuts, cuts[1:], strict=False):
                key = tuple(values[:, start])
                if pending and key != last:
                    yield close()
                    pending = []
                last = key
                pending.append(batch.slice(start, end - start))
        if pending:
            yield close()
        pending.clear()
        relieve()

    return df.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, schema)


#: Rows of one key from which on its rows stay where they are in a join, and keys that are sent to every executor for that, at most.
HOT, SENT = 1000, 1_000_000


def hub_join(rows: DataFrame, per_key: DataFrame, key: str, *, times: str, total: int) -> DataFrame:
    """``rows`` with the one row that ``per_key`` has of their key; ``times`` there is the number of rows that have the key.

    Rows of frequent keys are not dealt out: what belongs to those keys is broadcast. There are at most ``SENT`` of them, as a key counts as
    frequent only from total / ``SENT`` rows on, ``total`` being the number of all rows.
    """
    limit = max(HOT, total // SENT + 1)
    hot = F.broadcast(per_key.where(F.col(times) >= limit).drop(times))
    rest = rows.join(hot.select(key), key, "left_anti").join(per_key.where(F.col(times) < limit).drop(times), key)
    return rows.join(hot, key).unionByName(rest)


def in_blocks(groups: DataFrame, rows: int, weight: Column, most: int) -> DataFrame:
    """Rows (leader, cid, ...) with block numbers i <= j and own.

    A group of more than ``rows`` rows or ``most`` weight is cut into blocks, and each two blocks, also of one block with itself,
    meet under (leader, i, j). A row goes to as many keys as its group has blocks. Only the numbers of blocks of the groups that
    are cut are joined to the rows, broadcast if there are few.
    """
    sizes = groups.groupBy("leader").agg(F.count(F.lit(1)).alias("rows"), F.sum(weight).alias("total"))
    parts = F.greatest(F.ceil(F.col("rows") / rows), F.ceil(F.col("total") / most)).cast("int")
    cuts = stored(sizes.select(F.col("leader").alias("of"), parts.alias("cut")).where("cut > 1"), name="cuts")
    cuts = F.broadcast(cuts) if cuts.count() <= SENT else cuts
    cut = groups.join(cuts, F.col("leader") == F.col("of"), "left").withColumn("parts", F.coalesce("cut", F.lit(1)))
    own = F.pmod(F.xxhash64("cid"), F.col("parts")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    return (
        cut.withColumns({"own": own, "other": other})
        .withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other")})
        .drop("of", "cut", "parts", "other")
    )


def arrow_filter(df: DataFrame, wanted: Callable[[list], list[bool]], column: str) -> DataFrame:
    """Rows whose ``column`` value passes; all other columns go through untouched, whatever their names."""
    ship(df.sparkSession)
    at = df.columns.index(column)

    def run(batches):
        begin(wanted.__module__)
        for batch in batches:
            for part in portions(batch, [at]):
                yield part.filter(pa.array(wanted(part.column(at).to_pylist()), type=pa.bool_()))
        relieve()

    return df.mapInArrow(run, df.schema)


# ---- intermediate tables in the folder that all executors share ----------------------------------------------------

_LEFT: list[tuple] = []


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a temporary folder only where that is unset, as in tests."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir names no folder that all executors share")
        folder = tempfile.mkdtemp(prefix="checkpoints-")
        spark.conf.set("spark.checkpoint.dir", folder)
    return folder.rstrip("/")


def stored(df: DataFrame, *, name: str = "table", compression: str = "snappy") -> DataFrame:
    """The rows of ``df``, computed once and read again from a Parquet table in the shared folder.

    Cuts the lineage: a lost executor costs only the tasks it was running. Files go when the session's process ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path, compression=compression)
    if not _LEFT:
        atexit.register(_clear)
    _LEFT.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def _clear() -> None:
    for spark, path in _LEFT:
        with contextlib.suppress(Exception):
            jvm = spark._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first())


#: Distinct edges up to which components are found in the driver's memory: two longs each.
FEW_EDGES = 200_000


def least_reached(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of undirected edges, in order, and the smallest node that each reaches."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    low = np.arange(len(ids))
    while (low[x] != low[y]).any():
        p, q = low[x], low[y]  # roots; the greater one of an edge's two goes under the smallest that it meets
        np.minimum.at(low, np.maximum(p, q), np.minimum(p, q))
        while (low[low] != low).any():
            low = low[low]
    return ids, ids[low]


def connected_components(edges: DataFrame, *, name: str = "links", max_rounds: int = 60, few: int | None = None) -> DataFrame:
    """(node, component) for undirected ``edges(a, b)`` of longs; component is the smallest node reachable.

    Up to ``few`` distinct edges meet in the driver, which spares it the plans of all rounds. Others take alternating large-star and
    small-star rounds; every round is written to the shared folder. Each step groups by a node after partial aggregation, and a hub's edges
    meet its one minimum where they are (``hub_join``), so no group is gathered in a task.
    """
    edges = stored(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct(), name=name)
    mark = _mark(edges)
    if 0 < mark[0] <= (FEW_EDGES if few is None else few):
        met = edges.toArrow()
        node, component = least_reached(*(met.column(c).to_numpy() for c in ("a", "b")))
        own = node != component
        made = pa.table({"node": pa.array(node[own], pa.int64()), "component": pa.array(component[own], pa.int64())})
        return stored(edges.sparkSession.createDataFrame(made), name=name)
    for _ in range(max_rounds):
        if not mark[0]:
            break
        both = edges.union(edges.select("b", "a")).toDF("node", "near")
        low = both.groupBy("node").agg(F.least(F.min("near"), F.col("node")).alias("low"), F.count(F.lit(1)).alias("n"))
        large = hub_join(both, low, "node", times="n", total=2 * mark[0])
        large = large.where("near > node").select(F.col("low").alias("near"), F.col("near").alias("node")).where("near < node").distinct()
        least = large.groupBy("node").agg(F.min("near").alias("low"), F.count(F.lit(1)).alias("n"))
        small = (
            hub_join(large, least, "node", times="n", total=2 * mark[0])
            .select(F.col("low").alias("a"), F.explode(F.array("node", "near")).alias("b"))
            .where("a < b")
            .distinct()
        )
        edges, before = stored(small, name=name), mark
        mark = _mark(edges)
        if mark == before:
            break
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("component"))
