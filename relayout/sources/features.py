"""Vertex features as row bands (vid, h) or long form (vid, fid, val), and deterministic test values."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship, trim
from .tables import table

GRAM, BUCKETS, PART_WIDTH = 4, 256, 32


def generated(vertices: DataFrame, width: int) -> DataFrame:
    """Dyadic values, exact in double precision in any order of summation."""
    value = lambda f: ((7 * F.col("vid") + 13 * f.cast("long")) % 29 - 14) / F.lit(16.0)
    return vertices.select("vid", F.transform(F.sequence(F.lit(0), F.lit(width - 1)), value).alias("h"))


def generated_weights(layer: int, rows: int, columns: int) -> np.ndarray:
    i, j = np.indices((rows, columns))
    return ((31 * i + 17 * j + 7 * layer) % 13 - 6) / 16.0


def generated_labels(vid: Column, classes: int) -> Column:
    return (vid * 48271 % classes).cast("int")


def split_of(vid: Column) -> Column:
    """train, valid or test by a hash of the id: six, two and two of ten."""
    place = vid * 48271 % 10
    return F.when(place < 6, "train").when(place < 8, "valid").otherwise("test")


def bucket_counts(text: str | None, buckets: int) -> np.ndarray:
    """How many of a text's letter 4-grams fall into each bucket."""
    c = np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.int64)
    if len(c) < GRAM:
        return np.zeros(buckets, dtype=np.int64)
    return np.bincount((c[:-3] * 29791 + c[1:-2] * 961 + c[2:-1] * 31 + c[3:]) % buckets, minlength=buckets)


def gram_counts(docs: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """(vid, fid, n): hashed letter 4-grams of each text, counted text by text; only the counts are shuffled."""
    import pyarrow as pa

    ship(docs.sparkSession)

    def run(batches):
        for b in batches:
            found = [bucket_counts(text, buckets) for text in b.column(1).to_pylist()]
            if not found:
                continue
            n = np.stack(found)
            row, fid = np.nonzero(n)
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(row)), pa.array(fid.astype(np.int32)), pa.array(n[row, fid])], names=["vid", "fid", "n"])

    counted = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "vid long, fid int, n long")
    return counted.groupBy("vid", "fid").agg(F.sum("n").alias("n"))


def gram_frequencies(spark: SparkSession, sf_dir: str, buckets: int = BUCKETS, held: list | None = None) -> DataFrame:
    """Long form: the share of each bucket among a document's 4-grams; the counts are kept, for they are read twice, and where features
    are standardised twice again."""
    counts = gram_counts(table(spark, sf_dir, "documents"), buckets).persist()
    if held is not None:
        held.append(counts)
    total = counts.groupBy("vid").agg(F.sum("n").alias("total"))
    return counts.join(total, "vid").select("vid", "fid", (F.col("n") / F.col("total")).alias("val"))


def gram_rows(docs: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """(vid, n array<int>): as ``gram_counts``, a row for each id; texts of one id are summed where the rows are dealt by it."""
    import pyarrow as pa

    ship(docs.sparkSession)

    def frame(ids, n):
        offsets = pa.array(np.arange(len(ids) + 1, dtype=np.int32) * buckets)
        return pa.RecordBatch.from_arrays([pa.array(ids), pa.ListArray.from_arrays(offsets, pa.array(n.astype(np.int32).ravel()))], names=["vid", "n"])

    def count(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):  # few texts at a time: a worker keeps the memory that it once had
                some = b.slice(at, 256)
                yield frame(some.column(0).to_numpy(), np.stack([bucket_counts(text, buckets) for text in some.column(1).to_pylist()]))
        trim()

    def merge(batches):
        ids, n = np.zeros(0, np.int64), np.zeros((0, buckets), np.int64)
        for b in batches:
            if b.num_rows:
                ids, n = np.r_[ids, b.column(0).to_numpy()], np.r_[n, b.column(1).flatten().to_numpy().reshape(-1, buckets)]
                first = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]])
                ids, n = ids[first], np.add.reduceat(n, first, axis=0)
                if len(ids) > 1:
                    yield frame(ids[:-1], n[:-1])
                ids, n = ids[-1:], n[-1:]  # may go on in the next batch
        if len(ids):
            yield frame(ids, n)
        trim()

    each = docs.select(F.col("doc_id").cast("long").alias("vid"), "text").where("vid is not null").mapInArrow(count, "vid long, n array<int>")
    return each.repartition("vid").sortWithinPartitions("vid").mapInArrow(merge, "vid long, n array<int>")


def standard_grams(docs: DataFrame, buckets: int = BUCKETS, held: list | None = None) -> DataFrame:
    """Row bands of the shares of each bucket among a document's 4-grams, ``standardised`` over the training documents.

    As ``bands_of`` gives them, without a row for each place: counts stay arrays, and the few sums of a column are made in the driver.
    """
    import pyarrow as pa

    counts = gram_rows(docs, buckets).persist()
    if held is not None:
        held.append(counts)

    def shares(b):
        n = b.column(1).flatten().to_numpy().reshape(-1, buckets).astype(np.float64)
        return n / np.maximum(n.sum(axis=1, keepdims=True), 1)

    def sums(batches):
        total, square, rows = np.zeros(buckets), np.zeros(buckets), 0
        for b in batches:
            if b.num_rows:
                x = shares(b)
                total, square, rows = total + x.sum(axis=0), square + (x * x).sum(axis=0), rows + len(x)
        yield pa.RecordBatch.from_arrays([pa.array([rows], pa.int64()), pa.array([total.tolist()]), pa.array([square.tolist()])], names=["rows", "total", "square"])

    found = counts.where(split_of(F.col("vid")) == "train").mapInArrow(sums, "rows long, total array<double>, square array<double>").collect()
    rows = max(1, sum(r["rows"] for r in found))
    mean, square = (np.sum([r[c] for r in found] or [np.zeros(buckets)], axis=0) / rows for c in ("total", "square"))
    by = np.where(mean > 0, 1 / np.sqrt(np.maximum(square - mean * mean, 1e-12)), 0.0)  # a bucket that no training document has is left out

    def scaled(batches):
        for b in batches:
            if b.num_rows:
                offsets = pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * buckets)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(offsets, pa.array((shares(b) * by).ravel()))], names=["vid", "h"])

    nameless = docs.select(F.col("doc_id").cast("long").alias("vid")).where("vid is null").distinct()
    return counts.mapInArrow(scaled, "vid long, h array<double>").union(nameless.select("vid", F.array_repeat(F.lit(0.0), buckets).alias("h")))


def part_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Long form: size, price, and one-hot brand."""
    part = table(spark, sf_dir, "part")
    brand = 2 + F.regexp_extract("p_brand", r"(\d+)", 1).cast("int") % (PART_WIDTH - 2)
    pairs = F.explode(
        F.array(
            F.struct(F.lit(0).alias("fid"), (F.col("p_size") / F.lit(64.0)).alias("val")),
            F.struct(F.lit(1).alias("fid"), (F.floor(F.col("p_retailprice")) / F.lit(1024.0)).alias("val")),
            F.struct(brand.cast("int").alias("fid"), F.lit(1.0).alias("val")),
        )
    )
    return part.select(F.col("p_partkey").alias("vid"), pairs.alias("p")).select("vid", "p.fid", "p.val")


def bands_of(long: DataFrame, vertices: DataFrame, width: int) -> DataFrame:
    """Row bands from long form; vertices without values get zeros, equal places are summed."""
    entries = long.groupBy("vid").agg(F.map_from_entries(F.collect_list(F.struct("fid", "val"))).alias("m"))
    value = lambda f: F.coalesce(F.try_element_at("m", f), F.lit(0.0))
    return vertices.join(entries, "vid", "left").select("vid", F.transform(F.sequence(F.lit(0), F.lit(width - 1)), value).alias("h"))


def long_of(bands: DataFrame) -> DataFrame:
    return bands.select("vid", F.posexplode("h").alias("fid", "val"))


def standardised(long: DataFrame, training: DataFrame, rows: int) -> DataFrame:
    """Long form scaled by mean and deviation over the training vertices, of which there are ``rows``; absent places count as zero."""
    own = long.join(training.select("vid"), "vid", "left_semi")
    stats = own.groupBy("fid").agg((F.sum("val") / rows).alias("mean"), (F.sum(F.col("val") * F.col("val")) / rows).alias("square"))
    deviation = F.sqrt(F.greatest(F.col("square") - F.col("mean") * F.col("mean"), F.lit(1e-12)))
    return long.join(stats, "fid").select("vid", "fid", (F.col("val") / deviation).alias("val"))
