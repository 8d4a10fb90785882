"""Near duplicates among embeddings of one label by randomly rotated binary codes with stored correction factors.

A unit vector, rotated at random, is coded by the signs of its components. The inner product of a vector with another's code,
divided by the other's own product with its code, estimates the cosine without bias. That product, the correction factor, is stored
with the code; it also tells how far the estimate may be off, but for a chance that is a parameter. Pairs whose confidence bounds
reach the threshold, from either side's code, are computed exactly in double precision, no others.

Candidates come from the same signs: runs of them from several rotations are bands, and vectors of one label that share a band
are compared. Their number follows from the largest label, so that a random vector shares few bands, and from the chance of
missing a pair just at the threshold, which is a parameter. Equal vectors are one class with a count. As with near-duplicate
texts, classes that share a band meet in the group of its least class, large groups are cut into blocks, pairs stay in memory,
and a pair counts only in the least group that its two classes share.

Defined results: null vectors, zero vectors, vectors with null or non-finite components and rows without a label have no links and
themselves as component; vectors of different lengths never link; rows with equal ids stand for themselves each; an empty table
gives an empty result. Only the id, the vector and the label are read.
"""

from __future__ import annotations

import math

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_groups, arrow_map, connected_components, hub_join, in_blocks, stored

THRESHOLD, MISS = 0.93, 1e-5
BLOCK_ROWS, CHUNK = 2000, 512
SEED = 20


def rotation(size: int, number: int) -> np.ndarray:
    """The seeded random rotation of this number."""
    q, r = np.linalg.qr(np.random.default_rng([SEED, size, number]).standard_normal((size, size)))
    return q * np.sign(np.diag(r))


def bands_for(largest: int, threshold: float = THRESHOLD, miss: float = MISS) -> tuple[int, int]:
    """(bits a band, bands) for labels of at most ``largest`` vectors."""
    bits = min(24, max(10, math.ceil(math.log2(max(2, largest))) + 1))
    same = (1 - math.acos(threshold) / math.pi) ** bits
    return bits, math.ceil(math.log(miss) / math.log1p(-same))


_rotations: dict[tuple[int, int], np.ndarray] = {}


def _rotated(vectors: np.ndarray, count: int) -> np.ndarray:
    size = vectors.shape[1]
    if (size, count) not in _rotations:
        _rotations[size, count] = np.vstack([rotation(size, k) for k in range(count)])
    return vectors @ _rotations[size, count].T


def band_codes(vectors: np.ndarray, bits: int, bands: int) -> np.ndarray:
    """(rows, bands) codes from the signs of rotated vectors."""
    size = vectors.shape[1]
    turned = _rotated(vectors, -(-bits * bands // size))[:, : bits * bands] > 0
    return turned.reshape(len(vectors), bands, bits) @ (1 << np.arange(bits))


def coded(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Packed signs of the rotated unit vectors, and the cosine of each with its code: the correction factor."""
    turned = _rotated(unit, 1)
    return np.packbits(turned > 0, axis=1), np.abs(turned).sum(axis=1) / math.sqrt(unit.shape[1])


class Codes:
    """Stored sign codes and correction factors of unit vectors, met by the rotated vectors themselves."""

    def __init__(self, unit: np.ndarray, bits: np.ndarray, factor: np.ndarray, miss: float = MISS):
        size = unit.shape[1]
        self.turned = _rotated(unit, 1)
        self.code = np.where(np.unpackbits(bits, axis=1, count=size) > 0, 1.0, -1.0) / math.sqrt(size)
        self.factor = factor
        # what a code leaves of its vector is turned at random, so its part along another vector is that small, but for a chance of ``miss``
        self.spread = math.sqrt(2 * math.log(2 / miss)) * np.sqrt(np.maximum(0, 1 - factor**2)) / factor / math.sqrt(max(1, size - 1))

    def estimate(self, rows: slice) -> np.ndarray:
        """Unbiased cosines of the vectors in ``rows`` with all, from the others' codes."""
        return self.turned[rows] @ self.code.T / self.factor

    def undecided(self, rows: slice, threshold: float) -> np.ndarray:
        """Pairs of ``rows`` with all that the confidence bounds do not put under the threshold; the other way round as well."""
        one = self.estimate(rows) + self.spread >= threshold
        back = (self.code[rows] @ self.turned.T) / self.factor[rows, None] + self.spread[rows, None] >= threshold
        return one & back


def usable(vector) -> bool:
    return vector is not None and len(vector) > 0 and all(x is not None and math.isfinite(x) for x in vector) and any(vector)


def unit_vectors(rows: list) -> np.ndarray:
    x = np.array(rows, dtype=np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


class _Linked:
    """Rows (cid, linked, links): links of a class in this group, and links that join components."""

    def __init__(self, threshold: float, miss: float):
        self.threshold, self.miss = threshold, miss

    def __call__(self, table) -> list:
        table = table.sort_by("cid")
        n, cids = table.num_rows, table.column("cid").to_numpy()
        leader = table.column("leader")[0].as_py()
        if n < 2:
            return [[], [], []]
        unit = np.frombuffer(b"".join(table.column("unit").to_pylist()), dtype=np.float64).reshape(n, -1)
        copies, own = table.column("copies").to_numpy(), table.column("own").to_numpy()
        leaders = table.column("leaders").to_pylist()
        across = table.column("i")[0].as_py() != table.column("j")[0].as_py()
        bits = np.frombuffer(b"".join(table.column("bits").to_pylist()), dtype=np.uint8).reshape(n, -1)
        codes, links, root, forest = Codes(unit, bits, table.column("factor").to_numpy(), self.miss), np.zeros(n, dtype=np.int64), np.arange(n), []
        for start in range(0, n, CHUNK):
            rows = slice(start, min(n, start + CHUNK))
            maybe = codes.undecided(rows, self.threshold)
            maybe &= np.arange(n) > np.arange(rows.start, rows.stop)[:, None]
            if across:
                maybe &= own[rows, None] != own
            a, b = np.nonzero(maybe)
            if len(a) * 10 > maybe.size:
                cosine = (unit[rows] @ unit.T)[a, b]
            else:
                cosine = np.einsum("ij,ij->i", unit[a + start], unit[b])
            near = cosine >= self.threshold
            for x, y in zip((a[near] + start).tolist(), b[near].tolist(), strict=True):
                if root[x] != root[y]:
                    forest.append((x, y))
                    root[root == root[y]] = root[x]
                if leaders[x] != leaders[y] and min(set(leaders[x]).intersection(leaders[y])) != leader or leaders[x][0] != leader and leaders[x] == leaders[y]:
                    continue  # counted in another group
                links[x] += copies[y]
                links[y] += copies[x]
        some = np.flatnonzero(links)
        return [
            [*cids[some], *(cids[x] for x, _ in forest)],
            [*[None] * len(some), *(cids[y] for _, y in forest)],
            [*links[some], *[0] * len(forest)],
        ]


def embedding_duplicates(
    vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", threshold: float = THRESHOLD, miss: float = MISS
) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of each row; links join vectors of one label with a cosine of the threshold or more."""

    def describe(rows, labels):
        keys, units = [], []
        for vector, label in zip(rows, labels, strict=True):
            if label is None or not usable(vector):
                keys.append(None)
                units.append(None)
            else:
                keys.append(xxhash.xxh3_128_digest(np.array(vector, dtype=np.float64).tobytes() + repr(label).encode()))
                units.append(unit_vectors([vector]).tobytes())
        return [keys, units]

    source = vectors.select(F.col(id_col).alias("vec_id"), F.col(vector_col).alias("vector"), F.col(label_col).alias("label"))
    rows = stored(arrow_map(source, describe, ["vector", "label"], "vector_key binary, unit binary", keep=["vec_id", "label"]), name="vectors")
    classes = (
        rows.where("vector_key is not null")
        .groupBy("vector_key")
        .agg(F.min("vec_id").alias("low"), F.count(F.lit(1)).alias("copies"), F.first("label").alias("label"), F.first("unit").alias("unit"))
        .withColumn("cid", F.monotonically_increasing_id())
    )
    classes = stored(classes, name="classes")
    largest = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    bits, bands = bands_for(largest, threshold, miss)

    def code(units):
        out: list = [[None] * len(units) for _ in range(3)]
        for size in set(map(len, units)):
            own = [i for i, u in enumerate(units) if len(u) == size]
            x = np.frombuffer(b"".join(units[i] for i in own), dtype=np.float64).reshape(len(own), -1)
            signs, factors = coded(x)
            for i, *made in zip(own, band_codes(x, bits, bands), signs, factors, strict=True):
                out[0][i], out[1][i], out[2][i] = made[0], made[1].tobytes(), float(made[2])
        return out

    codes = stored(arrow_map(classes.withColumn("size", F.octet_length("unit")), code, ["unit"], "codes array<int>, bits binary, factor double", keep=["cid", "label", "size", "copies", "unit"]), name="codes")
    members = codes.select("cid", "label", "size", F.posexplode("codes").alias("number", "code"))
    members = members.select("cid", F.xxhash64(F.col("label").cast("string"), "size", "number", "code").alias("band"))
    shared = members.groupBy("band").agg(F.min("cid").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1")
    total = codes.count() * bands
    groups = stored(hub_join(members, shared, "band", times="n", total=total).select("leader", "cid").distinct(), name="groups")
    described = (
        groups.groupBy("cid")
        .agg(F.array_sort(F.collect_list("leader")).alias("leaders"))
        .join(codes.select(F.col("cid").alias("class_cid"), "copies", "unit", "bits", "factor"), F.col("cid") == F.col("class_cid"))
        .drop("cid")
    )
    full = in_blocks(groups, BLOCK_ROWS, F.lit(1), BLOCK_ROWS).join(described, F.col("cid") == F.col("class_cid")).drop("class_cid")
    found = stored(arrow_groups(full, ["leader", "i", "j"], _Linked(threshold, miss), "cid long, linked long, links long"), name="found")
    components = connected_components(found.where("linked is not null").select(F.col("cid").alias("a"), F.col("linked").alias("b")))
    counts = found.groupBy("cid").agg(F.sum("links").alias("links"))

    belongs = (
        classes.select("cid", "vector_key", "low", "copies")
        .join(components.select(F.col("node").alias("cid"), "component"), "cid", "left")
        .join(counts, "cid", "left")
        .withColumn("component", F.coalesce("component", "cid"))
    )
    smallest = belongs.groupBy("component").agg(F.min("low").alias("component_id"))
    by_key = belongs.join(smallest, "component").select(
        F.col("vector_key").alias("key"), "component_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")
    )
    out = rows.select("vec_id", "vector_key").join(by_key, F.col("vector_key") == F.col("key"), "left")
    alone = F.col("vector_key").isNull()
    return out.select(
        "vec_id",
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.when(alone, F.col("vec_id")).otherwise(F.col("component_id")).alias("component_id"),
        F.when(alone, F.lit(True)).otherwise(F.col("vec_id").eqNullSafe(F.col("component_id"))).alias("kept"),
    )


#: The same rows in DuckDB's SQL, for a table ``embeddings`` with distinct ids.
SQL = """
WITH RECURSIVE wide AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x : x IS NULL OR NOT isfinite(x))) = 0),
usable AS (SELECT *, sqrt(list_dot_product(v, v)) AS norm FROM wide WHERE list_dot_product(v, v) > 0),
links AS (
  SELECT a.vec_id AS x, b.vec_id AS y FROM usable a JOIN usable b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_dot_product(a.v, b.v) / (a.norm * b.norm) >= 0.93),
reached AS (
  SELECT vec_id, vec_id AS other FROM embeddings
  UNION
  SELECT r.vec_id, l.y FROM reached r JOIN links l ON r.other = l.x),
lowest AS (SELECT vec_id, min(other) AS component_id FROM reached GROUP BY vec_id),
counts AS (SELECT x, count(*) AS n FROM links GROUP BY x)
SELECT e.vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, e.vec_id = component_id AS kept
FROM embeddings e JOIN lowest USING (vec_id) LEFT JOIN counts ON x = e.vec_id
"""
