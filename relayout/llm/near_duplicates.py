"""Near duplicates by SetSketch registers over word shingles, confirmed on full sets.

A document's set holds the hashes of its distinct shingles of five words. Every element has a series of exponentially spaced
points, each dealt to a register; a register keeps the least point, on a logarithmic scale, so sketches of unions are maxima of
sketches. Points beyond the largest least point cannot change a register, so each series is cut off there. Registers of similar
sets agree often: runs of four registers are bands, and documents that share a band are candidates. How often registers are
equal, greater or less gives, with the known set sizes, the likeliest similarity; pairs that fall far short are dropped, the
others are compared on their full sets.

No pair of a group is ever a row. Documents of equal sets are one class. Classes that share a band meet in the group of the
band's least class, where only members with a likely partner stay. There, pairs are compared in memory, leaving out those whose
classes are known to be in one component already, and only links that join components leave. Groups too large for one task are
cut into blocks of bounded size, and each two blocks of a group meet in a task of their own.

Defined results: null texts and texts without words have size 0, no link and themselves as component; fewer than five words form
one shingle; texts of any length are used whole; rows with equal ids stand for themselves each; a null id never counts as
smallest while there is another; an empty table gives an empty result. Only the id and the text are read. Shingles are told
apart by 64-bit hashes, sets by 128-bit hashes.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, arrow_groups, arrow_map, connected_components, hub_join, in_blocks, stored

WIDTH, LEAST, OUT_OF = 5, 75, 100
REGISTERS, BAND = 128, 4
BASE, RATE = 1.02, 20.0
#: Pairs whose likeliest similarity lies this far under the threshold are dropped: five standard deviations of 128 registers.
MARGIN = 0.2
SMALL = 1_000_000
BLOCK_ROWS, BLOCK_ELEMENTS = 1500, 1_500_000
GOLDEN, MIX1, MIX2 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
POINTS = int(REGISTERS * (np.log(REGISTERS) + 2))


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


_hash_of = Memo(xxhash.xxh3_64_intdigest, 400_000)


def shingle_set(text: bytes | None, width: int = WIDTH) -> np.ndarray:
    """Sorted hashes of the distinct shingles; bytes.lower and bytes.split follow the contract's letters and white space."""
    words = (text or b"").lower().split()
    n = len(words)
    if not n:
        return np.zeros(0, dtype=np.uint64)
    codes = np.fromiter(map(_hash_of.__getitem__, words), dtype=np.uint64, count=n)
    size = min(width, n)
    code = np.full(n - size + 1, size, dtype=np.uint64)
    for k in range(size):
        code = mixed(code * GOLDEN + codes[k : n - size + 1 + k])
    return np.unique(code)


def sketch(elements: np.ndarray) -> np.ndarray:
    """Registers of a set of 64-bit hashes; all zero for the empty set."""
    if not len(elements):
        return np.zeros(REGISTERS, dtype=np.uint16)
    least = np.full(REGISTERS, np.inf)
    seeds, reached, turn = elements, np.zeros(len(elements)), 0
    while len(seeds):
        each = max(1, min(POINTS, -(-POINTS // len(seeds)), 2_000_000 // len(seeds)))
        steps = np.arange(turn + 1, turn + each + 1, dtype=np.uint64) * GOLDEN
        turn += each
        random = mixed(seeds[:, None] + steps)
        gaps = -np.log(((random >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / (RATE * REGISTERS)
        points = reached[:, None] + np.cumsum(gaps, axis=1)
        near = points < least.max()
        np.minimum.at(least, (random[near] & np.uint64(REGISTERS - 1)).astype(np.intp), points[near])
        reached = points[:, -1]
        live = reached < least.max()
        seeds, reached = seeds[live], reached[live]
    return np.clip(np.floor(1 - np.log(least) / np.log(BASE)), 0, 65535).astype(np.uint16)


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sketch of the union."""
    return np.maximum(a, b)


def cardinality(registers: np.ndarray) -> float:
    """Estimated size of the sketched set."""
    return REGISTERS * (1 - 1 / BASE) / (RATE * np.log(BASE) * np.sum(BASE ** -registers.astype(float)))


def likeliest(greater: np.ndarray, less: np.ndarray, size_a: np.ndarray, size_b: np.ndarray, registers: int = REGISTERS, steps: int = 80) -> np.ndarray:
    """Similarity of the greatest likelihood, for counts of registers in which a is greater or less, and known sizes."""
    u = size_a / (size_a + size_b)
    v = 1 - u
    top = np.minimum(u / v, v / u)
    j = top[:, None] * np.linspace(0, 1 - 1e-9, steps)
    chance = lambda x: -np.log1p(-np.maximum(x, 0) * (BASE - 1) / BASE) / np.log(BASE)
    more, fewer = chance(u[:, None] - v[:, None] * j), chance(v[:, None] - u[:, None] * j)
    same = registers - greater - less
    tiny = 1e-12
    value = (
        greater[:, None] * np.log(more + tiny) + less[:, None] * np.log(fewer + tiny) + same[:, None] * np.log(np.maximum(1 - more - fewer, 0) + tiny)
    )
    return j[np.arange(len(j)), value.argmax(axis=1)]


def sketches(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH) -> DataFrame:
    """(doc_id, digest, n_shingles, set_key, sketch) of each row; key and sketch are null for empty sets, the digest is the text's."""

    def batch(texts):
        sizes, keys, marks = [], [], []
        for t in texts:
            own = shingle_set(t, width)
            sizes.append(len(own))
            keys.append(xxhash.xxh3_128_digest(own.tobytes()) if len(own) else None)
            marks.append(sketch(own).tobytes() if len(own) else None)
        return [sizes, keys, marks]

    source = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(F.col(text_col)).alias("digest"), F.col(text_col).cast("binary").alias("raw"))
    return arrow_map(source, batch, ["raw"], "n_shingles long, set_key binary, sketch binary", keep=["doc_id", "digest"])


def _likely_pairs(table, least: float, margin: float, wanted):
    """Yields (row, rows after it) of pairs whose sizes allow the threshold and whose registers make it likely.

    ``wanted(row)`` marks the rows after it that are still worth a comparison. Where two blocks meet, only pairs of the one and the other.
    """
    sizes, own = table.column("n").to_numpy(), table.column("own").to_numpy()
    registers = np.frombuffer(b"".join(table.column("sketch").to_pylist()), dtype=np.uint16).reshape(table.num_rows, -1)
    across = table.column("i")[0].as_py() != table.column("j")[0].as_py()
    for row in range(len(sizes) - 1):
        near = np.flatnonzero(wanted(row)) + row + 1
        if len(near):
            low, high = np.minimum(sizes[row], sizes[near]), np.maximum(sizes[row], sizes[near])
            near = near[(low >= least * high) & ((own[near] != own[row]) | (not across))]
        if len(near):
            others = registers[near]
            greater, less = (registers[row] > others).sum(axis=1), (registers[row] < others).sum(axis=1)
            rough = 1 - (greater + less) / REGISTERS >= least - margin - 0.05
            near, greater, less = near[rough], greater[rough], less[rough]
        if len(near):
            found = likeliest(greater, less, np.full(len(near), sizes[row], float), sizes[near].astype(float))
            near = near[found >= least - margin]
        if len(near):
            yield row, near


class _Promising:
    """Members of a group that have a likely partner in it. Two that are known to have one are not compared."""

    def __init__(self, least: float, margin: float):
        self.least, self.margin = least, margin

    def __call__(self, table) -> list:
        table = table.sort_by("cid")
        stay = np.zeros(table.num_rows, dtype=bool)
        if table.num_rows > 1:
            everyone = np.ones(table.num_rows, dtype=bool)
            for row, near in _likely_pairs(table, self.least, self.margin, lambda row: ~stay[row + 1 :] if stay[row] else everyone[row + 1 :]):
                stay[row] = True
                stay[near] = True
        return [table.column("leader").to_numpy()[stay], table.column("cid").to_numpy()[stay]]


class _Linked:
    """Links within a group, confirmed on full sets; of links that close a circle none is given.

    The least class comes first: whoever links to it is not compared with the others that do, nor are any two that are joined already.
    """

    def __init__(self, least: int, out_of: int, margin: float):
        self.least, self.out_of, self.margin = least, out_of, margin

    def __call__(self, table) -> list:
        table = table.sort_by("cid")
        cids, n = table.column("cid").to_numpy(), table.num_rows
        links: list[tuple[int, int]] = []
        if n > 1:
            sets = [np.frombuffer(x, dtype=np.uint64) for x in table.column("elements").to_pylist()]
            sizes = np.array([len(x) for x in sets])
            starts = np.cumsum(sizes) - sizes
            values, codes = np.unique(np.concatenate(sets), return_inverse=True)
            marked = np.zeros(len(values), dtype=bool)
            root = np.arange(n)
            for row, near in _likely_pairs(table, self.least / self.out_of, self.margin, lambda row: root[row + 1 :] != root[row]):
                own = codes[starts[row] : starts[row] + sizes[row]]
                marked[own] = True
                if sizes[near].sum() * 4 > len(codes):
                    common = np.add.reduceat(marked[codes], starts, dtype=np.int64)[near]
                else:
                    common = np.array([np.count_nonzero(marked[codes[starts[k] : starts[k] + sizes[k]]]) for k in near])
                marked[own] = False
                for k in near[self.out_of * common >= self.least * (sizes[row] + sizes[near] - common)]:
                    if root[k] != root[row]:
                        links.append((row, k))
                        root[root == root[k]] = root[row]
        return [[cids[a] for a, _ in links], [cids[b] for _, b in links]]


def _sets(groups: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(cid, elements) of the classes in ``groups``; one pass over the texts, of which only one a class stays."""
    needed = stored(groups.select("cid").distinct().join(classes.select("cid", "set_key", "low"), "cid"), name="needed")
    few = needed.count() <= SMALL
    ids = needed.select(F.col("low").alias("need_id")).distinct()
    ids = F.broadcast(ids) if few else ids
    wanted = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("raw")).join(ids, F.col("doc_id").eqNullSafe(F.col("need_id")), "left_semi")

    def sets_of(texts):
        sets = [shingle_set(t, width) for t in texts]
        return [[xxhash.xxh3_128_digest(s.tobytes()) for s in sets], [s.tobytes() for s in sets]]

    made = arrow_map(wanted, sets_of, ["raw"], "set_key binary, elements binary")
    keys = needed.select("cid", F.col("set_key").alias("key"))
    met = made.join(F.broadcast(keys) if few else keys, F.col("set_key") == F.col("key"))
    return stored(met.dropDuplicates(["cid"]).select(F.col("cid").alias("set_cid"), "elements"), name="sets")


def components_of(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, least: int = LEAST, out_of: int = OUT_OF, margin: float = MARGIN
) -> DataFrame:
    """(doc_id, digest, n_shingles, component, component_id) of each row; both are null for rows without words."""
    rows = stored(sketches(docs, id_col=id_col, text_col=text_col, width=width), name="sketches")
    classes = (
        rows.where("set_key is not null")
        .groupBy("set_key")
        .agg(F.min("doc_id").alias("low"), F.min("n_shingles").alias("n"), F.first("sketch").alias("sketch"))
        .withColumn("cid", F.monotonically_increasing_id())
    )
    classes = stored(classes, name="classes")
    bands = F.array(*[F.xxhash64(F.lit(j), F.substring("sketch", 2 * BAND * j + 1, 2 * BAND)) for j in range(REGISTERS // BAND)])
    members = classes.select("cid", F.explode(bands).alias("band"))
    shared = members.groupBy("band").agg(F.min("cid").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1")
    total = classes.count() * (REGISTERS // BAND)
    # Classes that share a band also share its leader; a leader's group is far smaller than its bands together.
    groups = stored(hub_join(members, shared, "band", times="n", total=total).select("leader", "cid").distinct(), name="groups")
    described = classes.select(F.col("cid").alias("class_cid"), "n", "sketch")
    known = groups.join(described, F.col("cid") == F.col("class_cid")).drop("class_cid")
    likely = stored(arrow_groups(in_blocks(known, BLOCK_ROWS, F.col("n"), BLOCK_ELEMENTS), ["leader", "i", "j"], _Promising(least / out_of, margin), "leader long, cid long").distinct(), name="likely")

    sets = _sets(likely, classes, docs, id_col, text_col, width)
    full = likely.join(described, F.col("cid") == F.col("class_cid")).drop("class_cid")
    full = in_blocks(full, BLOCK_ROWS, F.col("n"), BLOCK_ELEMENTS).join(sets, F.col("cid") == F.col("set_cid")).drop("set_cid")
    links = arrow_groups(full, ["leader", "i", "j"], _Linked(least, out_of, margin), "a long, b long")
    components = connected_components(links)

    belongs = classes.join(components.select(F.col("node").alias("cid"), "component"), "cid", "left").withColumn("component", F.coalesce("component", "cid"))
    smallest = belongs.groupBy("component").agg(F.min("low").alias("component_id"))
    by_key = belongs.join(smallest, "component").select(F.col("set_key").alias("key"), "component", "component_id")
    out = rows.select("doc_id", "digest", "n_shingles", "set_key").join(by_key, F.col("set_key") == F.col("key"), "left")
    return out.select("doc_id", "digest", "n_shingles", "component", "component_id")


def near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of each row; links are pairs with out_of * intersection >= least * union."""
    alone = F.col("component").isNull()
    return components_of(docs, **options).select(
        "doc_id",
        "n_shingles",
        F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"),
        F.when(alone, F.lit(True)).otherwise(F.col("doc_id").eqNullSafe(F.col("component_id"))).alias("kept"),
    )


def keep_one_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One document of each group, all columns unchanged: that of the smallest id, null last, and of the least text digest among equal ids.

    Rows without words are no one's duplicates. Of rows equal in id and text one stays.
    """
    found = components_of(docs, id_col=id_col, text_col=text_col, **options)
    first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "digest")).alias("first")
    kept = found.where("component is not null").groupBy("component").agg(first).select("first.doc_id", "first.digest")
    kept = kept.union(found.where("component is null").select("doc_id", "digest").distinct()).toDF("kept_doc_id", "kept_digest")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(id_col).alias("same_id"), F.xxhash64(F.col(text_col)).alias("digest"))
    stay = rows.join(kept, F.col("same_id").eqNullSafe(F.col("kept_doc_id")) & (F.col("digest") == F.col("kept_digest")), "left_semi")
    return stay.dropDuplicates(["same_id", "digest"]).select("row.*")


#: The same rows in DuckDB's SQL, for a table ``documents`` and the default options.
SQL = r"""
WITH RECURSIVE spoken AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 3), lambda i : array_to_string(w[i:i + 4], ' ')) END) AS shingle
  FROM spoken),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
shared AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM shingles a JOIN shingles b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id),
links AS (
  SELECT x, y FROM shared JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * common >= 75 * (p.n + q.n - common)),
reached AS (
  SELECT doc_id, doc_id AS other FROM documents
  UNION
  SELECT r.doc_id, l.y FROM reached r JOIN links l ON r.other = l.x),
lowest AS (SELECT doc_id, min(other) AS component_id FROM reached GROUP BY doc_id)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, component_id, d.doc_id = component_id AS kept
FROM documents d JOIN lowest USING (doc_id) LEFT JOIN sizes USING (doc_id)
"""
