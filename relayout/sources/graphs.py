"""Graphs over the given tables: edges (src, dst, w), one row a pair."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import packed
from .tables import table

#: Ids of suppliers, customers and nations in the typed graph lie this far above those of parts.
SUPPLIERS, CUSTOMERS, NATIONS = 1 << 40, 2 << 40, 3 << 40
LINE_LENGTH = 40
#: About so many members of one key meet as many others in a task.
BLOCK = 256


def _weighted(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).distinct().withColumn("w", F.lit(1.0))


def sharing(members: DataFrame, *keys: str, ordered: bool = False) -> DataFrame:
    """Pairs of different ids that share a key, from (id, keys)."""
    members = members.distinct()
    other = members.withColumnRenamed("id", "dst")
    met = members.withColumnRenamed("id", "src").join(other, list(keys))
    pairs = _weighted(met.where("src > dst").select("src", "dst"))
    return pairs if ordered else mirrored(pairs)


def mirrored(pairs: DataFrame) -> DataFrame:
    """Both directions of distinct pairs that are there in one: only half of them are shuffled."""
    both = F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e")
    return pairs.select(both, "w").select("e.src", "e.dst", "w")


def sharing_in_blocks(members: DataFrame, *keys: str, size: int = BLOCK, ordered: bool = False) -> DataFrame:
    """As ``sharing``, from distinct (id, keys, n), n the members of the key: each two blocks of a key's members meet on their own."""
    blocks = F.ceil(F.col("n") / size).cast("int")
    block = F.pmod(F.xxhash64("id"), blocks).cast("int")
    each = F.explode(F.sequence(F.lit(0), blocks - 1))
    left = members.select(F.col("id").alias("src"), *keys, block.alias("i"), each.alias("j"))
    right = members.select(F.col("id").alias("dst"), *keys, each.alias("i"), block.alias("j"))
    pairs = _weighted(left.join(right, [*keys, "i", "j"]).where("src > dst").select("src", "dst"))
    return pairs if ordered else mirrored(pairs)


def sharing_few(members: DataFrame, key: str, *, size: int = 4 * BLOCK, ordered: bool = False) -> DataFrame:
    """As ``sharing``, from distinct (id, key, n), where an id has some thousands of keys at most: no pair is shuffled.

    Keys are numbered from the most frequent on. A pair is made where the first key is that both have, so it is made once: every row
    carries the keys of its id that come before its own. Blocks i <= j of a key's members meet once.
    """
    ranked = members.select("id", F.struct((-F.col("n")).alias("rank"), F.col(key).alias("key")).alias("at"), "n")
    own = ranked.join(numbered(ranked, "at"), "at").select("id", "number", "n")
    listed = own.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("number", "n"))).alias("keys"))
    row = listed.select("id", "keys", F.posexplode("keys").alias("at", "key")).select("id", "key.number", "key.n", F.slice(F.col("keys.number"), F.lit(1), F.col("at")).alias("before"))
    blocks = F.ceil(F.col("n") / size).cast("int")
    block = F.pmod(F.xxhash64("id"), F.greatest(blocks, F.lit(1))).cast("int")
    left = row.select(F.col("id").alias("a"), "number", F.col("before").alias("a_before"), block.alias("i"), F.explode(F.sequence(block, blocks - 1)).alias("j"))
    right = row.select(F.col("id").alias("b"), "number", F.col("before").alias("b_before"), F.explode(F.sequence(F.lit(0), block)).alias("i"), block.alias("j"))
    met = left.join(right.hint("merge"), ["number", "i", "j"]).where("a <> b and (i < j or a > b)")
    met = met.where((F.size("a_before") == 0) | (F.size("b_before") == 0) | ~F.arrays_overlap("a_before", "b_before"))
    pairs = met.select(F.greatest("a", "b").cast("long").alias("src"), F.least("a", "b").cast("long").alias("dst"), F.lit(1.0).alias("w"))
    return pairs if ordered else mirrored(pairs)


def sharing_alike(members: DataFrame, key: str, *, size: int = 4 * BLOCK, rows: int = 1 << 22) -> DataFrame:
    """As ``sharing``, from distinct (id, key, n), where many ids have the same keys: pairs are found between such classes of ids.

    Two classes that share a key are linked whole, so their members' pairs are made from two lists, block by block, each once, in tasks
    of about ``rows`` pairs, and none is shuffled. A list's pairs stand together in the order of the ids, which files keep in few bytes.
    """
    numbers = numbered(members, key)
    listed = members.join(numbers, key).groupBy("id").agg(F.array_sort(F.collect_list("number")).alias("keys"))
    some = listed.groupBy("keys").agg(F.array_sort(F.collect_list(F.col("id").cast("long"))).alias("ids")).select(F.element_at("ids", 1).alias("class"), "keys", "ids").persist()
    block = lambda i: F.slice("ids", i * size + 1, F.lit(size))
    blocks = some.select("class", F.explode(F.transform(F.sequence(F.lit(0), F.floor((F.size("ids") - 1) / size).cast("int")), block)).alias("ids"))
    heads = some.select(F.col("class").alias("id"), F.explode("keys").alias("number"))
    met = sharing_few(counted(heads, "number"), "number").select("src", "dst").union(some.select("class", "class")).persist()
    sizes = some.select("class", F.size("ids").cast("long").alias("n"))
    both = met.join(sizes.toDF("src", "n"), "src").join(sizes.toDF("dst", "m"), "dst")
    tasks = max(1, -(-(both.agg(F.sum(F.col("n") * F.col("m"))).first()[0] or 0) // rows))
    lists = met.join(blocks.toDF("src", "a"), "src").join(blocks.toDF("dst", "b"), "dst").repartition(tasks)
    pairs = lists.select(F.explode("a").alias("src"), "b").select("src", F.explode("b").alias("dst")).where("src <> dst")
    return pairs.withColumn("w", F.lit(1.0))


def counted(members: DataFrame, *keys: str) -> DataFrame:
    """Distinct (id, keys) with n, the members of the key."""
    sizes = members.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return members.join(sizes, list(keys))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts in one order."""
    return sharing(table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("id"), "l_orderkey"), "l_orderkey")


def copurchase_tiles(spark: SparkSession, sf_dir: str, parts: int) -> packed.Made:
    """The same as tiles, of which no pair is shuffled."""
    return packed.sharing(table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("id"), F.col("l_orderkey").alias("key")), parts)


def _used_lines(spark: SparkSession, sf_dir: str, held: list | None = None) -> DataFrame:
    """(line, id, n) of lines of some length in n documents, two or more.

    Lines whose hash occurs once go before texts are shuffled; the others are few, and are kept, compared as texts.
    """
    each = F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")
    lines = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), each).where(F.length("line") >= LINE_LENGTH).withColumn("hash", F.xxhash64("line"))
    often = lines.groupBy("hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("hash")
    some = lines.join(often, "hash", "left_semi").select("id", "line").distinct().persist()
    if held is not None:
        held.append(some)
    uses = some.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return some.join(uses, "line")


def document_lines(spark: SparkSession, sf_dir: str, held: list | None = None) -> DataFrame:
    """(id, line) of lines of some length in two documents or more: the overlap graph before its pairs are made."""
    return _used_lines(spark, sf_dir, held).select("line", "id")


def overlap(spark: SparkSession, sf_dir: str, *, ordered: bool = False) -> DataFrame:
    """Documents that share a line, however many documents have it; ``ordered``: once a pair, from the greater id."""
    return sharing_few(_used_lines(spark, sf_dir), "line", ordered=ordered)


def citation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The overlap graph from later to earlier documents: directed, without cycles."""
    return overlap(spark, sf_dir, ordered=True)


def labelled_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The overlap graph among documents with labels; lines of other documents go before pairs are made."""
    some = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id")).distinct()
    lines = document_lines(spark, sf_dir).join(some, "id", "left_semi")
    uses = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return sharing_in_blocks(lines.join(uses, "line"), "line")


def overlap_tiles(spark: SparkSession, sf_dir: str, parts: int, among: DataFrame | None = None, held: list | None = None) -> packed.Classed:
    """The overlap graph, or that among some documents (id), as tiles between classes; ``held`` gets the frames that are kept for it."""
    held = [] if held is None else held
    lines = line_digests(spark, sf_dir)
    if among is not None:
        lines = lines.join(among.distinct(), "id", "left_semi")
    groups = lines.repartition("digest").groupBy("digest").agg(F.collect_set("id").alias("ids")).where(F.size("ids") > 1).select("digest", F.xxhash64("digest").alias("key"), "ids").persist()
    held.append(groups)
    counts = groups.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("key").alias("keys")).first()
    if counts["n"] > counts["keys"]:  # two digests of one hash
        groups = groups.drop("key").join(numbered(groups, "digest", held=held).withColumnRenamed("number", "key"), "digest")
    return packed.classed(groups.select(F.explode("ids").alias("id"), "key", F.size("ids").alias("n")), parts, held)


def line_digests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, digest) of the documents' lines of some length: sixteen bytes of a SHA-256 stand for a text, so that no text is shuffled."""
    each = F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")
    lines = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), each).where(F.length("line") >= LINE_LENGTH)
    return lines.select("id", F.unhex(F.substring(F.sha2("line", 256), 1, 32)).alias("digest"))


def customers(spark: SparkSession, sf_dir: str, *, every: int = 1) -> DataFrame:
    """Customers who bought a common part; with ``every``, of parts whose number it divides, for timings."""
    bought = (
        table(spark, sf_dir, "lineitem")
        .where(F.col("l_partkey") % every == 0)
        .join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .select(F.col("o_custkey").alias("id"), "l_partkey")
        .distinct()
    )
    return sharing_in_blocks(counted(bought, "l_partkey"), "l_partkey")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, target) of all hyperlinks."""
    links = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1))
    return table(spark, sf_dir, "pages").select("page_id", links.alias("target")).distinct()


def numbered(rows: DataFrame, column: str, first: int = 0, *, held: list | None = None) -> DataFrame:
    """(column, number): distinct values numbered from ``first`` in their order.

    The values are dealt by range; a window numbers each range on its own, and the few counts of the ranges make the offsets.
    """
    spread = rows.select(column).distinct().repartitionByRange(column).withColumn("part", F.spark_partition_id()).persist()
    if held is not None:
        held.append(spread)
    counts = sorted((r["part"], r["n"]) for r in spread.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect())
    before, offsets = first, []
    for part, n in counts:
        offsets.append((part, before))
        before += n
    start = F.create_map(*[F.lit(x) for pair in offsets for x in pair])[F.col("part")] if offsets else F.lit(first)
    inside = F.row_number().over(Window.partitionBy("part").orderBy(column)) - 1
    return spread.select(column, (start + inside).cast("long").alias("number"))


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages to hyperlink targets; targets are numbered after the pages in string order."""
    links = page_links(spark, sf_dir)
    first = (table(spark, sf_dir, "pages").agg(F.max("page_id")).first()[0] or 0) + 1
    ids = numbered(links, "target", first).withColumnRenamed("number", "dst")
    return _weighted(links.join(ids, "target").select(F.col("page_id").alias("src"), "dst"))


def copage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages that share a target; most pages have all their targets in common with others."""
    return sharing_alike(counted(page_links(spark, sf_dir).select(F.col("page_id").alias("id"), "target"), "target"), "target")


def coactive(spark: SparkSession, sf_dir: str, *, minutes: int = 5) -> DataFrame:
    """Users with an event of one type in one tumbling window."""
    bucket = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (minutes * 60_000_000))
    seen = table(spark, sf_dir, "events").select(F.col("user_id").alias("id"), "event_type", bucket.alias("bucket")).distinct()
    return sharing_in_blocks(counted(seen, "event_type", "bucket"), "event_type", "bucket")


def typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rel, src, dst, w): suppliers of parts, customers of parts, nations of suppliers and customers."""
    items, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    of = lambda rel, df: df.select(F.lit(rel).alias("rel"), *(F.col(c).cast("long").alias(c) for c in ("src", "dst"))).distinct()
    supplies = of("supplies", items.select((F.col("l_suppkey") + SUPPLIERS).alias("src"), F.col("l_partkey").alias("dst")))
    buys = of("buys", items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select((F.col("o_custkey") + CUSTOMERS).alias("src"), F.col("l_partkey").alias("dst")))
    at = lambda t, key, nation, base: table(spark, sf_dir, t).select((F.col(key) + base).alias("src"), (F.col(nation) + NATIONS).alias("dst"))
    lives = of("in", at("supplier", "s_suppkey", "s_nationkey", SUPPLIERS).union(at("customer", "c_custkey", "c_nationkey", CUSTOMERS)))
    return supplies.union(buys).union(lives).withColumn("w", F.lit(1.0))


def knn(spark: SparkSession, sf_dir: str, *, k: int = 10) -> DataFrame:
    """The k most similar vectors of each, by cosine, ties by id; w is the cosine. Blocks of vectors meet in one task each."""
    return nearest(table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("vid"), F.col("embedding").cast("array<double>").alias("h")), k)


#: Vectors of a block, and of the chunk of a block that is multiplied at a time.
KNN_ROWS, KNN_CHUNK = 4096, 512


def nearest(vectors: DataFrame, k: int, *, rows: int = KNN_ROWS) -> DataFrame:
    """(src, dst, w) of the k nearest by cosine: each two blocks of about ``rows`` vectors give their k best, the best of those stay."""
    import numpy as np
    import pandas as pd

    blocks = max(1, -(-vectors.count() // rows))

    def unit(x):
        a = np.stack(x)
        return a / np.linalg.norm(a, axis=1)[:, None]

    def meet(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"src": [], "dst": [], "w": []})
        right = right.sort_values("vid")
        a, b, ids, own = unit(left["h"]), unit(right["h"]), right["vid"].to_numpy(), left["vid"].to_numpy()
        found = []
        for start in range(0, len(a), KNN_CHUNK):
            score = a[start : start + KNN_CHUNK] @ b.T
            score[own[start : start + KNN_CHUNK, None] == ids] = -np.inf
            least = np.partition(score, max(0, score.shape[1] - k), axis=1)[:, max(0, score.shape[1] - k), None]
            row, at = np.nonzero((score >= least) & np.isfinite(score))  # ties at the k-th place too
            found.append(pd.DataFrame({"src": own[start + row], "dst": ids[at], "w": score[row, at]}))
        return pd.concat(found)

    from ..session import ship

    ship(vectors.sparkSession)
    block = F.pmod(F.xxhash64("vid"), F.lit(blocks)).cast("int")
    each = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = vectors.withColumn("i", block).withColumn("j", each)
    right = vectors.withColumn("j", block).withColumn("i", each)
    met = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(meet, "src long, dst long, w double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("w"), "dst"))
    return met.withColumn("rank", rank).where(F.col("rank") <= k).select("src", "dst", "w")


def vertices(spark: SparkSession, sf_dir: str, name: str, key: str) -> DataFrame:
    return table(spark, sf_dir, name).select(F.col(key).cast("long").alias("vid"))
