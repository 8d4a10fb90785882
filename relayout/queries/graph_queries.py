"""Graphs, features, normalised adjacencies."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import normalize
from ..sources import features, graphs
from ..sources.tables import table
from . import query
from .common import EDGES, LINES, LINKS, OVERLAP, parts

query(EDGES, "graph_copurchase")(graphs.copurchase)
query(OVERLAP, "graph_overlap")(graphs.overlap)
query(f"SELECT * FROM ({OVERLAP}) WHERE src > dst", "graph_citation")(graphs.citation)
query(f"SELECT * FROM ({OVERLAP}) WHERE src IN (SELECT doc_id FROM labels) AND dst IN (SELECT doc_id FROM labels)", "graph_labelled_overlap")(graphs.labelled_overlap)
query(
    f"""WITH links AS ({LINKS}), ids AS (SELECT target, row_number() OVER (ORDER BY target) - 1 + (SELECT max(page_id) + 1 FROM pages) AS dst FROM (SELECT DISTINCT target FROM links))
SELECT DISTINCT page_id AS src, dst, 1.0::DOUBLE AS w FROM links JOIN ids USING (target)""",
    "graph_web",
)(graphs.web)
query(f"WITH links AS ({LINKS}) SELECT DISTINCT a.page_id AS src, b.page_id AS dst, 1.0::DOUBLE AS w FROM links a JOIN links b USING (target) WHERE a.page_id <> b.page_id", "graph_copage")(graphs.copage)
query(
    """WITH s AS (SELECT DISTINCT user_id, event_type, epoch_us(ts) // 300000000 AS b FROM events)
SELECT DISTINCT x.user_id AS src, y.user_id AS dst, 1.0::DOUBLE AS w FROM s x JOIN s y USING (event_type, b) WHERE x.user_id <> y.user_id""",
    "graph_coactive",
)(graphs.coactive)
query(
    """WITH s AS (SELECT DISTINCT o_custkey AS id, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
SELECT DISTINCT x.id AS src, y.id AS dst, 1.0::DOUBLE AS w FROM s x JOIN s y USING (l_partkey) WHERE x.id <> y.id""",
    "graph_customers",
)(graphs.customers)
TYPED = f"""SELECT DISTINCT 'supplies' AS rel, l_suppkey + {graphs.SUPPLIERS} AS src, l_partkey AS dst, 1.0::DOUBLE AS w FROM lineitem
UNION ALL SELECT DISTINCT 'buys', o_custkey + {graphs.CUSTOMERS}, l_partkey, 1.0 FROM lineitem JOIN orders ON l_orderkey = o_orderkey
UNION ALL SELECT DISTINCT 'in', s_suppkey + {graphs.SUPPLIERS}, s_nationkey + {graphs.NATIONS}, 1.0 FROM supplier
UNION ALL SELECT DISTINCT 'in', c_custkey + {graphs.CUSTOMERS}, c_nationkey + {graphs.NATIONS}, 1.0 FROM customer"""
query(TYPED, "graph_typed")(graphs.typed)


@query(f"SELECT src, dst, w FROM ({TYPED}) WHERE rel = 'supplies'")
def graph_hetero_relation(spark, sf_dir):
    return graphs.typed(spark, sf_dir).where("rel = 'supplies'").select("src", "dst", "w")


@query(
    """SELECT src, dst, w FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) AS w,
  row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id) AS r
  FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10"""
)
def graph_knn(spark, sf_dir):
    return graphs.knn(spark, sf_dir).withColumn("w", F.round("w", 9))


@query(
    """WITH g AS (SELECT doc_id AS vid, unnest(list_transform(range(1, length(text) - 2), lambda p : substr(text, p, 4))) AS gram FROM documents WHERE length(text) >= 4),
b AS (SELECT vid, ((unicode(gram)::BIGINT * 29791 + unicode(substr(gram, 2)) * 961 + unicode(substr(gram, 3)) * 31 + unicode(substr(gram, 4))) % 256)::INT AS fid FROM g)
SELECT vid, fid, round(count(*) / sum(count(*)) OVER (PARTITION BY vid), 9) AS val FROM b GROUP BY vid, fid"""
)
def features_4gram(spark, sf_dir):
    return features.gram_frequencies(spark, sf_dir).select("vid", "fid", F.round("val", 9).alias("val"))


@query(
    """SELECT p_partkey AS vid, 0::INT AS fid, p_size / 64.0::DOUBLE AS val FROM part UNION ALL SELECT p_partkey, 1, floor(p_retailprice) / 1024.0::DOUBLE FROM part
UNION ALL SELECT p_partkey, 2 + regexp_extract(p_brand, '(\\d+)', 1)::INT % 30, 1.0 FROM part"""
)
def features_part(spark, sf_dir):
    return features.part_features(spark, sf_dir)


@query("SELECT p_partkey AS vid, CASE WHEN p_partkey * 48271 % 10 < 6 THEN 'train' WHEN p_partkey * 48271 % 10 < 8 THEN 'valid' ELSE 'test' END AS split FROM part")
def split_vertices(spark, sf_dir):
    return parts(spark, sf_dir).select("vid", features.split_of(F.col("vid")).alias("split"))


LOOPED = f"SELECT * FROM ({EDGES}) UNION ALL SELECT p_partkey, p_partkey, 1.0 FROM part"


@query(
    f"""WITH e AS ({LOOPED}), i AS (SELECT dst, sum(w) AS d FROM e GROUP BY dst), o AS (SELECT src, sum(w) AS d FROM e GROUP BY src)
SELECT e.src, e.dst, round(e.w / sqrt(i.d * o.d), 9) AS w FROM e JOIN i ON i.dst = e.dst JOIN o ON o.src = e.src"""
)
def normalize_sym(spark, sf_dir):
    out = normalize.normalize(normalize.add_loops(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir)))
    return out.withColumn("w", F.round("w", 9))


@query(f"WITH e AS ({LOOPED}) SELECT src, dst, round(w / sum(w) OVER (PARTITION BY dst), 9) AS w FROM e")
def normalize_mean(spark, sf_dir):
    out = normalize.normalize(normalize.add_loops(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir)), "mean")
    return out.withColumn("w", F.round("w", 9))


@query(
    f"""WITH e AS ({EDGES}), x AS (SELECT src, dst, CASE WHEN r > 0 THEN r ELSE 0.2 * r END AS s FROM
  (SELECT src, dst, ((7 * src) % 29 - 14) / 16.0::DOUBLE + ((7 * dst + 13) % 29 - 14) / 16.0::DOUBLE AS r FROM e)),
t AS (SELECT src, dst, exp(s - max(s) OVER (PARTITION BY dst)) AS v FROM x)
SELECT src, dst, round(v / sum(v) OVER (PARTITION BY dst), 9) AS w FROM t"""
)
def edge_attention(spark, sf_dir):
    scores = features.generated(parts(spark, sf_dir), 2)
    one, two = (scores.select("vid", F.get("h", F.lit(k)).alias("score")) for k in (0, 1))
    return normalize.attention(graphs.copurchase(spark, sf_dir), one, two).withColumn("w", F.round("w", 9))


@query(f"SELECT id AS vid, count(*) AS n_lines FROM ({LINES}) GROUP BY id")
def shared_lines(spark, sf_dir):
    return graphs.document_lines(spark, sf_dir).groupBy(F.col("id").alias("vid")).agg(F.count(F.lit(1)).alias("n_lines"))


@query("SELECT doc_id AS vid, quality AS y, CASE WHEN doc_id * 48271 % 10 < 6 THEN 'train' WHEN doc_id * 48271 % 10 < 8 THEN 'valid' ELSE 'test' END AS split FROM labels")
def vertex_labels(spark, sf_dir):
    return table(spark, sf_dir, "labels").select(F.col("doc_id").alias("vid"), F.col("quality").alias("y"), features.split_of(F.col("doc_id")).alias("split"))
