"""Masks, batches, neighbourhoods, and training runs."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..operators import normalize, packed, sampling
from ..plans.orders import enumerate_orders
from ..session import settled
from ..sources import features, graphs
from ..sources.tables import table
from ..training import experiments, train
from . import query
from .common import EDGES, parts

HASH = "((({src}) * 1000003 + ({dst}) * 7919 + {seed} * 104729 + {epoch} * 1299709) % 2147483647) * 48271 % 2147483647"
SEED, BATCHES = 5, 4


def value(src="src", dst="dst", epoch=0) -> str:
    return HASH.format(src=src, dst=dst, seed=SEED, epoch=epoch)


DEALT = f"SELECT (({value('p_partkey', '0')}) % {BATCHES})::INT AS batch_id, p_partkey AS vid FROM part"


@query(f"SELECT * FROM ({EDGES}) WHERE ({value()}) % 1000 < 300")
def mask_probability(spark, sf_dir):
    return sampling.masked_edges(graphs.copurchase(spark, sf_dir), seed=SEED, probability=0.3)


@query(f"SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY {value(epoch=2)}, src) AS r FROM ({EDGES})) WHERE r <= 5")
def mask_fanout(spark, sf_dir):
    return sampling.masked_edges(graphs.copurchase(spark, sf_dir), seed=SEED, epoch=2, fanout=5)


@query(DEALT)
def sample_vertices(spark, sf_dir):
    return sampling.random_vertices(parts(spark, sf_dir), BATCHES, SEED)


@query(f"SELECT DISTINCT (({value()}) % {BATCHES})::INT AS batch_id, unnest([src, dst]) AS vid FROM ({EDGES})")
def sample_edges(spark, sf_dir):
    return sampling.random_edges(graphs.copurchase(spark, sf_dir), BATCHES, SEED)


@query(f"WITH b AS ({DEALT}), e AS ({EDGES}) SELECT x.batch_id, src, dst, w FROM e JOIN b x ON x.vid = src JOIN b y ON y.vid = dst AND x.batch_id = y.batch_id")
def induced_subgraphs(spark, sf_dir):
    return sampling.induced_batches(graphs.copurchase(spark, sf_dir), sampling.random_vertices(parts(spark, sf_dir), BATCHES, SEED))


@query(f"WITH b AS ({DEALT}), e AS ({EDGES}) SELECT src, dst, w FROM e WHERE src IN (SELECT vid FROM b WHERE batch_id = 1) AND dst IN (SELECT vid FROM b WHERE batch_id = 1)")
def join_semi_induced(spark, sf_dir):
    batch = sampling.random_vertices(parts(spark, sf_dir), BATCHES, SEED).where("batch_id = 1")
    return sampling.induced(graphs.copurchase(spark, sf_dir), batch)


def _spread(labels: str) -> str:
    return f"""SELECT dst AS vid, arg_min(cluster, (-n, cluster)) AS cluster FROM (SELECT a.dst, l.cluster, count(*) AS n FROM a JOIN ({labels}) l ON l.vid = a.src GROUP BY a.dst, l.cluster) GROUP BY dst"""


@query(f"WITH a AS (SELECT src, dst FROM ({EDGES}) UNION ALL SELECT p_partkey, p_partkey FROM part) {_spread(_spread('SELECT p_partkey AS vid, p_partkey AS cluster FROM part'))}")
def clusters(spark, sf_dir):
    return sampling.clusters(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir), 2)


@query(
    f"""WITH e AS ({EDGES}), s AS (SELECT p_partkey AS vid, 0::INT AS hop FROM part WHERE p_partkey % 500 = 0),
a AS (SELECT DISTINCT src AS vid FROM e JOIN s ON dst = vid), b AS (SELECT DISTINCT src AS vid FROM e JOIN a ON dst = vid),
u AS (SELECT * FROM s UNION ALL SELECT vid, 1 FROM a UNION ALL SELECT vid, 2 FROM b) SELECT vid, min(hop)::INT AS hop FROM u GROUP BY vid"""
)
def k_hop(spark, sf_dir):
    return sampling.k_hop(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir).where("vid % 500 = 0"), 2)


def _walk(at: str, step: int) -> str:
    return f"SELECT root, {step}::INT AS step, arg_min(dst, (h, dst)) AS vid FROM (SELECT root, dst, {value('root + src', 'dst', step)} AS h FROM {at} JOIN e ON src = vid) GROUP BY root"


@query(
    f"""WITH e AS ({EDGES}), w0 AS (SELECT p_partkey AS root, 0::INT AS step, p_partkey AS vid FROM part), w1 AS ({_walk('w0', 1)}), w2 AS ({_walk('w1', 2)}), w3 AS ({_walk('w2', 3)})
SELECT * FROM w0 UNION ALL SELECT * FROM w1 UNION ALL SELECT * FROM w2 UNION ALL SELECT * FROM w3"""
)
def random_walk(spark, sf_dir):
    return sampling.random_walks(graphs.copurchase(spark, sf_dir), parts(spark, sf_dir), 3, SEED)


LANGUAGES = ["de", "en", "es", "fr"]


def workload(spark, sf_dir, buckets: int = 64, *, tiles: bool = False, held: list | None = None):
    """(edges, or with ``tiles`` none, features, width, labels): documents that share lines, standardised 4-gram shares, language as class."""
    v = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("vid"), "lang").distinct().dropDuplicates(["vid"])
    labels = v.select("vid", (F.array_position(F.array(*map(F.lit, LANGUAGES)), F.col("lang")) - 1).cast("int").alias("y"), features.split_of(F.col("vid")).alias("split"))
    bands = features.standard_grams(table(spark, sf_dir, "documents"), buckets, held)
    return None if tiles else graphs.overlap(spark, sf_dir), bands, buckets, labels


def _normal(edges, bands):
    return normalize.normalize(normalize.add_loops(edges, bands.select("vid")))


@query()
def train_full(spark, sf_dir):
    """Metrics of full-batch epochs with one Pareto order."""
    edges, bands, width, labels = workload(spark, sf_dir)
    return train.fit_full(_normal(edges, bands), bands, width, labels, train.Config(order="DSDS", epochs=3, rate=0.1)).frame(spark, "full")


@query()
def auto_order(spark, sf_dir):
    """Metrics of epochs in which each Pareto order is tried first, then the fastest is kept."""
    _, bands, width, labels = workload(spark, sf_dir, tiles=True)
    bands = bands.persist()
    edges = packed.normalised(graphs.overlap_tiles(spark, sf_dir, train.Config.parts), bands.select("vid"))
    return train.fit_full(edges, bands, width, labels, train.Config(epochs=4, rate=0.1), watch=False).frame(spark, "auto")


def _subgraphs(kind: str):
    def run(spark, sf_dir):
        edges, bands, width, labels = workload(spark, sf_dir)
        batches = sampling.cluster_batches(edges, bands.select("vid"), 2, SEED)
        history = train.fit_subgraphs(edges, bands, width, labels, batches, train.Config(order="DSDS", epochs=1, rate=0.1), kind=kind)
        return history.frame(spark, kind)

    return run


query(name="train_subgraph")(_subgraphs("relayout"))
query(name="train_data_parallel")(_subgraphs("data_parallel"))


def _settled(edges: packed.Classed, held: list) -> packed.Classed:
    return replace(edges, tiles=settled(edges.tiles, held))


@query()
def accuracy_by_epoch(spark, sf_dir):
    """Accuracy against time: full batch, subgraphs one after another and subgraphs side by side, from the same first weights."""
    held: list = []
    edges = _settled(graphs.overlap_tiles(spark, sf_dir, train.Config.parts, held=held), held)
    _, bands, width, labels = workload(spark, sf_dir, tiles=True, held=held)
    bands = settled(bands, held)
    batches = sampling.random_vertices(bands.select("vid"), 2, SEED)
    return experiments.accuracy(spark, "overlap", edges, bands, width, labels, batches, train.Config(order="DSDS", epochs=2, rate=0.1), lambda e, b: packed.normalised(e, b.select("vid")))


@query()
def accuracy_labelled(spark, sf_dir):
    """The same on the overlap graph of documents with labels, whose quality is the class."""
    held: list = []
    own = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("vid"), F.col("quality").alias("y")).dropDuplicates(["vid"])
    labels = own.select("vid", F.col("y").cast("int").alias("y"), features.split_of(F.col("vid")).alias("split"))
    edges = _settled(graphs.overlap_tiles(spark, sf_dir, train.Config.parts, own.select(F.col("vid").alias("id")), held), held)
    _, bands, width, _ = workload(spark, sf_dir, tiles=True, held=held)
    bands = settled(bands.join(own.select("vid"), "vid", "left_semi").select("vid", "h"), held)
    batches = sampling.random_vertices(bands.select("vid"), 2, SEED)
    config = train.Config(order="DSDS", classes=2, epochs=1, rate=0.1)
    return experiments.accuracy(spark, "labelled_overlap", edges, bands, width, labels, batches, config, lambda e, b: packed.normalised(e, b.select("vid")))


@query()
def train_masked(spark, sf_dir):
    """Metrics of epochs in which each vertex keeps a few neighbours, drawn anew from a shared seed."""
    edges, bands, width, labels = workload(spark, sf_dir)
    mask = lambda e, epoch: sampling.masked_edges(e, seed=SEED, epoch=epoch, fanout=5)
    return train.fit_full(edges, bands, width, labels, train.Config(order="DSDS", epochs=2, rate=0.1), mask=mask).frame(spark, "masked")


@query()
def train_three_layers(spark, sf_dir):
    """Metrics of a net of three layers on row panels with two replicas."""
    edges, bands, width, labels = workload(spark, sf_dir)
    config = train.Config(order="DSDSDS", layers=3, epochs=2, rate=0.1, replicas=2)
    return train.fit_full(_normal(edges, bands), bands, width, labels, config).frame(spark, "three_layers")


@query()
def order_seconds(spark, sf_dir):
    """Seconds, bytes and moved elements of a pass of every two-layer order on the co-purchase graph."""
    rows = experiments.epochs(spark, "copurchase", graphs.copurchase(spark, sf_dir), parts(spark, sf_dir), (16, 8, 4), BATCHES, orders=enumerate_orders(2))
    return spark.createDataFrame(rows, experiments.RUN)


@query()
def scheme_seconds(spark, sf_dir):
    """The same of every scheme."""
    rows = experiments.epochs(spark, "copurchase", graphs.copurchase(spark, sf_dir), parts(spark, sf_dir), (16, 8, 4), BATCHES)
    return spark.createDataFrame(rows, experiments.RUN)
