"""Times the headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS], then whole epochs of the schemes and of every order.

Prints one JSON line: ``queries`` in seconds; ``experiments`` with seconds, exchange bytes and ratios. Graphs, features and kept copies are made
before an epoch's clock starts. ``BENCH_EPOCHS=0`` leaves the epochs out.
"""

from __future__ import annotations

import json
import os
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = [
    "graph_copurchase",
    "features_4gram",
    "normalize_sym",
    "slices_from_bands",
    "bands_from_slices",
    "sparse_sum",
    "sparse_copartitioned",
    "sparse_grid_R2",
    "baseline_band_broadcast",
    "baseline_replicated_band",
    "baseline_halo_exchange",
    "baseline_shuffle_join",
    "dense_product",
    "layer_sparse_first",
    "layer_dense_first",
    "forward2_SD",
    "forward2_DS",
    "epoch_gradients_5",
    "epoch_gradients_10",
    "epoch_gradients_15",
    "pareto_orders",
    "mask_fanout",
    "induced_subgraphs",
]
#: Widths of the nets, features to classes, and the numbers of workers.
NETS = {(64, 16, 8): [2, 4, 8], (64, 16, 16, 8): [8]}


def experiments(spark) -> dict:
    """Schemes by workers and layers, and all orders, on the graph of users active together; schemes on the supplier-part graph."""
    from pyspark.sql import functions as F

    from relayout.plans.orders import enumerate_orders
    from relayout.sources import graphs
    from relayout.training import experiments as ex

    base = graphs.vertices(spark, SF_DIR, "part", "p_partkey").count()
    dense = lambda c: F.when(F.col(c) >= graphs.SUPPLIERS, F.col(c) - graphs.SUPPLIERS + base).otherwise(F.col(c)).alias(c)
    one = graphs.typed(spark, SF_DIR).where("rel = 'supplies'").select(dense("src"), dense("dst"), "w")
    supplies = one.union(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    both = spark.range(base + graphs.vertices(spark, SF_DIR, "supplier", "s_suppkey").count()).withColumnRenamed("id", "vid")
    coactive = graphs.coactive(spark, SF_DIR)
    users = coactive.select(F.col("src").alias("vid")).distinct()
    rows = []
    for widths, several in NETS.items():
        for workers in several:
            rows += ex.epochs(spark, "coactive", coactive, users, widths, workers)
    rows += ex.epochs(spark, "supplies", supplies, both, (64, 16, 8), 8)
    runs = spark.createDataFrame(rows, ex.RUN)
    every = spark.createDataFrame(ex.epochs(spark, "coactive", coactive, users, (64, 16, 8), 8, orders=enumerate_orders(2)), ex.RUN)
    classes = every.groupBy("is_pareto").agg(F.min("seconds").alias("best"), F.max("seconds").alias("worst"), F.min("exchange_bytes").alias("least_bytes"), F.max("exchange_bytes").alias("most_bytes"))
    plain = lambda df: [r.asDict() for r in df.collect()]
    return {
        "epochs": plain(runs.select("graph", "scheme", "ord", "workers", "layers", F.round("seconds", 3).alias("seconds"), "exchange_bytes", "moved")),
        "speedups": plain(ex.speedups(runs).withColumn("speedup", F.round("speedup", 3))),
        "ratios": plain(ex.ratios(runs).where("scheme <> 'relayout'").select("graph", "workers", "layers", "scheme", *[F.round(c, 3).alias(c) for c in ("epoch_ratio", "exchange_ratio")])),
        "orders": plain(every.select("ord", "is_pareto", F.round("seconds", 3).alias("seconds"), "exchange_bytes", "moved")),
        "order_classes": plain(classes),
    }


def main() -> None:
    from relayout import queries
    from relayout.session import local_session

    spark = local_session(CPUS, int(CPUS) if CPUS.isdigit() else 8)
    spark.sparkContext.setLogLevel("ERROR")
    known, seconds = queries.queries(), {}
    known["scan_projection_pushdown"](spark, SF_DIR).count()
    for name in HEADLINE:
        began = time.perf_counter()
        known[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    out = {"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rpartition("sf")[2]}
    if os.environ.get("BENCH_EPOCHS") != "0":
        out["experiments"] = experiments(spark)
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
