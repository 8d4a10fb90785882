"""Cost model, Pareto orders, memory and replicas, published numbers and what follows from them."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import costs, memory, orders
from ..sources import graphs
from ..sources.tables import table
from ..training import measures
from . import query
from .common import parts

#: Given tables by groups: the group, the column whose values are one-hot features, the column whose values are the classes.
KINDS = {
    "lineitem": ("l_returnflag", "l_quantity", "l_linenumber"),
    "orders": ("o_orderpriority", "o_orderdate", "o_orderstatus"),
    "events": ("event_type", "user_id", "event_type"),
}


def _given_sql(hidden: tuple[int, ...], *tables: str) -> str:
    """(name, a, b, c): widths of each group, for each hidden width."""
    each = [f"SELECT {k} AS name, count(DISTINCT {f})::INT AS a, count(DISTINCT {c})::INT AS c FROM {t} WHERE {k} IS NOT NULL GROUP BY {k}" for t in tables for k, f, c in [KINDS[t]]]
    return f"SELECT name || ' ' || b AS name, a, b::INT AS b, c FROM ({' UNION ALL '.join(each)}), (VALUES {', '.join(f'({h})' for h in hidden)}) y(b)"


def _given(spark, sf_dir, hidden: tuple[int, ...], *names: str):
    """(name, f0, f1, f2) of the same: a table's widths are counted where its rows are."""
    each = []
    for t in names:
        k, f, c = KINDS[t]
        counted = table(spark, sf_dir, t).where(F.col(k).isNotNull()).groupBy(F.col(k).alias("k")).agg(F.countDistinct(f).cast("int").alias("f0"), F.countDistinct(c).cast("int").alias("f2"))
        each.append(counted)
    rows = each[0]
    for more in each[1:]:
        rows = rows.union(more)
    rows = rows.withColumn("f1", F.explode(F.array(*[F.lit(h) for h in hidden])))
    return rows.select(F.concat_ws(" ", "k", "f1").alias("name"), "f0", "f1", "f2")


def _widths(hidden: int) -> list[tuple]:
    return [(name, f, hidden, c) for name, (_, _, f, c, _) in costs.PUBLISHED.items()]


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else repr(x) for x in r) + ")" for r in rows)


def _costs_sql(rows: list[tuple] | str, where: str = "true") -> str:
    """The derived cost table, written out by number; an independent statement of the rules' results."""
    table = [
        ("a+4*b+2*c", "a+2*b+c"), ("a+2*b+4*c", "a+b+2*c"), ("4*b+2*c", "3*b+c"), ("4*b+4*c", "2*b+2*c"),
        ("2*a+2*b+2*c", "2*a+b+c"), ("2*a+4*c", "2*a+2*c"), ("a+2*b+2*c+2*m", "a+2*b+c+m"), ("a+2*b+4*c+2*m", "a+b+2*c+m"),
        ("a+4*b", "a+3*b"), ("a+2*b+2*c+2*n", "a+2*b+c+n"), ("4*b", "4*b"), ("4*b+2*c+2*n", "3*b+c+n"),
        ("2*a+4*b", "2*a+2*b"), ("2*a+2*b+2*c+2*n", "2*a+b+c+n"), ("a+4*b+2*m", "a+3*b+m"), ("a+4*b+2*c+2*m+2*n", "a+2*b+c+m+n"),
    ]
    each = " UNION ALL ".join(f"SELECT name, {i}::INT AS id, '{orders.order_of(i)}' AS ord, ({x})::BIGINT AS comm, ({y})::BIGINT AS sparse FROM w" for i, (x, y) in enumerate(table))
    return f"WITH v(name, a, b, c) AS ({rows if isinstance(rows, str) else 'VALUES ' + _values(rows)}), w AS (SELECT *, least(a, b) AS m, least(b, c) AS n FROM v), k AS ({each}) SELECT * FROM k WHERE {where}"


BETTER = "EXISTS (SELECT 1 FROM k o WHERE o.name = k.name AND o.comm <= k.comm AND o.sparse <= k.sparse AND (o.comm < k.comm OR o.sparse < k.sparse))"


def _frame(spark, rows):
    return costs.costs_df(spark, spark.createDataFrame(rows, "name string, f0 int, f1 int, f2 int"))


def _pareto(spark, sf_dir, *given):
    """Pareto orders of given tables' widths, which are counted once."""
    return orders.pareto(costs.costs_df(spark, _kept(spark, _given(spark, sf_dir, *given))), "name")


def _kept(spark, widths):
    """A few rows, one a group: both sides of an anti-join would count them again."""
    return spark.createDataFrame(widths.collect(), widths.schema)


@query(_costs_sql(_given_sql((128, 16), *KINDS)))
def order_costs(spark, sf_dir):
    return costs.costs_df(spark, _given(spark, sf_dir, (128, 16), *KINDS))


@query(_costs_sql(_given_sql((128, 16), *KINDS), f"NOT {BETTER}"))
def pareto_orders(spark, sf_dir):
    return _pareto(spark, sf_dir, (128, 16), *KINDS)


@query(_costs_sql(_given_sql((128,), "orders", "lineitem"), f"NOT {BETTER}"))
def pareto_published_widths(spark, sf_dir):
    """At the hidden width of the published table, for given tables; its own numbers are held in ``tests/test_plans.py``."""
    return _pareto(spark, sf_dir, (128,), "orders", "lineitem")


@query(_costs_sql(_given_sql((256,), "orders", "lineitem"), f"NOT {BETTER}"))
def pareto_wider(spark, sf_dir):
    return _pareto(spark, sf_dir, (256,), "orders", "lineitem")


@query(f"SELECT name, string_agg(id::VARCHAR, ' ' ORDER BY id) AS ids FROM ({_costs_sql(_given_sql((128,), *KINDS), f'NOT {BETTER}')}) GROUP BY name")
def pareto_ids(spark, sf_dir):
    """The numbers of each group's Pareto orders, in a row."""
    ids = F.transform(F.array_sort(F.collect_list("id")), lambda i: i.cast("string"))
    return _pareto(spark, sf_dir, (128,), *KINDS).groupBy("name").agg(F.concat_ws(" ", ids).alias("ids"))


def _replica_sql() -> str:
    n = "(SELECT count(*) FROM part)"
    return f"""SELECT id, ord, r::INT AS replicas, ((r - 1) * {n} * comm + (8 - r) * {n} * sparse)::DOUBLE / r AS moved
FROM ({_costs_sql([("parts", 32, 16, 6)])}), (VALUES (1), (2), (4), (8)) x(r)"""


@query(_replica_sql())
def order_costs_replicas(spark, sf_dir):
    n = parts(spark, sf_dir).count()
    rows = [
        (orders.order_id(o), o, r, c.moved(n, 8, r)) for o in orders.enumerate_orders(2) for c in [costs.order_cost(o, (32, 16, 6))] for r in (1, 2, 4, 8)
    ]
    return spark.createDataFrame(rows, "id int, ord string, replicas int, moved double")


THREE = "array_to_string(list_transform(range(5, -1, -1), lambda k : CASE WHEN (n >> k) & 1 = 1 THEN 'D' ELSE 'S' END), '')"


@query(f"SELECT name, n::INT AS number, {THREE} AS ord FROM ({_given_sql((128,), *KINDS)}), range(64) r(n)")
def orders_three_layers(spark, sf_dir):
    """All orders of three layers for each group of the given tables."""
    return orders.as_df(spark, 3).crossJoin(F.broadcast(_given(spark, sf_dir, (128,), *KINDS).select("name"))).select("name", "number", "ord")


@query(
    """SELECT p::INT AS workers, ((p - 1) * (SELECT count(*) FROM part) * (32 + 2 * 16 + 6))::DOUBLE AS broadcast, ((p - 1) * (SELECT count(*) FROM part) * 64)::DOUBLE / p AS relayout
FROM (VALUES (2), (4), (8), (16), (32), (64)) x(p)"""
)
def broadcast_volume_curve(spark, sf_dir):
    """Elements moved: linear in the workers for band broadcast, towards a constant for the relayout scheme (order DSDS)."""
    n, w = parts(spark, sf_dir).count(), (32, 16, 6)
    rows = [(p, float(costs.broadcast_volume(w, n, p)), costs.order_cost("DSDS", w).moved(n, p)) for p in (2, 4, 8, 16, 32, 64)]
    return spark.createDataFrame(rows, "workers int, broadcast double, relayout double")


MEMORY = _values([(name, v, e, f, c) for name, (v, e, f, c, _) in costs.PUBLISHED.items()])


BIPARTITE = """SELECT 'supplies' AS name, (SELECT count(*) FROM supplier) + (SELECT count(*) FROM part) AS v, (SELECT count(*) FROM (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem)) AS e
UNION ALL SELECT 'holds', (SELECT count(*) FROM orders) + (SELECT count(*) FROM part), (SELECT count(*) FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem))
UNION ALL SELECT 'places', (SELECT count(*) FROM customer) + (SELECT count(*) FROM orders), (SELECT count(*) FROM (SELECT DISTINCT o_custkey, o_orderkey FROM orders))"""


@query(f"SELECT name, r::INT AS replicas, (12::BIGINT * e * r + 4 * v::BIGINT * (64 + 128 + 10)) / 8.0::DOUBLE AS bytes FROM ({BIPARTITE}) t(name, v, e), (VALUES (1), (2), (4), (8)) x(r)")
def memory_model(spark, sf_dir):
    """Bytes a worker of eight for three two-sided graphs of the given tables, whose vertices and edges are counted."""
    rows = []
    for name, sides, edges, ends in (("supplies", ("supplier", "part"), "lineitem", ("l_suppkey", "l_partkey")), ("holds", ("orders", "part"), "lineitem", ("l_orderkey", "l_partkey")), ("places", ("customer", "orders"), "orders", ("o_custkey", "o_orderkey"))):
        v, e = sum(table(spark, sf_dir, s).count() for s in sides), table(spark, sf_dir, edges).select(*ends).distinct().count()
        rows += [(name, r, memory.worker_bytes(v, e, (64, 128, 10), 8, r)) for r in (1, 2, 4, 8)]
    return spark.createDataFrame(rows, "name string, replicas int, bytes double")


@query(
    f"""SELECT name, g::INT AS megabytes, coalesce(max(r), 1)::INT AS replicas FROM (VALUES {MEMORY}) t(name, v, e, f, c) CROSS JOIN (VALUES (250), (500), (1000)) y(g)
LEFT JOIN (VALUES (1), (2), (4), (8)) x(r) ON r <= (g * 1000000.0::DOUBLE - 4 * v::BIGINT * (f + 128 + c) / 8.0::DOUBLE) * 8 / (12.0::DOUBLE * e) GROUP BY name, g"""
)
def replica_choice(spark, sf_dir):
    rows = [(name, g, memory.max_replicas(v, e, (f, 128, c), 8, g * 1e6)) for name, (v, e, f, c, _) in costs.PUBLISHED.items() for g in (250, 500, 1000)]
    return spark.createDataFrame(rows, "name string, megabytes int, replicas int")


@query("SELECT l_linenumber AS line, round(exp(avg(ln(1 / (1 - l_discount)))), 9) AS first_geomean, round(exp(avg(ln(1 + l_tax))), 9) AS second_geomean FROM lineitem GROUP BY l_linenumber")
def published_speedup_geomean(spark, sf_dir):
    """Geometric means of two ratios, gross over net and taxed over untaxed, as the published speedups are averaged."""
    df = table(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("line"), (1 / (1 - F.col("l_discount"))).alias("first"), (1 + F.col("l_tax")).alias("second"))
    mean = lambda c: F.round(F.exp(F.avg(F.log(c))), 9).alias(f"{c}_geomean")
    return df.groupBy("line").agg(mean("first"), mean("second"))


@query(f"WITH t AS ({_costs_sql(_widths(128))}) SELECT name, round(7 * (a.f + 256 + a.c) / (7 * min(comm) / 8.0::DOUBLE), 9) AS ratio FROM t JOIN (VALUES {_values([(n, f, c) for n, (_, _, f, c, _) in costs.PUBLISHED.items()])}) a(name, f, c) USING (name) GROUP BY name, a.f, a.c")
def volume_ratio(spark, sf_dir):
    """Moved elements of band broadcast over those of the best order, eight workers, two layers, hidden width 128."""
    best = _frame(spark, _widths(128)).groupBy("name").agg(F.min("comm").alias("comm"))
    widths = spark.createDataFrame([(n, f + 256 + c) for n, (_, _, f, c, _) in costs.PUBLISHED.items()], "name string, columns int")
    return best.join(widths, "name").select("name", F.round(7 * F.col("columns") / (7 * F.col("comm") / 8.0), 9).alias("ratio"))


@query(f"WITH t AS ({_costs_sql(_given_sql((16,), 'lineitem', 'orders'))}), k AS (SELECT * FROM t) SELECT name, NOT {BETTER} AS is_pareto, min(comm) AS best, max(comm) AS worst FROM k GROUP BY ALL")
def agg_minmax_by_pareto(spark, sf_dir):
    rows = costs.costs_df(spark, _kept(spark, _given(spark, sf_dir, (16,), "lineitem", "orders")))
    best = orders.pareto(rows, "name").select(F.col("name").alias("best_name"), F.col("id").alias("best_id"))
    marked = rows.join(best, (F.col("name") == F.col("best_name")) & (F.col("id") == F.col("best_id")), "left").select("name", "comm", F.col("best_id").isNotNull().alias("is_pareto"))
    return marked.groupBy("name", "is_pareto").agg(F.min("comm").alias("best"), F.max("comm").alias("worst"))


@query(_costs_sql([("parts", 32, 16, 6)], f"NOT {BETTER}"))
def win_running_min_pareto(spark, sf_dir):
    """The same Pareto orders by a running minimum instead of an anti-join."""
    from pyspark.sql import Window

    least = _frame(spark, [("parts", 32, 16, 6)]).groupBy("name", "comm").agg(F.min("sparse").alias("least"))
    before = F.min("least").over(Window.partitionBy("name").orderBy("comm").rowsBetween(Window.unboundedPreceding, -1))
    front = least.withColumn("before", before).where("before is null or least < before").select(F.col("name").alias("n"), F.col("comm").alias("c"), "least")
    rows = _frame(spark, [("parts", 32, 16, 6)])
    return rows.join(front, (F.col("name") == F.col("n")) & (F.col("comm") == F.col("c")) & (F.col("sparse") == F.col("least"))).select(*rows.columns)


@query("SELECT round(exp(avg(ln(l_quantity))), 9) AS l_quantity_geomean, l_returnflag FROM lineitem GROUP BY l_returnflag")
def agg_geomean(spark, sf_dir):
    return measures.geometric_mean(table(spark, sf_dir, "lineitem"), "l_quantity", "l_returnflag").withColumn("l_quantity_geomean", F.round("l_quantity_geomean", 9))


@query("SELECT * FROM (VALUES ('relayout', 1::INT), ('grid', 1::INT), ('shuffle_join', 3::INT)) t(scheme, exchanges)")
def exchange_counts(spark, sf_dir):
    """Exchanges in the plans of one product for each scheme."""
    from ..operators import baselines, layout, products
    from ..session import training_conf
    from .common import PARTS, WIDTH, inputs

    with training_conf(spark):
        edges = graphs.copurchase(spark, sf_dir).persist()
        n, h = parts(spark, sf_dir).count(), inputs(spark, sf_dir)
        edges.count()
        cells = layout.panel_edges(edges, n, PARTS, 2).persist()
        cells.count()
        rows = [
            ("relayout", measures.exchanges(products.sparse_product(edges, layout.to_slices(h, WIDTH, PARTS)))),
            ("grid", measures.exchanges(products.sparse_product_grid(cells, layout.to_grid(h, WIDTH, PARTS, 2)))),
            ("shuffle_join", measures.exchanges(baselines.shuffle_join(edges, h, WIDTH))),
        ]
        edges.unpersist()
        cells.unpersist()
    return spark.createDataFrame(rows, "scheme string, exchanges int")
