"""Small settings of the registered queries and the SQL that several of them share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources import features, graphs

PARTS, WIDTH, HIDDEN, OUT = 4, 8, 4, 3
W1, W2 = features.generated_weights(1, WIDTH, HIDDEN), features.generated_weights(2, HIDDEN, OUT)


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.vertices(spark, sf_dir, "part", "p_partkey")


def inputs(spark: SparkSession, sf_dir: str, width: int = WIDTH) -> DataFrame:
    return features.generated(parts(spark, sf_dir), width)


EDGES = """SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst, 1.0::DOUBLE AS w
  FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey WHERE a.l_partkey <> b.l_partkey"""
LINES = """SELECT id, line FROM (SELECT id, line, count(*) OVER (PARTITION BY line) AS uses FROM
  (SELECT DISTINCT doc_id AS id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40) WHERE uses > 1"""
OVERLAP = f"SELECT DISTINCT a.id AS src, b.id AS dst, 1.0::DOUBLE AS w FROM ({LINES}) a JOIN ({LINES}) b ON a.line = b.line WHERE a.id <> b.id"
LINKS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages"


def generated(width: int, vertices: str = "SELECT p_partkey AS vid FROM part") -> str:
    return f"SELECT vid, fid::INT AS fid, (((7 * vid + 13 * fid) % 29 - 14) / 16.0)::DOUBLE AS val FROM ({vertices}), range({width}) r(fid)"


def weights(layer: int, rows: int, columns: int) -> str:
    return f"SELECT i::INT AS i, j::INT AS j, (((31 * i + 17 * j + 7 * {layer}) % 13 - 6) / 16.0)::DOUBLE AS w FROM range({rows}) a(i), range({columns}) b(j)"


def sparse(edges: str, dense: str, agg: str = "sum", *, back: bool = False) -> str:
    src, dst = ("dst", "src") if back else ("src", "dst")
    return f"SELECT e.{dst} AS vid, fid, {agg}(e.w * val) + 0.0 AS val FROM ({edges}) e JOIN ({dense}) x ON e.{src} = x.vid GROUP BY e.{dst}, fid"


def dense(left: str, right: str, *, transposed: bool = False) -> str:
    i, j = ("j", "i") if transposed else ("i", "j")
    return f"SELECT vid, {j} AS fid, sum(val * w) + 0.0 AS val FROM ({left}) x JOIN ({right}) m ON x.fid = m.{i} GROUP BY vid, {j}"


def relu(x: str) -> str:
    return f"SELECT vid, fid, greatest(val, 0.0) AS val FROM ({x})"


def gradient(left: str, right: str) -> str:
    return f"SELECT a.fid AS i, b.fid AS j, sum(a.val * b.val) + 0.0 AS val FROM ({left}) a JOIN ({right}) b ON a.vid = b.vid GROUP BY a.fid, b.fid"


def passes(widths: tuple[int, ...]) -> str:
    """A pass of any number of layers with the generated upstream gradient, as a chain of named tables: t, z, h, g, a, d, y by layer."""
    layers = len(widths) - 1
    named = [("e", EDGES), ("h0", generated(widths[0]))]
    for l in range(1, layers + 1):
        named += [(f"w{l}", weights(l, widths[l - 1], widths[l])), (f"t{l}", sparse("FROM e", f"FROM h{l - 1}")), (f"z{l}", dense(f"FROM t{l}", f"FROM w{l}"))]
        if l < layers:
            named.append((f"h{l}", relu(f"FROM z{l}")))
    named.append((f"g{layers}", generated(widths[-1])))
    for l in range(layers, 0, -1):
        named += [(f"a{l}", sparse("FROM e", f"FROM g{l}", back=True)), (f"y{l}", gradient(f"FROM t{l}", f"FROM g{l}"))]
        if l > 1:
            k = l - 1
            named += [
                (f"d{k}", dense(f"FROM a{l}", f"FROM w{l}", transposed=True)),
                (f"g{k}", f"SELECT d{k}.vid, d{k}.fid, CASE WHEN z{k}.val > 0 THEN d{k}.val ELSE 0.0 END + 0.0 AS val FROM d{k} JOIN z{k} USING (vid, fid)"),
            ]
    return "WITH " + ", ".join(f"{name} AS ({text})" for name, text in named) + "\n"


def gradients(layers: int) -> str:
    return " UNION ALL ".join(f"SELECT {l}::INT AS layer, i, j, val FROM y{l}" for l in range(1, layers + 1))


#: The pass of the registered two-layer queries.
PASS = passes((WIDTH, HIDDEN, OUT))
