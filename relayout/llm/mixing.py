"""Mixing sources to target weights by capped water-filling, with seeded whole and fractional repetitions.

Each source has a weight; together the sources are to give ``share`` times all words. A source that would repeat more than
``max_epochs`` times is clamped there, and what it leaves goes to the others by weight until none is above. The level of that
fixed point is found in closed form: sources in the order of cap over weight fill up one after the other.

A source's target is so many whole repetitions and a rest. The rest is taken by a seeded order of the documents (a digest of
seed and id): those of the bins below the one in which the rest ends are taken once more, inside that bin the documents are
taken in order, and the last one gives the words that are still missing. DataFrame functions only. What is shuffled is one row a
source and bin, and the rows of the last bin; documents themselves are never shuffled, whatever their source's share.

Defined results: a null text has size 0; a null source is a source of its own, last in order; sources without words have target
0; rows that agree in id, source and size are treated alike and share what the last of them gives; an empty table gives an
empty result. Only the id, the source and the text are read; a rerun gives the same rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stored

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (3, 1, 2)
BIN_BITS = 14
#: Rows up to which a table counts as small enough to be sent to every executor.
SMALL = 1_000_000


def place(doc_id: Column, seed: int) -> Column:
    """Seeded place of a document in [0, 2**32)."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null"))))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def water_filling(sizes: DataFrame, *, share: float, max_epochs: float, weights: tuple = WEIGHTS) -> DataFrame:
    """(source, source_size, target, whole, rest) from (source, source_size); one row a source, so the windows are small."""
    everything = Window.partitionBy()
    turn = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*map(F.lit, weights)), (turn % len(weights) + 1).cast("int"))
    cap = F.lit(float(max_epochs)) * F.col("source_size")
    by_level = Window.orderBy(F.col("cap") / F.col("weight"), "turn")
    before, onward = by_level.rowsBetween(Window.unboundedPreceding, -1), by_level.rowsBetween(0, Window.unboundedFollowing)
    goal = F.lit(float(share)) * F.sum("source_size").over(everything)
    full = F.col("cap") / F.col("weight") <= (F.col("goal") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(onward)
    level = (F.col("goal") - F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0.0)).over(everything)) / F.sum(
        F.when(~F.col("full"), F.col("weight")).otherwise(0)
    ).over(everything)
    filled = (
        sizes.withColumns({"turn": turn, "weight": weight, "cap": cap})
        .withColumn("goal", goal)
        .withColumn("full", full)
        .withColumn("target", F.when(F.col("full"), F.col("cap")).otherwise(level * F.col("weight")))
    )
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    rest = (F.floor(F.col("target") + 0.5) - F.col("whole") * F.col("source_size")).cast("long")
    return filled.withColumn("whole", whole).withColumn("rest", F.greatest(rest, F.lit(0).cast("long"))).select("source", "source_size", "target", "whole", "rest")


def _small(df: DataFrame) -> DataFrame:
    """A stored table is broadcast if its counted rows allow it; else the join shuffles."""
    return F.broadcast(df) if df.count() <= SMALL else df


def takes(
    docs: DataFrame,
    *,
    share: float = 1.5,
    max_epochs: float = 2,
    weights: tuple = WEIGHTS,
    seed: int = 7,
    id_col: str = "doc_id",
    source_col: str = "source",
    text_col: str = "text",
    keep: list[str] = (),
) -> DataFrame:
    """``docs`` rows as (doc_id, source, size, source_size, target, whole, extra, copies) and the ``keep`` columns as a struct.

    ``extra``: words that are taken beyond ``whole`` repetitions; ``copies``: whole documents to write, where the one that gives
    part of its words counts as a copy if it gives half.
    """
    rows = docs.select(
        F.col(id_col).alias("doc_id"),
        F.col(source_col).alias("source"),
        F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
        place(F.col(id_col), seed).alias("place"),
        *([F.struct(*keep).alias("row")] if keep else []),
    ).withColumn("bin", F.shiftright("place", 32 - BIN_BITS).cast("int"))
    bins = stored(rows.groupBy("source", "bin").agg(F.sum("size").alias("words")), name="bins")
    goals = water_filling(bins.groupBy("source").agg(F.sum("words").alias("source_size")), share=share, max_epochs=max_epochs, weights=weights)
    up_to = F.sum("words").over(Window.partitionBy("source").orderBy("bin"))
    last = (
        bins.withColumn("below", up_to - F.col("words"))
        .join(_renamed(goals), F.col("source").eqNullSafe(F.col("g_source")))
        .where((F.col("below") <= F.col("rest")) & (F.col("below") + F.col("words") > F.col("rest")))
        .groupBy("source")
        .agg(F.min("bin").alias("last_bin"), F.min("below").alias("below"))
    )
    plan = stored(
        _renamed(goals)
        .join(last, F.col("g_source").eqNullSafe(F.col("source")), "left")
        .select("g_source", "source_size", "target", "whole", "rest", "last_bin", F.coalesce("below", F.lit(0)).alias("below")),
        name="plan",
    )
    plan = _small(plan)
    joined = rows.join(plan, F.col("source").eqNullSafe(F.col("g_source")))
    ordered = Window.partitionBy("source").orderBy("place", "doc_id", "size")
    edge = (
        joined.where(F.col("bin") == F.col("last_bin"))
        .groupBy("source", "place", "doc_id", "size")
        .agg(F.count(F.lit(1)).alias("n"), F.first("rest").alias("rest"), F.first("below").alias("below"))
        .withColumn("left", F.col("rest") - F.col("below") - (F.sum(F.col("n") * F.col("size")).over(ordered) - F.col("n") * F.col("size")))
        .select(
            F.col("source").alias("e_source"),
            F.col("doc_id").alias("e_id"),
            F.col("size").alias("e_size"),
            F.greatest(F.lit(0), F.least(F.col("size"), F.floor(F.col("left") / F.col("n")))).cast("long").alias("edge_words"),
        )
    )
    edge = _small(stored(edge, name="edge"))
    out = joined.join(
        edge,
        F.col("source").eqNullSafe(F.col("e_source")) & F.col("doc_id").eqNullSafe(F.col("e_id")) & (F.col("size") == F.col("e_size")) & (F.col("bin") == F.col("last_bin")),
        "left",
    )
    extra = F.when(F.col("bin") < F.col("last_bin"), F.col("size")).otherwise(F.coalesce("edge_words", F.lit(0)))
    more = (F.col("bin") < F.coalesce("last_bin", F.lit(0))) | ((F.col("extra") > 0) & (2 * F.col("extra") >= F.col("size")))
    return (
        out.withColumn("extra", extra.cast("long"))
        .withColumn("copies", (F.col("whole") + more.cast("int")).cast("int"))
        .select("doc_id", "source", "size", "source_size", "target", "whole", "extra", "copies", *(["row"] if keep else []))
    )


def _renamed(goals: DataFrame) -> DataFrame:
    return goals.withColumnRenamed("source", "g_source")


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed documents: each row as often as its source's target asks for; the columns of ``docs``."""
    taken = takes(docs, keep=[F.col(f"`{c}`") for c in docs.columns], **options)
    copy = F.explode(F.expr("sequence(1, copies)"))
    return taken.where("copies > 0").select("row", copy.alias("copy")).select("row.*")


def mix_report(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of each row."""
    taken = F.col("whole") * F.col("size") + F.col("extra")
    return takes(docs, **options).select("doc_id", "size", "source_size", "target", taken.alias("taken"))


#: The same rows in DuckDB's SQL, for a table ``documents`` and the default options.
SQL = rf"""
WITH rows AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD}')), 0)::BIGINT AS size,
         ('0x' || substr(md5('7:' || coalesce(doc_id::VARCHAR, 'null')), 1, 8))::BIGINT AS place
  FROM documents),
sizes AS (SELECT source, sum(size)::BIGINT AS source_size FROM rows GROUP BY source),
weighed AS (
  SELECT *, [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight,
         row_number() OVER (ORDER BY source NULLS LAST) AS turn, 2.0::DOUBLE * source_size AS cap,
         1.5::DOUBLE * sum(source_size) OVER () AS goal
  FROM sizes),
levels AS (
  SELECT *, cap / weight <= (goal - coalesce(sum(cap) OVER (ORDER BY cap / weight, turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
                          / sum(weight) OVER (ORDER BY cap / weight, turn ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS is_full
  FROM weighed),
goals AS (
  SELECT source, source_size, CASE WHEN is_full THEN cap ELSE weight * ((goal - sum(CASE WHEN is_full THEN cap ELSE 0 END) OVER ())
                          / sum(CASE WHEN is_full THEN 0 ELSE weight END) OVER ()) END AS target
  FROM levels),
plans AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END::BIGINT AS whole,
         greatest(0, floor(target + 0.5)::BIGINT - CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END::BIGINT * source_size) AS rest
  FROM goals),
alike AS (SELECT source, place, doc_id, size, count(*) AS n FROM rows GROUP BY ALL),
ordered AS (
  SELECT *, coalesce(sum(n * size) OVER (PARTITION BY source ORDER BY place, doc_id NULLS FIRST, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
  FROM alike)
SELECT r.doc_id, r.size, p.source_size, p.target::DOUBLE AS target,
       (p.whole * r.size + greatest(0, least(r.size, floor((p.rest - o.before) / o.n))))::BIGINT AS taken
FROM rows r
JOIN plans p ON r.source IS NOT DISTINCT FROM p.source
JOIN ordered o ON r.source IS NOT DISTINCT FROM o.source AND r.place = o.place AND r.doc_id IS NOT DISTINCT FROM o.doc_id AND r.size = o.size
"""
