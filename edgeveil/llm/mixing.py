"""Mixing sources to target weights by systematic sampling.

Every source has a target number of words; each of its documents is expected in
target / size copies. Documents of a source stand in an order (by size, then by a
seeded hash), the expected copies are added up along that order, one random offset
per source shifts the sums, and a document is emitted once for every whole number
that its own step crosses. As neighbours have nearly equal sizes, the words taken
differ from the target by no more than about the largest document.

Order without one big window: documents are counted by (source, size) cell, cells
with very many rows are cut by hash range, and a row's place is the place of its
slice plus its row number inside the slice. Tables of cells are counts, not rows.

Defined results: null text has size 0; a null source is a source of its own, after
all others; documents of size 0 may be emitted but take no words; of rows that are
equal in id and size each is counted; an empty table gives an empty table. Other
columns pass through unread.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.llm.common import WORD, numbered, table, written

WEIGHTS, SHARE, MOST, SEED = (5, 2, 1), 1.5, 2, 7
#: Rows of one cell above which it is cut by hash range.
SLICE_ROWS = 10_000


def n_words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """sizes(source, source_size) -> (source, source_size, target); one row per source.

    Targets are weight x level, cut at most x size; level solves sum(targets) = share x all
    sizes. With sources in order of most x size / weight, the level that follows from cutting
    the first i sources rises up to the solution and falls after it, so it is the maximum.
    """
    by_name = Window.orderBy(F.col("source").isNull(), F.encode("source", "utf-8"))
    everything = Window.partitionBy()
    rank = F.row_number().over(by_name) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (rank % len(weights) + 1).cast("int"))
    t = sizes.withColumn("w", weight).withColumn("cap", F.col("source_size") * F.lit(float(most)))
    upto = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").isNull(), F.encode("source", "utf-8")).rowsBetween(Window.unboundedPreceding, -1)
    before_cap, before_w = (F.coalesce(F.sum(c).over(upto), F.lit(0.0)) for c in ("cap", "w"))
    t = t.withColumn("all_w", F.sum("w").over(everything)).withColumn("all_size", F.sum("source_size").over(everything))
    t = t.withColumn("lv", (F.col("all_size") * F.lit(float(share)) - before_cap) / (F.col("all_w") - before_w))
    t = t.withColumn("lv", F.max("lv").over(everything))
    return t.select("source", "source_size", F.least(F.col("cap"), F.col("w") * F.col("lv")).alias("target"))


def expected_copies(docs: DataFrame, weights=WEIGHTS, share=SHARE, most=MOST, seed: int = SEED, slice_rows: int = SLICE_ROWS) -> DataFrame:
    """One row per row of docs(doc_id, text, source): doc_id, source, size, source_size, target, rid, copies."""
    key = F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))).cast("binary"))
    name = F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("-"))
    sized = written(docs.select("doc_id", "source", n_words(F.col("text")).alias("size"), key.alias("key"), name.alias("sk"), F.monotonically_increasing_id().alias("rid")), "mix-sizes")
    plan = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, most)
    plan = plan.withColumn("sk", name).withColumn("u", F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|offset|"), F.col("sk")).cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32)))
    plan = plan.drop("source")

    cells = sized.groupBy("sk", "size").agg(F.count("*").alias("n"))
    hot = cells.where(F.col("n") > slice_rows).select("sk", "size", F.ceil(F.col("n") / slice_rows).alias("cuts"))
    head = F.conv(F.substring("key", 1, 8), 16, 10).cast("long")
    cut = F.floor(head * F.coalesce("cuts", F.lit(1)) / F.lit(1 << 32)).cast("long")
    rows = sized.join(hot, ["sk", "size"], "left").withColumn("cut", cut).drop("cuts")
    slices = rows.groupBy("sk", "size", "cut").agg(F.count("*").alias("n"))
    along = Window.partitionBy("sk").orderBy("size", "cut").rowsBetween(Window.unboundedPreceding, -1)
    slices = slices.select("sk", "size", "cut", F.coalesce(F.sum("n").over(along), F.lit(0)).alias("before")).join(plan, "sk")
    inside = F.row_number().over(Window.partitionBy("sk", "size", "cut").orderBy("key", "doc_id")) - 1
    rows = rows.withColumn("nth", inside).join(slices, ["sk", "size", "cut"])
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    nth = F.col("before") + F.col("nth")
    copies = F.floor((nth + 1) * rate + F.col("u")) - F.floor(nth * rate + F.col("u"))
    return rows.select("doc_id", "source", "size", "source_size", "target", "rid", F.least(copies, F.lit(int(most))).cast("long").alias("copies"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs, each as often as the mix takes it; columns as given.

    docs must be a plain read of a table: a row is known by its place in the read.
    """
    counts = written(expected_copies(docs, **options).where("copies > 0").select("rid", F.col("copies").cast("int").alias("n")), "mix-copies")
    # the counts are the side that is held by hash, 12 bytes a row, so that no text is sorted
    out = numbered(docs).join(counts.hint("shuffle_hash"), "rid")
    return out.select("rec", F.explode(F.sequence(F.lit(1), "n")).alias("i")).select("rec.*")


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = expected_copies(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


SQL = rf"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '{WORD}')) AS BIGINT) AS size,
         md5('{SEED}|' || coalesce(CAST(doc_id AS VARCHAR), '-')) AS k FROM documents),
src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, CAST([5, 2, 1][1 + (row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3] AS DOUBLE) AS w,
                  source_size * CAST(2 AS DOUBLE) AS cap FROM src),
lv AS (SELECT *, (sum(source_size) OVER () * CAST(1.5 AS DOUBLE) - coalesce(sum(cap) OVER o, 0)) / (sum(w) OVER () - coalesce(sum(w) OVER o, 0)) AS l
       FROM ranked WINDOW o AS (ORDER BY cap / w, source IS NULL, encode(source) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
goal AS (SELECT source, source_size, least(cap, w * max(l) OVER ()) AS target,
                CAST(('0x' || substr(md5('{SEED}|offset|' || coalesce('=' || source, '-')), 1, 8)) AS BIGINT) / CAST(4294967296 AS DOUBLE) AS u FROM lv),
placed AS (SELECT s.doc_id, s.size, g.source_size, g.target, g.u, row_number() OVER (PARTITION BY s.source ORDER BY s.size, s.k, s.doc_id) - 1 AS nth,
                  CASE WHEN g.source_size > 0 THEN g.target / g.source_size ELSE 0 END AS rate
           FROM sized s JOIN goal g ON s.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target,
       CAST(least(2, floor((nth + 1) * rate + u) - floor(nth * rate + u)) AS BIGINT) * size AS taken FROM placed
"""
