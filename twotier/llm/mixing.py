"""Mixing sources to target weights by hash-threshold histograms, with DataFrame functions only.

Every row has a stable hash. The words of each source are summed by the leading bits of the hash; the running sum over
those buckets shows in which bucket a budget ends. Only that bucket is summed again, by the whole hash, to place the
threshold; then a filter on the hash takes the rows, with no sort of the rows. Thresholds are nested: a larger budget
of the same source keeps all that a smaller one takes. A target above the source's size first takes every row as often
as it fits, at most ``max_repeats`` times, and the rest by the threshold.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import HASH_BITS, Scratch, WORD, documents, durable, stable_hash

BUCKET_BITS = 12


def word_count(text) -> F.Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(rows: DataFrame, cycle: int = 3, max_repeats: int = 3) -> DataFrame:
    """Target of every source: ``source, source_size, target, repeats, rest``.

    Sources in code-point order, null last, weigh 1..``cycle``, repeating, and share the sum of all sizes. A target
    stops at ``max_repeats`` times its source's size and the excess is shared again by weight, which has one solution:
    each source gets the lesser of its cap and a common level times its weight.
    """
    total = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())  # a row for each source
    weighed = total.withColumn("w", ((F.row_number().over(order) - 1) % cycle + 1).cast("long")).withColumn("cap", F.col("source_size") * max_repeats)
    fill = Window.orderBy((F.col("cap") / F.col("w")), F.col("source").asc_nulls_last())
    up_to = fill.rowsBetween(Window.unboundedPreceding, -1)
    onward = fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    every = fill.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    big = "decimal(38,0)"
    steps = weighed.withColumn("left_over", F.sum("source_size").over(every) - F.coalesce(F.sum("cap").over(up_to), F.lit(0))).withColumn("w_left", F.sum("w").over(onward))
    steps = steps.withColumn("free", F.col("left_over").cast(big) * F.col("w") <= F.col("cap").cast(big) * F.col("w_left"))
    level = F.first(F.when(F.col("free"), F.struct("left_over", "w_left")), ignorenulls=True).over(every)
    steps = steps.withColumn("level", level)
    seen = F.first(F.when(F.col("free"), F.lit(True)), ignorenulls=True).over(fill.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    share = F.col("level.left_over").cast("double") * F.col("w") / F.col("level.w_left").cast("double")
    out = steps.withColumn("target", F.when(seen, share).otherwise(F.col("cap").cast("double")))
    repeats = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    out = out.withColumn("repeats", F.least(repeats, F.lit(max_repeats).cast("long")))
    return out.select("source", "source_size", "target", "repeats", (F.col("target") - F.col("repeats") * F.col("source_size")).alias("rest"))


def thresholds(rows: DataFrame, targets: DataFrame) -> DataFrame:
    """``targets`` with ``threshold``: rows of the source with a hash up to it sum to ``rest`` as nearly as whole hash values allow (-1: none)."""
    bucket = F.shiftrightunsigned("h", HASH_BITS - BUCKET_BITS)
    coarse = rows.groupBy("source", bucket.alias("bucket")).agg(F.sum("size").alias("words"))
    run = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    coarse = coarse.withColumn("upto", F.sum("words").over(run)).alias("c").join(targets.alias("t"), F.col("c.source").eqNullSafe(F.col("t.source")))
    edge = coarse.where("upto > rest and upto - words <= rest").select(F.col("t.source").alias("source"), F.col("bucket").alias("edge_bucket"), (F.col("upto") - F.col("words")).alias("below"), "rest")
    # Buckets of which the running sum does not move can also meet the condition; the first is the edge.
    edge = edge.groupBy("source").agg(F.min(F.struct("edge_bucket", "below", "rest")).alias("e")).select("source", "e.*")
    fine = rows.alias("r").join(edge.alias("e"), F.col("r.source").eqNullSafe(F.col("e.source")) & (bucket == F.col("edge_bucket")))
    fine = fine.groupBy(F.col("e.source").alias("source"), "edge_bucket", "below", "rest", F.col("r.h").alias("h")).agg(F.sum("size").alias("words"))
    inside = Window.partitionBy("source").orderBy("h").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    fine = fine.withColumn("upto", F.col("below") + F.sum("words").over(inside))
    near = F.col("upto") - F.col("words") / 2 <= F.col("rest")
    found = fine.groupBy("source", "edge_bucket").agg(F.max(F.when(near, F.col("h"))).alias("h"))
    found = found.select(F.col("source").alias("s"), F.coalesce("h", F.shiftleft(F.col("edge_bucket"), HASH_BITS - BUCKET_BITS) - 1).alias("threshold"))
    return targets.join(found, targets["source"].eqNullSafe(found["s"]), "left").drop("s").withColumn("threshold", F.coalesce("threshold", F.lit(-1)).cast("long"))


def mix(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """``rows`` (with ``source``, ``size``, ``h``) and the plan's ``source_size, target`` and ``copies``, how often the mix takes the row."""
    p = plan.withColumnRenamed("source", "_source")
    joined = rows.join(p, rows["source"].eqNullSafe(p["_source"]), "left")
    copies = F.coalesce(F.col("repeats"), F.lit(0)) + F.when(F.col("h") <= F.col("threshold"), 1).otherwise(0)
    return joined.withColumn("copies", copies.cast("long")).drop("_source", "repeats", "rest", "threshold")


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``doc_id, source, size, h`` of every row; a null text has size 0, a null source is a source of its own.

    Rows equal in id and text have equal hashes, so they are taken together: a source's sum is as near its target as
    such a group's size allows.
    """
    return docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), stable_hash(F.col(id_col), F.col(text_col)).alias("h"))


def mix_documents(docs: DataFrame) -> DataFrame:
    """Rows of ``docs`` as often as the mix takes them; rows that it leaves out are gone. Columns stay as they were."""
    with Scratch() as tmp:
        rows = tmp.durable(measured(docs), "mix-rows")
        plan = durable(thresholds(rows, source_targets(rows)), "mix-plan")
    whole = docs.select(F.col("source").alias("source"), F.lit(0).cast("long").alias("size"), stable_hash(F.col("doc_id"), F.col("text")).alias("h"), F.struct(*docs.columns).alias("row"))
    taken = mix(whole, plan).where("copies > 0")
    return taken.withColumn("copy", F.explode(F.expr("sequence(1L, copies)"))).select("row.*")


def op10_mix_sources(spark, sf_dir):
    rows = durable(measured(documents(spark, sf_dir)), "mix-rows")
    plan = durable(thresholds(rows, source_targets(rows)), "mix-plan")
    return mix(rows, plan).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies")


ORACLE_OP10 = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
             ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':' || coalesce(text, '')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS w, 3 * source_size AS cap FROM s),
f AS (SELECT *, (SELECT sum(source_size) FROM s) - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS left_over,
        sum(w) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w_left, row_number() OVER o AS k
      FROM w WINDOW o AS (ORDER BY cap / w, source NULLS LAST)),
l AS (SELECT left_over, w_left, k AS free_from FROM f WHERE left_over * w <= cap * w_left ORDER BY k LIMIT 1),
t AS (SELECT source, source_size, CASE WHEN k < free_from THEN CAST(cap AS DOUBLE) ELSE CAST(l.left_over AS DOUBLE) * w / CAST(l.w_left AS DOUBLE) END AS target FROM f, l),
r AS (SELECT *, CASE WHEN source_size > 0 THEN least(3, CAST(floor(target / source_size) AS BIGINT)) ELSE 0 END AS repeats FROM t),
g AS (SELECT source, h, sum(size) AS words FROM d GROUP BY source, h),
c AS (SELECT source, h, words, sum(words) OVER (PARTITION BY source ORDER BY h) AS upto FROM g),
x AS (SELECT c.source, max(h) AS threshold FROM c JOIN r ON c.source IS NOT DISTINCT FROM r.source
      WHERE upto - words / 2.0 <= target - repeats * source_size AND upto - words <= target - repeats * source_size
        AND target - repeats * source_size > 0 GROUP BY c.source)
SELECT d.doc_id, CAST(d.size AS BIGINT) AS size, r.source_size, r.target,
  CAST(d.size * (r.repeats + CASE WHEN d.h <= x.threshold THEN 1 ELSE 0 END) AS BIGINT) AS taken,
  CAST(r.repeats + CASE WHEN d.h <= x.threshold THEN 1 ELSE 0 END AS BIGINT) AS copies
FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source LEFT JOIN x ON d.source IS NOT DISTINCT FROM x.source
"""
