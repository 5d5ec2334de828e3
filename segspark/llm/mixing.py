"""Op 5. Mixing sources to target weights along a time-varying curriculum, in DataFrame functions only.

Targets are a water level: a source gets weight times level words, but no more than `max_passes` times what it has;
the level is the greatest, over the sources in order of cap per weight, of (words left) / (weights left). This equals
resharing the excess until none is above its cap.

A source's documents, in an order given by md5 of their ids and sizes, form a stream that is read again from its start when it
ends. A document takes the words of its stretch of that stream that lie before the target; the one at the end is cut,
so that a source's words equal its rounded target. The running sum is two-level: buckets of each source are
summed, then documents inside a bucket, so a source with a third of all rows is spread over 4,096 groups, or 16 and 256 times as many
where there are more rows (ROWS).

The curriculum gives each source a weight that changes linearly with training time from 0 to 1. Its integral is the
cumulative demand; a document's training position is the time at which demand reaches its stretch. `ordered` deals
documents out by range of position and sorts them.

Null text: size 0, nothing taken. Null source: a source of its own, after all others. Repeated rows: each is a
document. All sizes zero, or an empty table: targets 0. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch, load, size_rows

#: Fixed values of the contract: weights in turn, share of all words, most passes over a document.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
PASSES = 2
#: Rows that a bucket of one source is meant to hold at most, and most digits of the hash that name a bucket.
ROWS = 50_000
MOST = 5
#: Curriculum by weight class: weight at the start and at the end of training.
SCHEDULES = ((1.5, 0.5), (1.0, 1.0), (0.5, 1.5))


def targets(sizes: DataFrame, weights=WEIGHTS, share=SHARE, passes=PASSES, schedules=SCHEDULES) -> DataFrame:
    """sizes (src, source, size), summed: one row for each source: source_size, target and the schedule's two ends. The windows are over sources, not documents."""
    total = sizes.groupBy("src").agg(F.sum("size").alias("source_size"), F.first("source").alias("__source"))
    nth = F.row_number().over(Window.orderBy(F.col("__source").asc_nulls_last())) - 1

    def turn(values) -> Column:
        return F.element_at(F.array([F.lit(v) for v in values]), (F.col("nth") % len(values) + 1).cast("int"))

    ranked = total.withColumn("nth", nth).withColumn("w", turn([float(w) for w in weights]))
    ranked = ranked.withColumn("s0", turn([a for a, _ in schedules])).withColumn("s1", turn([b for _, b in schedules]))
    ranked = ranked.withColumn("cap", F.col("source_size") * F.lit(float(passes)))
    by_cap = Window.orderBy(F.col("cap") / F.col("w"), "nth")
    everything = Window.partitionBy()
    left = F.sum("source_size").over(everything) * F.lit(share) - F.coalesce(F.sum("cap").over(by_cap.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    level = ranked.withColumn("lev", left / F.sum("w").over(by_cap.rowsBetween(0, Window.unboundedFollowing)))
    return level.withColumn("target", F.least(F.col("cap"), F.col("w") * F.max("lev").over(everything))).select("src", "source_size", "target", "s0", "s1")


def taken(pass_no: int) -> Column:
    """Words of one pass over the document that lie before the rounded target."""
    ahead = F.floor(F.col("target") + 0.5) - F.lit(pass_no) * F.col("source_size") - F.col("start")
    return F.greatest(F.lit(0), F.least(F.col("size"), ahead)).cast("long")


def position(words_before: Column) -> Column:
    """Inverse of the integrated schedule: the time at which the source's demand reaches words_before."""
    s0, s1 = F.col("s0"), F.col("s1")
    f = (words_before / F.col("target")) * (s0 + s1)
    return f / (s0 + F.sqrt(s0 * s0 + (s1 - s0) * f))


def mix(docs: DataFrame, carry: bool = False, **settings) -> DataFrame:
    """doc_id, source, with carry also the whole row as `doc`, with size, source_size, target, taken, passes and position of the first use."""
    doc = [F.struct(*docs.columns).alias("doc")] if carry else []
    src = F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit(""))
    key = F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit("|"), F.col("size")).cast("binary"))
    rows = size_rows(docs.select("doc_id", "source", "text", *doc)).drop("text")
    total = docs.count()
    digits = next((d for d in range(3, MOST) if 16**d * ROWS >= total), MOST)
    rows = rows.withColumn("src", src).withColumn("key", key).withColumn("bucket", F.substring("key", 1, digits))
    sums = rows.groupBy("src", "bucket").agg(F.sum("size").alias("size"), F.first("source").alias("source"))
    sums = Scratch(docs.sparkSession).cut(sums, "sums")  # at most 16^MOST rows a source
    before = Window.partitionBy("src").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("src", "bucket", F.coalesce(F.sum("size").over(before), F.lit(0)).alias("__offset"))
    # merged, not broadcast: the documents are already dealt and sorted by these keys
    plan = offsets.join(targets(sums, **settings).hint("merge"), "src").hint("merge")
    inside = Window.partitionBy("src", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__inside", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(plan, ["src", "bucket"])
    rows = rows.withColumn("start", F.col("__offset") + F.col("__inside"))
    passes = range(settings.get("passes", PASSES))
    parts = [taken(p) for p in passes]
    rows = rows.withColumn("taken", sum(parts[1:], parts[0])).withColumn("passes", sum([(p > 0).cast("int") for p in parts[1:]], (parts[0] > 0).cast("int")))
    rows = rows.withColumn("position", F.when(F.col("taken") > 0, position(F.col("start"))))
    return rows.select("doc_id", "source", "size", "source_size", "target", "start", "s0", "s1", "taken", "passes", "position", *(["doc"] if carry else []))


def ordered(mixed: DataFrame, partitions: int | None = None, unused: bool = False) -> DataFrame:
    """One row for each use of a document, range-sorted by training position; with unused also the documents that the mix leaves out, first, with a null position and pass_no."""
    each = F.when(F.col("passes") > 0, F.sequence(F.lit(0), F.col("passes") - 1))
    uses = mixed.withColumn("pass_no", F.explode_outer(each)) if unused else mixed.where("passes > 0").withColumn("pass_no", F.explode(each))
    uses = uses.withColumn("position", position(F.col("start") + F.col("pass_no") * F.col("source_size")))
    ends = [F.col("position"), F.xxhash64("doc_id", "source", "pass_no")]
    dealt = uses.repartitionByRange(partitions, *ends) if partitions else uses.repartitionByRange(*ends)
    return dealt.sortWithinPartitions(*ends)


def digest(uses: DataFrame, passes: int = PASSES) -> DataFrame:
    """One row for each document of ordered(unused=True): words taken and times used, summed over its uses, and the position of the first. A used document has words, so its
    source and its start in the source's stream tell it from all others, also from equal rows."""
    words = F.coalesce(*[F.when(F.col("pass_no") == p, taken(p)) for p in range(passes)])
    rows = uses.where("pass_no IS NOT NULL").withColumn("words", words)
    facts = ["doc_id", "size", "source_size", "target"]
    once = rows.groupBy("source", "start").agg(*[F.max(c).alias(c) for c in facts], F.sum("words").alias("taken"), F.count("*").cast("int").alias("passes"), F.min("position").alias("position"))
    never = uses.where("pass_no IS NULL").select(*facts, F.lit(0).cast("long").alias("taken"), F.lit(0).alias("passes"), "position")
    return once.select(never.columns).unionByName(never)


def op5_curriculum_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The uses in training order are written range-sorted; the digest is read from them."""
    laid = Scratch(spark).cut(ordered(mix(load(spark, sf_dir, "documents")), unused=True), "ordered")
    return digest(laid)


OP5_SQL = rf"""
WITH d AS (
  SELECT *, md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|' || size) AS key FROM (
    SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '{WORD}')), 0) AS BIGINT) AS size FROM documents)),
s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS nth
  FROM d GROUP BY source),
w AS (
  SELECT *, CAST(source_size AS DOUBLE) * 2.0 AS cap,
         CAST([5, 2, 1][nth % 3 + 1] AS DOUBLE) AS w, CAST([1.5, 1.0, 0.5][nth % 3 + 1] AS DOUBLE) AS s0, CAST([0.5, 1.0, 1.5][nth % 3 + 1] AS DOUBLE) AS s1
  FROM s),
l AS (
  SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) * CAST(1.5 AS DOUBLE)
             - coalesce(sum(cap) OVER (ORDER BY cap / w, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
            / sum(w) OVER (ORDER BY cap / w, nth ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lev
  FROM w),
t AS (SELECT source, source_size, s0, s1, least(cap, w * max(lev) OVER ()) AS target FROM l),
r AS (
  SELECT d.doc_id, d.size, t.*, coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
p AS (
  SELECT *, CAST(greatest(0, least(size, floor(target + 0.5) - start)) AS BIGINT) AS t0,
         CAST(greatest(0, least(size, floor(target + 0.5) - source_size - start)) AS BIGINT) AS t1
  FROM r),
f AS (SELECT *, (CAST(start AS DOUBLE) / target) * (s0 + s1) AS f FROM p)
SELECT doc_id, size, source_size, target, t0 + t1 AS taken, CAST(t0 > 0 AS INTEGER) + CAST(t1 > 0 AS INTEGER) AS passes,
       CASE WHEN t0 + t1 > 0 THEN f / (s0 + sqrt(s0 * s0 + (s1 - s0) * f)) END AS position
FROM f
"""
