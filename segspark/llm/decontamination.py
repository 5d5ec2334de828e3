"""Op 1. Benchmark decontamination by size-partitioned MinHash containment search, in DataFrame functions only.

A document leaks an item if it holds at least 0.8 of the item's distinct five-word shingles (an item with fewer words
is one shingle of all its words). Whole-document MinHash cannot see a short item in a long document, as their Jaccard
similarity is near zero; the search therefore sketches the item and probes the document. Items are partitioned by
size; each partition keeps, of every item, the shingles with the smallest hashes, as many as its largest size needs.
At containment t an item of n shingles lacks at most d = n - ceil(t n) of them, so of a sketch of k = min(n, 2d + 1)
at least k - d are in the document: nothing is missed, and fewer hits never make a candidate.

The documents stream past the sketches (broadcast after a check of their size; a shuffled join beyond it) and only hits
are shuffled. Then candidates alone are verified: their texts are read again, and shingles are compared as text with
all shingles of the candidate item. What is broadcast is weighed first (BROADCAST bytes); beyond that it is joined by a shuffle.

Words are runs of letters and digits in lower case. Null or empty texts and items: no shingles, no leak. A document is all rows of
its doc_id and text (known by a 64-bit hash of both): repeated rows count once, texts that share an id count each by itself, and a
document without an id is found like any other. Empty tables: empty result. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, broadcastable, load, row_key

WIDTH = 5
CONTAINED = 0.8
NOT_WORD = r"[^\p{L}\p{N}]+"


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), NOT_WORD), lambda w: w != "")


def item_shingles(items: DataFrame, width: int = WIDTH) -> DataFrame:
    """item_id, w (words a shingle), shingle, hash, n (distinct shingles of the item)."""
    rows = items.select("item_id", words(F.col("text")).alias("ws")).where(F.size("ws") > 0).withColumn("w", F.least(F.lit(width), F.size("ws")))
    rows = rows.select("item_id", "w", F.explode(F.transform(F.sequence(F.lit(1), F.size("ws") - F.col("w") + 1), lambda i: F.array_join(F.slice("ws", i, F.col("w")), " "))).alias("shingle")).distinct()
    n = rows.groupBy("item_id").agg(F.count("*").alias("n"))
    return rows.join(n, "item_id").withColumn("hash", F.aggregate(F.split("shingle", " "), F.lit(WIDTH).cast("long"), lambda h, x: F.xxhash64(h, x)))


def missing(n: Column, contained: float = CONTAINED) -> Column:
    """Shingles that an item of n may lack; in integers, as 0.8 has no exact double."""
    return n - F.ceil(n * F.lit(round(contained * 1000)) / F.lit(1000.0) - F.lit(1e-9))


def sketches(shingles: DataFrame, contained: float = CONTAINED) -> DataFrame:
    """item_id, w, hash, need: bottom-k MinHash sketches; k follows the largest size of the item's partition (powers of two)."""
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("item_id").orderBy("hash", "shingle"))
    top = F.pow(F.lit(2.0), F.ceil(F.log2(F.col("n")))).cast("long")
    rows = shingles.withColumn("rank", rank).withColumn("k", F.least(F.col("n"), 2 * missing(top, contained) + 1))
    return rows.where(F.col("rank") <= F.col("k")).select("item_id", "w", "hash", (F.col("k") - missing(F.col("n"), contained)).alias("need"))


def candidates(docs: DataFrame, sketch: DataFrame) -> DataFrame:
    """doc_id, key, item_id of documents that hold enough of an item's sketch."""
    widths = sorted(r["w"] for r in sketch.select("w").distinct().collect())  # 1 to WIDTH
    # a word's hash is chained over the shingle, as in item_shingles
    rows = docs.select("doc_id", row_key("doc_id", "text").alias("key"), words(F.col("text")).alias("ws"))
    found = None
    probe = broadcastable(sketch)
    for w in widths:
        at = rows.where(F.size("ws") >= w).select("doc_id", "key", "ws", F.explode(F.sequence(F.lit(0), F.size("ws") - w)).alias("i"))
        h = F.lit(WIDTH).cast("long")
        for j in range(w):
            h = F.xxhash64(h, F.get("ws", F.col("i") + j))
        hits = at.select("doc_id", "key", h.alias("hash")).join(probe.where(F.col("w") == w), "hash").select("doc_id", "key", "item_id", "hash", "need")
        found = hits if found is None else found.unionByName(hits)
    if found is None:
        return docs.select("doc_id", F.lit(0).cast("long").alias("key"), F.lit(None).cast("long").alias("item_id")).limit(0)
    return found.groupBy("doc_id", "key", "item_id", "hash").agg(F.max("need").alias("need")).groupBy("doc_id", "key", "item_id").agg(F.count("*").alias("hits"), F.max("need").alias("need")).where("hits >= need").select("doc_id", "key", "item_id")


def verified(docs: DataFrame, cand: DataFrame, shingles: DataFrame, contained: float = CONTAINED) -> DataFrame:
    """doc_id, key, item_id, n_shared, n_item, containment of the candidates that hold enough."""
    ids = broadcastable(cand.select("key").distinct())
    rows = docs.select("doc_id", "text", row_key("doc_id", "text").alias("key")).join(ids, "key", "left_semi").select("doc_id", "key", words(F.col("text")).alias("ws"))
    widths = F.array_distinct(F.array(*[F.lit(w) for w in range(1, WIDTH + 1)]))
    each = rows.select("doc_id", "key", "ws", F.explode(widths).alias("w")).where(F.size("ws") >= F.col("w"))
    each = each.join(F.broadcast(shingles.select("w").distinct()), "w")
    each = each.select("doc_id", "key", "w", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("ws") - F.col("w") + 1), lambda i: F.array_join(F.slice("ws", i, F.col("w")), " ")))).alias("shingle"))
    shared = each.join(broadcastable(shingles), ["w", "shingle"]).select("doc_id", "key", "item_id", "shingle", "n").distinct()
    sums = shared.join(cand.select("key", "item_id"), ["key", "item_id"], "left_semi").groupBy("doc_id", "key", "item_id").agg(F.count("*").alias("n_shared"), F.max("n").alias("n_item"))
    return sums.where(F.col("n_item") - F.col("n_shared") <= missing(F.col("n_item"), contained)).withColumn("containment", F.col("n_shared") / F.col("n_item"))


def leaks(docs: DataFrame, items: DataFrame, contained: float = CONTAINED) -> DataFrame:
    scratch = Scratch(docs.sparkSession)
    shingles = scratch.cut(item_shingles(items), "items")
    sketch = scratch.cut(sketches(shingles, contained), "sketches")
    cand = scratch.cut(candidates(docs, sketch), "candidates")
    return verified(docs, cand, shingles, contained)


def clean(docs: DataFrame, items: DataFrame, contained: float = CONTAINED) -> DataFrame:
    """docs without those that leak an item."""
    bad = Scratch(docs.sparkSession).cut(leaks(docs, items, contained).select(F.col("key").alias("__key")).distinct(), "leaks")
    rows = docs.select(F.struct(*docs.columns).alias("__doc"), row_key("doc_id", "text").alias("__key"))
    return rows.join(broadcastable(bad), "__key", "left_anti").select("__doc.*")


def op1_containment_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark")).drop("key")


OP1_SQL = rf"""
WITH i AS (SELECT item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '{NOT_WORD}'), lambda x: x <> '') AS ws FROM benchmark),
iw AS (SELECT item_id, ws, least(5, len(ws)) AS w FROM i WHERE len(ws) > 0),
si AS (SELECT DISTINCT item_id, w, unnest(list_transform(range(1, CAST(len(ws) - w + 2 AS BIGINT)), lambda k: array_to_string(ws[k:k + w - 1], ' '))) AS shingle FROM iw),
ni AS (SELECT item_id, count(*) AS n_item FROM si GROUP BY item_id),
d AS (SELECT row_number() OVER () AS r, doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '{NOT_WORD}'), lambda x: x <> '') AS ws FROM (SELECT DISTINCT doc_id, text FROM documents)),
dw AS (SELECT r, doc_id, ws, w FROM d, (SELECT DISTINCT w FROM si) WHERE len(ws) >= w),
sd AS (SELECT DISTINCT r, doc_id, w, unnest(list_transform(range(1, CAST(len(ws) - w + 2 AS BIGINT)), lambda k: array_to_string(ws[k:k + w - 1], ' '))) AS shingle FROM dw)
SELECT doc_id, item_id, count(*) AS n_shared, max(n_item) AS n_item, count(*) / max(n_item) AS containment
FROM sd JOIN si USING (w, shingle) JOIN ni USING (item_id)
GROUP BY r, doc_id, item_id HAVING 10 * count(*) >= 8 * max(n_item)
"""
