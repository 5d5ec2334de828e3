"""Op 7. Reproducible shuffle into shards by a keyed permutation of global row numbers.

Every row gets a global number that depends on the rows alone (not on files, partitions or the run): rows stand in order of the
md5 of their id, checksum and size. Buckets by the first digits of that hash are counted, their running sum is the bucket's first number, and rows are
numbered inside a bucket; there are more digits, so more buckets, the more rows there are. A Feistel network over Z_a x Z_b (a * b is the least
such product at or above the row count) permutes the numbers; values beyond the count walk on along their cycle. Shard and
slot are remainder and quotient of the permuted number, so anyone who knows a row number, the row count and the key
computes both without a look-up, and the inverse permutation names the row of any slot.

Only ids, lengths and checksums are shuffled, never texts (`shard_docs` carries them once). The bucket counts (16^3 to
16^MOST rows) are written to the shared folder and broadcast; the row count is all that reaches Python.

Null text: size 1, checksum that of no bytes. Null doc_id: an ordinary value. Equal rows: one number each, which of
them has which makes no difference. Empty table: empty result. Extra columns are ignored; `shard_docs` keeps them, but for columns
named row_no, shard or slot, which the new ones replace.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, load

ROUNDS = 6
#: Rows that a bucket is meant to hold, and most digits of the hash that name a bucket.
ROWS = 50_000
MOST = 5


def mixed_in(*parts: Column) -> Column:
    """48 bits of the md5 of the parts, a number that any engine can work out again."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[p.cast("string") for p in parts]).cast("binary")), 1, 12), 16, 10).cast("long")


def sides(n: int) -> tuple[int, int]:
    a = max(1, math.isqrt(max(n - 1, 0)) + 1)
    return a, max(1, -(-n // a))


def feistel(x: Column, n: int, key: int, inverse: bool = False) -> Column:
    """One pass of the network over Z_a x Z_b."""
    a, b = sides(n)

    def turn(half: Column, r: Column) -> Column:
        left = r % 2 == 0
        by = mixed_in(F.lit(key), r, F.when(left, half["hi"]).otherwise(half["lo"]))
        sign = -1 if inverse else 1
        return F.struct(
            F.when(left, F.pmod(half["lo"] + sign * F.pmod(by, F.lit(a)), F.lit(a))).otherwise(half["lo"]).cast("long").alias("lo"),
            F.when(left, half["hi"]).otherwise(F.pmod(half["hi"] + sign * F.pmod(by, F.lit(b)), F.lit(b))).cast("long").alias("hi"),
        )

    order = F.array([F.lit(i) for i in (range(ROUNDS) if not inverse else reversed(range(ROUNDS)))])
    start = F.struct(F.pmod(x, F.lit(a)).cast("long").alias("lo"), F.floor(x / F.lit(a)).cast("long").alias("hi"))
    return F.aggregate(order, start, turn, lambda h: h["hi"] * F.lit(a) + h["lo"])


def permuted(row: Column, n: int, key: int, inverse: bool = False) -> Column:
    """Cycle walking. Fewer than a of the a * b values lie beyond n, so 64 steps are beyond reach for any table."""
    first = feistel(row, n, key, inverse)
    return F.aggregate(F.sequence(F.lit(1), F.lit(64)), first, lambda v, _: F.when(v < F.lit(n), v).otherwise(feistel(v, n, key, inverse)))


def numbered(df: DataFrame, by: list[str], name: str = "row_no") -> tuple[DataFrame, int]:
    """Global row numbers from 0 in an order fixed by the columns `by`; and the row count."""
    total = df.count()
    digits = next((d for d in range(3, MOST) if 16**d * ROWS >= total), MOST)
    told = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in by])
    mixed = df.withColumn("__h", F.md5(told.cast("binary"))).withColumn("__b", F.substring("__h", 1, digits))
    counts = Scratch(df.sparkSession).cut(mixed.groupBy("__b").agg(F.count("*").alias("__n")), "buckets")  # at most 16^MOST rows
    before = Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = F.broadcast(counts.select("__b", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start")))
    inside = Window.partitionBy("__b").orderBy("__h", *by)
    return mixed.withColumn(name, F.row_number().over(inside).cast("long") - 1).join(offsets, "__b").withColumn(name, F.col(name) + F.col("__start")).drop("__b", "__h", "__start"), total


def shard_rows(df: DataFrame, by: list[str], n_shards: int = 8, key: int = 20_011) -> DataFrame:
    """df with row_no, shard and slot; shard sizes differ by one row at most, slots have no gaps."""
    rows, total = numbered(df, by)
    place = permuted(F.col("row_no"), max(total, 1), key)
    return rows.withColumn("__p", place).withColumn("shard", F.pmod("__p", F.lit(n_shards)).cast("int")).withColumn("slot", F.floor(F.col("__p") / n_shards).cast("long")).drop("__p")


def digest_columns() -> dict[str, Column]:
    return {
        "size": (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long"),
        "text_crc32": F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).cast("long"),
    }


def digest(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", *[e.alias(n) for n, e in digest_columns().items()])


def shard_docs(docs: DataFrame, n_shards: int = 8, key: int = 20_011) -> DataFrame:
    """docs with row_no, shard and slot; the texts move once, to their bucket."""
    kept = [F.col(f"__doc.`{c}`") for c in docs.columns if c.lower() not in ("row_no", "shard", "slot")]
    rows = docs.select(F.struct(*docs.columns).alias("__doc"), F.col("doc_id").alias("__id"), *[e.alias(f"__{n}") for n, e in digest_columns().items()])
    return shard_rows(rows, ["__id", "__text_crc32", "__size"], n_shards, key).select(*kept, "row_no", "shard", "slot")


def op7_feistel_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = shard_rows(digest(load(spark, sf_dir, "documents")), ["doc_id", "text_crc32", "size"])
    return rows.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "row_no")


#: The checksum is worked out byte by byte from its 256-entry table, the network round by round.
OP7_SQL = f"""
WITH RECURSIVE e AS (
  SELECT i, CAST(i AS BIGINT) AS v, 0 AS k FROM range(256) r(i)
  UNION ALL SELECT i, CASE WHEN v & 1 = 1 THEN xor(v >> 1, 3988292384) ELSE v >> 1 END, k + 1 FROM e WHERE k < 8),
t AS (SELECT list(v ORDER BY i) AS t FROM e WHERE k = 8),
d AS (SELECT doc_id, CAST(coalesce(octet_length(encode(text)), 0) + 1 AS BIGINT) AS size, hex(encode(coalesce(text, ''))) AS x FROM documents),
b AS (SELECT doc_id, size, list_transform(range(0, size - 1), lambda i: CAST('0x' || substr(x, 2 * i + 1, 2) AS BIGINT)) AS bytes FROM d),
c AS (SELECT doc_id, size, xor(list_reduce(list_concat([4294967295], bytes), lambda s, x: xor(s >> 8, t[xor(s & 255, x) + 1])), 4294967295) AS text_crc32 FROM b, t),
n AS MATERIALIZED (
  SELECT *, row_number() OVER (ORDER BY md5(concat_ws('|', coalesce(CAST(doc_id AS VARCHAR), ''), text_crc32, size)), doc_id NULLS FIRST) - 1 AS row_no, count(*) OVER () AS n FROM c),
s AS (SELECT row_no, n, CAST(floor(sqrt(n - 1)) AS BIGINT) + 1 AS a FROM n),
w AS (
  SELECT row_no, n, a, (n + a - 1) // a AS b, row_no // a AS hi, row_no % a AS lo, 0 AS r FROM s
  UNION ALL
  SELECT row_no, n, a, b, CASE WHEN r % 2 = 1 THEN (hi + h % b) % b ELSE hi END, CASE WHEN r % 2 = 0 THEN (lo + h % a) % a ELSE lo END, r + 1
  FROM (SELECT row_no, n, a, b, hi, lo, r, CAST('0x' || substr(md5('20011:' || r || ':' || CASE WHEN r % 2 = 0 THEN hi ELSE lo END), 1, 12) AS BIGINT) AS h
        FROM (SELECT * EXCLUDE (r), r % {ROUNDS} AS r FROM w WHERE NOT (r = {ROUNDS} AND hi * a + lo < n)))),
p AS (SELECT row_no, hi * a + lo AS p FROM w WHERE r = {ROUNDS} AND hi * a + lo < n)
SELECT doc_id, size, CAST(text_crc32 AS BIGINT) AS text_crc32, 'rows' AS law, CAST(p % 8 AS INTEGER) AS shard, CAST(p // 8 AS BIGINT) AS slot, CAST(NULL AS INTEGER) AS grown_shard, row_no
FROM n JOIN p USING (row_no)
"""
