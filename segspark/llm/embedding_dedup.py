"""Op 6. Near-duplicate vectors of a label through an inverted multi-index.

Vectors are normed and cut into halves; each half has a codebook (k-means on a bounded sample), and a pair of codes is a cell of
the product grid. The index holds every vector in the cell of its nearest codes. A query's codes are sorted, half by half, by how
far it lies beyond the plane that separates the code from its nearest one: a partner in that cell must lie beyond it too.
The multi-sequence traversal visits cells in order of the two margins' squared sum and stops at the radius that reaches the
target recall. The radius is measured: a bounded set of query vectors is compared by brute force, in blocks, with all
vectors, and the radius covers the share RECALL of the partners found, with a reserve. As many other queries measure the recall that it gives
(`measured`); if that is below LEAST, the radius grows until it covers them too. Every visited vector is verified by its cosine in double
precision. No partner lies beyond the squared radius 2 (1 - cosine), as it would have to cross both planes.

Vectors of floats or doubles. Equal vectors of a label are one class, pre-aggregated; a class counts with its size. Cells are split into blocks of bounded size, on both
sides. A block gives link counts for its queries and a spanning forest of its links, never the links of a group of copies.

Null label; null, empty or zero vector; null, NaN or infinite components: no links, own component. Vectors of several lengths
link only with their like. Repeated rows: equal vectors. Empty table: empty result. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, load
from .components import connected

COSINE = 0.98
RECALL = 0.9995
LEAST = 0.99
#: Bounds of the samples: for codebooks, and for measuring the radius and, with other queries, its recall.
SAMPLE = 16_384
ASKED = 384
#: Most codes of a half: the grid has their square.
CODES = 2048
BLOCK = 2048


def normed(vectors: pa.Array | pa.ChunkedArray, dim: int) -> np.ndarray:
    """Lists of at most dim numbers as rows of length 1."""
    if isinstance(vectors, pa.ChunkedArray):
        vectors = pa.concat_arrays(vectors.chunks) if vectors.num_chunks else pa.array([], vectors.type)
    flat, sizes = vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64), vectors.value_lengths().to_numpy(zero_copy_only=False)
    out = np.zeros((len(vectors), dim))
    out[np.arange(dim)[None] < sizes[:, None]] = flat
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-300)


def kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    codes = x[np.linspace(0, len(x) - 1, min(k, len(x))).astype(int)].copy()
    for _ in range(rounds):
        near = (x @ codes.T - 0.5 * (codes**2).sum(axis=1)).argmax(axis=1)
        sums, n = np.zeros_like(codes), np.bincount(near, minlength=len(codes))
        np.add.at(sums, near, x)
        codes[n > 0] = sums[n > 0] / n[n > 0, None]
    return np.unique(codes, axis=0)


def margins(x: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """How far each row lies from being nearest to each code: squared distance to the separating plane; 0 for the nearest."""
    d = (x**2).sum(axis=1, keepdims=True) - 2 * x @ codes.T + (codes**2).sum(axis=1)
    best = d.argmin(axis=1)
    norms = (codes**2).sum(axis=1)
    gap = np.sqrt(np.maximum(norms[:, None] + norms[None] - 2 * codes @ codes.T, 1e-30))
    return (np.maximum(d - d.min(axis=1, keepdims=True), 0) / (2 * gap[best])) ** 2


def visits(m1: np.ndarray, m2: np.ndarray, radius2: float) -> list[np.ndarray]:
    """Cells of each query in order of margin, up to the radius. Both sequences are sorted, so a row stops where its sum does."""
    o1, o2 = np.argsort(m1, axis=1, kind="stable"), np.argsort(m2, axis=1, kind="stable")
    out = []
    for i in range(len(m1)):
        s1, s2 = m1[i, o1[i]], m2[i, o2[i]]
        reach = np.searchsorted(s2, radius2 - s1, "right")
        a = np.repeat(np.arange(len(s1)), reach)
        b = np.concatenate([np.arange(r) for r in reach]) if len(a) else np.zeros(0, int)
        order = np.argsort(s1[a] + s2[b], kind="stable")
        out.append((o1[i][a] * m2.shape[1] + o2[i][b])[order])
    return out


def whole() -> F.Column:
    v = F.col("embedding")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0)
    return F.coalesce(F.col("label").isNotNull() & finite, F.lit(False))


def sound(rows: DataFrame) -> DataFrame:
    """Rows that can link: v (as it is stored: floats move half the bytes of doubles and lose nothing), key (label and length)."""
    v = F.col("embedding")
    return rows.where(whole()).select("vec_id", F.concat_ws(":", F.col("label").cast("string"), F.size(v).cast("string")).alias("key"), v.alias("v"))


def fit(classes: DataFrame, dim: int, n: int, cosine: float) -> dict:
    """Codebooks, and the squared radius measured on ASKED queries against all classes, with the recall that as many others find for it."""
    k = int(np.clip(np.sqrt(n / 256), 4, CODES))
    sample = classes.select("rep", "key", "v").orderBy(F.xxhash64("rep"), "rep").limit(max(SAMPLE, 16 * k)).toArrow()
    x, half = normed(sample.column("v"), dim), (dim + 1) // 2
    c1, c2 = kmeans(x[:, :half], k), kmeans(x[:, half:], k) if dim > half else np.zeros((1, 0))
    ask, keys, reps = x[: 2 * ASKED], np.array(sample.column("key").to_pylist()[: 2 * ASKED]), sample.column("rep").to_numpy()[: 2 * ASKED]

    def partners(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m1, m2 = margins(ask[:, :half], c1), margins(ask[:, half:], c2)
        for batch in batches:
            y = normed(batch.column("v"), dim)
            own = np.array(batch.column("key").to_pylist())
            hit = (ask @ y.T >= cosine) & (keys[:, None] == own[None]) & (reps[:, None] != batch.column("rep").to_numpy()[None])
            q, i = np.nonzero(hit)
            at1, at2 = margins(y[:, :half], c1).argmin(axis=1), margins(y[:, half:], c2).argmin(axis=1)
            bins = np.ceil((m1[q, at1[i]] + m2[q, at2[i]]) * 1e5).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(q >= ASKED), pa.array(bins)], names=["other", "bin"])

    got = classes.select("rep", "key", "v").mapInArrow(partners, "other boolean, bin long").groupBy("other", "bin").count().orderBy("bin").collect()  # at most 4e5 bins

    def covering(share: float, other: bool, least: float) -> float:
        total, sofar = sum(r["count"] for r in got if r["other"] == other), 0
        for r in got:
            if r["other"] == other and total:
                sofar += r["count"]
                if sofar >= share * total:
                    return max(least, r["bin"] / 1e5 * 1.5)
        return least

    radius2 = covering(RECALL, False, (1 - cosine) * 2 / dim * 12)
    others = [(r["bin"] / 1e5, r["count"]) for r in got if r["other"]]
    total = sum(c for _, c in others)
    found = sum(c for b, c in others if b <= radius2)
    if found < LEAST * total:
        radius2 = covering(RECALL, True, radius2)
    return {"c1": c1, "c2": c2, "half": half, "radius2": min(radius2, 2 * (1 - cosine)), "measured": {"partners": total, "found": found}}


def _classes(rows: DataFrame) -> DataFrame:
    return sound(rows).groupBy("key", "v").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n")).where(F.col("rep").isNotNull())


def measured(rows: DataFrame, cosine: float = COSINE) -> dict:
    """Partners that the disjoint queries have by brute force, and how many of them the radius found before it grew for them."""
    classes = Scratch(rows.sparkSession).cut(_classes(rows), "classes")
    facts = classes.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("dim")).first()
    return fit(classes, facts["dim"], facts["n"], cosine)["measured"] if facts["n"] else {"partners": 0, "found": 0}


def near_duplicates(rows: DataFrame, cosine: float = COSINE) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row."""
    spark = rows.sparkSession
    s = Scratch(spark)
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", "label")
    good = sound(rows)
    classes = s.cut(_classes(rows), "classes")
    kind = dict(classes.dtypes)["v"]
    facts = classes.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("dim")).first()
    if not facts["n"]:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    dim = facts["dim"]
    book = fit(classes, dim, facts["n"], cosine)
    shared = spark.sparkContext.broadcast(book)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = shared.value
        for batch in batches:
            for at in range(0, len(batch), 1024):
                part = batch.slice(at, 1024)
                x = normed(part.column("v"), dim)
                m1, m2 = margins(x[:, : b["half"]], b["c1"]), margins(x[:, b["half"] :], b["c2"])
                own = m1.argmin(axis=1) * m2.shape[1] + m2.argmin(axis=1)
                yield pa.RecordBatch.from_arrays([part.column("key"), part.column("rep"), part.column("n"), part.column("v"), pa.array(own.astype(np.int32)), pa.array([c.astype(np.int32) for c in visits(m1, m2, b["radius2"])], pa.list_(pa.int32()))], names=["key", "rep", "n", "v", "own", "cells"])

    placed = s.cut(classes.mapInArrow(place, f"key string, rep long, n long, v {kind}, own int, cells array<int>"), "placed")
    stored = placed.groupBy("key", F.col("own").alias("cell")).agg(F.count("*").alias("stored"))
    asked = placed.select("key", "rep", F.explode("cells").alias("cell"))
    split = asked.groupBy("key", "cell").agg(F.count("*").alias("asked")).join(stored, ["key", "cell"])
    split = s.cut(split.select("key", "cell", F.ceil(F.col("stored") / BLOCK).cast("int").alias("p"), F.ceil(F.col("asked") / BLOCK).cast("int").alias("q")), "split")
    put = placed.select("key", F.col("own").alias("cell"), "rep", "n", "v").join(split, ["key", "cell"])
    put = put.select("key", "cell", F.pmod(F.xxhash64("rep"), F.col("p")).cast("int").alias("i"), F.explode(F.sequence(F.lit(0), F.col("q") - 1)).alias("j"), F.lit(False).alias("ask"), "rep", "n", "v")
    ask = placed.select("key", F.explode("cells").alias("cell"), "rep", "n", "v").join(split, ["key", "cell"])
    ask = ask.select("key", "cell", F.explode(F.sequence(F.lit(0), F.col("p") - 1)).alias("i"), F.pmod(F.xxhash64("rep", F.lit(1)), F.col("q")).cast("int").alias("j"), F.lit(True).alias("ask"), "rep", "n", "v")

    def verify(_key: tuple, table: pa.Table) -> pa.Table:
        is_ask = table.column("ask").to_numpy()
        x, rep, n = normed(table.column("v"), dim), table.column("rep").to_numpy(), table.column("n").to_numpy()
        put_rows, ask_rows = np.flatnonzero(~is_ask), np.flatnonzero(is_ask)
        hit = (x[ask_rows] @ x[put_rows].T >= cosine) & (rep[ask_rows][:, None] != rep[put_rows][None])
        counts = hit @ n[put_rows]
        some = np.flatnonzero(hit.any(axis=1))
        h = hit[some]
        li = rep[put_rows].copy()
        big = np.iinfo(np.int64).max
        while len(some):  # least label over the block's links
            lq = np.where(h, li[None], big).min(axis=1)
            new = np.minimum(li, np.where(h, lq[:, None], big).min(axis=0))
            if (new == li).all():
                break
            li = new
        q = rep[ask_rows[some]]
        linked = np.flatnonzero(h.any(axis=0)) if len(some) else np.zeros(0, int)
        a = np.concatenate([q, q, rep[put_rows][linked]]).astype(np.int64)
        to = np.concatenate([q, lq if len(some) else q, li[linked]]).astype(np.int64)
        c = np.concatenate([counts[some], np.zeros(len(q) + len(linked), np.int64)]).astype(np.int64)
        return pa.table({"a": a, "b": to, "c": c})

    found = s.cut(put.unionByName(ask).groupBy("key", "cell", "i", "j").applyInArrow(verify, "a long, b long, c long"), "found")
    comps = connected(found.select("a", "b"), s, "c").withColumnRenamed("node", "rep")
    sums = found.where("c > 0").groupBy(F.col("a").alias("rep")).agg(F.sum("c").alias("c"))
    named = classes.join(sums, "rep", "left").join(comps, "rep", "left").select("key", "v", (F.coalesce("c", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("comp", "rep").alias("component_id"))
    linked = good.join(named, ["key", "v"]).select("vec_id", "n_links", "component_id")
    alone = rows.where(~whole() | F.col("vec_id").isNull()).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.where(F.col("vec_id").isNotNull()).unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op6_multi_index_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "embeddings"))


OP6_SQL = r"""
WITH RECURSIVE e AS (SELECT vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings),
g AS MATERIALIZED (
  SELECT * FROM e WHERE label IS NOT NULL AND v IS NOT NULL AND len(list_filter(v, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0),
p AS MATERIALIZED (
  SELECT a.vec_id AS a, b.vec_id AS b FROM g a JOIN g b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.98),
r(vec_id, c) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT p.b, r.c FROM r JOIN p ON p.a = r.vec_id),
n AS (SELECT a AS vec_id, count(*) AS n FROM p GROUP BY a)
SELECT r.vec_id, coalesce(max(n.n), 0) AS n_links, min(c) AS component_id, r.vec_id = min(c) AS kept FROM r LEFT JOIN n USING (vec_id) GROUP BY r.vec_id
"""
