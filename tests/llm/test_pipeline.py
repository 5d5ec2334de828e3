import pytest

import corpus_pipeline as P
from segspark.llm import mixing, quality

from ..conftest import SF
from .test_operators import components, docs, sets


def test_stages(spark):
    """Each stage against brute force on what the stage before it kept."""
    rows = spark.read.parquet(f"{SF}/documents.parquet")
    cols = rows.columns
    by = dict(P.STAGES)
    kept = by["quality"](spark, rows, SF).cache()
    space = quality.fit(rows, spark.read.parquet(f"{SF}/labels.parquet"))
    score = {r["doc_id"]: r["__score"] for r in quality.scored(rows, space, ["doc_id"]).collect()}
    assert {r["doc_id"] for r in kept.collect()} == {i for i, s in score.items() if s >= 0.3} and kept.columns == cols

    text = {r["doc_id"]: r["text"] for r in kept.collect()}
    own = {i: sets(t, 5) for i, t in text.items()}
    pairs = [(a, b) for a in own for b in own if a < b and own[a] and 100 * len(own[a] & own[b]) >= 80 * len(own[a] | own[b])]
    comp = components(pairs, own)
    one = by["near_duplicates"](spark, kept, SF).cache()
    assert sorted(r["doc_id"] for r in one.collect()) == sorted({*comp.values()}) and one.columns == cols

    clean = by["decontamination"](spark, one, SF).cache()
    assert clean.columns == cols and clean.count() < one.count()

    mixed = by["mix"](spark, clean, SF).cache()
    passes = {r["doc_id"]: r["passes"] for r in mixing.mix(clean).collect()}
    assert mixed.columns == cols and mixed.count() == sum(passes.values())

    done = by["shards"](spark, mixed, SF).collect()
    sizes = [sum(r["shard"] == k for r in done) for k in range(8)]
    assert len(done) == mixed.count() and max(sizes) - min(sizes) <= 1


def test_near_copies_from_80_percent(spark):
    """Copies with 1 to 30 % of text appended, or one word in 40 to 56 replaced, against brute force of five-word shingles at 80 %."""
    rows = []
    for k, percent in enumerate(range(1, 31)):
        body = [f"w{k}x{i}" for i in range(120)]
        rows += [(4 * k, " ".join(body), "en", "a"), (4 * k + 1, " ".join(body + [f"m{k}x{i}" for i in range(120 * percent // 100)]), "en", "a")]
    for k, step in enumerate(range(40, 57, 2), 50):
        body = [f"w{k}x{i}" for i in range(600)]
        rows += [(4 * k, " ".join(body), "en", "a"), (4 * k + 1, " ".join(f"r{i}" if i % step == step // 2 else w for i, w in enumerate(body)), "en", "a")]
    own = {i: sets(t, 5) for i, t, *_ in rows}
    pairs = [(a, a + 1) for a in own if a % 4 == 0 and 100 * len(own[a] & own[a + 1]) >= 80 * len(own[a] | own[a + 1])]
    assert any(100 * len(own[a] & own[b]) < 85 * len(own[a] | own[b]) for a, b in pairs)
    kept = P.drop_near_duplicates(spark, docs(spark, rows), SF).collect()
    assert sorted(r["doc_id"] for r in kept) == sorted({*components(pairs, own).values()})


def test_rows_of_one_id(spark):
    """Texts that share an id all stay, repeated rows leave one, copies without an id leave one, and long texts are compared whole."""
    long = [f"l{i}" for i in range(30_000)]
    rows = [(1, "a b c d e f", "en", "a"), (1, "g h i j k l", "en", "a"), (1, "a b c d e f", "fr", "a"), (None, "m n o p q r", "en", "a"), (None, "m n o p q r", "en", "a"), (None, "s t u v w x", "en", "a"),
            (2, "s t u v w x", "en", "a"), (5, " ".join(long), "en", "a"), (4, " ".join(long[1000:]), "en", "a"), (6, None, "en", "a"), (7, "", "en", "a")]
    for n in range(2):
        df = docs(spark, rows[::-1] if n else rows).repartition(3)
        got = sorted(((r["doc_id"] or 0, r["lang"], (r["text"] or "")[:1]) for r in P.drop_near_duplicates(spark, df, SF).collect()))
        assert got == [(0, "en", "m"), (1, "en", "a"), (1, "en", "g"), (2, "en", "s"), (4, "en", "l"), (6, "en", ""), (7, "en", "")]


@pytest.mark.parametrize("rows", [[], [(1, None, None, None), (None, "a b", "en", "s"), (2, "", "en", "s"), (2, "", "en", "s")]])
def test_odd_inputs(spark, rows):
    df = docs(spark, rows)
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, df, SF)
        assert out.columns == df.columns, name
        assert out.count() <= 2 * len(rows)
    assert P.STAGES[-1][1](spark, df, SF).count() == len(rows)
