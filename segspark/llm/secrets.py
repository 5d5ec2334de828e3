"""Op 2. Secret scans behind a trigram inverted index, in DataFrame functions only.

Each rule's regular expression is parsed on the driver into a Boolean query over lower-case trigrams: what must appear
in every text that the rule can match. The index is rows of (trigram, text), written once: a file holds the posting lists of a
block of documents in order of trigram, so a search for some trigrams skips the rest of the file. A text stands in it by its 64-bit hash; if two
texts share one, there are more candidates, never fewer. `search` unites the postings of each text as bits and evaluates all
queries: AND within an alternative and over clauses, OR over alternatives. Only candidates of a rule run its expression.
A rule that has no mandatory trigram (the hexadecimal one) scans every text.

What the index costs: one more read of the texts, and a shuffle of one pre-aggregated row a text that holds any trigram of
the queries. Candidates are broadcast up to BROADCAST bytes, else texts and candidates are joined by a shuffle.

Offsets are code points: `split` by the rule's expression gives the texts between the matches, and a running sum of
lengths gives each match its start.

Null text counts as empty: no spans. Repeated rows each give a row. Very long texts are scanned whole. Empty table:
empty result. Extra columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product
from re import _constants as C
from re import _parser

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, broadcastable, load, row_key

TOO_MANY = 64


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    base: bool = True


#: Fixed values of the contract (the first three); the rest are the method's own, of widely documented token formats.
RULES = (
    Rule("assign", r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 16),
    Rule("hex", r"[0-9a-f]{32,}", 0, 32),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", base=False),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}", base=False),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}", base=False),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", base=False),
)

#: A query: all of its clauses; a clause: any of its alternatives; an alternative: all of its trigrams.
Query = tuple[tuple[frozenset[str], ...], ...]


def _grams(text: str) -> frozenset[str]:
    return frozenset(text[i : i + 3] for i in range(len(text) - 2))


def _clause(strings: set[str]) -> tuple[frozenset[str], ...] | None:
    sets = {_grams(s) for s in strings}
    if not sets or frozenset() in sets:
        return None
    return tuple(sorted((s for s in sets if not any(o < s for o in sets)), key=sorted))


def _letters(item) -> set[str] | None:
    """The few characters that one position can be, in lower case."""
    op, arg = item
    if op is C.LITERAL:
        return {chr(arg).lower()}
    if op is C.IN and arg[0][0] is not C.NEGATE:
        found: set[str] = set()
        for kind, x in arg:
            if kind is C.LITERAL:
                found.add(chr(x).lower())
            elif kind is C.RANGE and x[1] - x[0] < 8:
                found |= {chr(y).lower() for y in range(x[0], x[1] + 1)}
            else:
                return None
        return found if len(found) <= 8 else None
    return None


def _walk(seq) -> tuple[set[str] | None, list]:
    """Strings that the sequence can be, if they are few, and clauses that hold besides."""
    now: set[str] | None = {""}
    clauses: list = []

    def flush() -> None:
        if now and (c := _clause(now)):
            clauses.append(c)

    exact = True
    for item in seq:
        op, arg = item
        got: set[str] | None = _letters(item)
        more: list = []
        if op is C.SUBPATTERN:
            got, more = _walk(arg[3])
        elif op is C.BRANCH:
            parts = [_walk(x) for x in arg[1]]
            got = set().union(*(p[0] for p in parts)) if all(p[0] is not None for p in parts) else None
        elif op is C.MAX_REPEAT:
            low, high, inner = arg
            one, more = _walk(inner)
            if low == 0:
                more = []
            got = {""} | one if (low, high) == (0, 1) and one is not None else one if (low, high) == (1, 1) else None
        clauses += more
        joined = {a + b for a, b in product(now, got)} if got is not None else None
        if joined is None or len(joined) > TOO_MANY:
            flush()
            now, exact = (got if got is not None else {""}), False
        else:
            now = joined
    if exact:
        return now, clauses
    flush()
    return None, clauses


def trigram_query(pattern: str) -> Query:
    """Empty: no trigram is mandatory, the rule scans everything."""
    strings, clauses = _walk(_parser.parse(pattern))
    if strings is not None and (c := _clause(strings)):
        clauses.append(c)
    return tuple(clauses)


def vocabulary(rules=RULES) -> list[str]:
    return sorted({g for r in rules for clause in trigram_query(r.pattern) for alt in clause for g in alt})


def candidate(bits: Column, query: Query, words: list[str]) -> Column:
    def held(alt: frozenset[str]) -> Column:
        masks: dict[int, int] = {}
        for g in alt:
            word, bit = divmod(words.index(g), 32)
            masks[word] = masks.get(word, 0) | 1 << bit
        tests = [bits[w].bitwiseAND(F.lit(m)) == m for w, m in masks.items()]
        return sum_and(tests)

    def sum_and(tests: list[Column]) -> Column:
        out = tests[0]
        for t in tests[1:]:
            out = out & t
        return out

    def any_of(tests: list[Column]) -> Column:
        out = tests[0]
        for t in tests[1:]:
            out = out | t
        return out

    return sum_and([any_of([held(a) for a in clause]) for clause in query]) if query else F.lit(True)


def posting_lists(docs: DataFrame, rules=RULES) -> DataFrame:
    """The index: gram (number of the trigram in the vocabulary), key (hash of the text), by gram within a block of documents."""
    held = F.array(*[F.when(F.contains("low", F.lit(g)), F.lit(i)) for i, g in enumerate(vocabulary(rules))])
    rows = docs.select(F.lower(F.coalesce(F.col("text"), F.lit(""))).alias("low"), row_key("text").alias("key"))
    # a projection of its own, which the generator then reads: every text is lowered and hashed once
    return rows.select("key", held.alias("held")).select("key", F.explode(F.array_compact("held")).alias("gram")).sortWithinPartitions("gram")


def search(lists: DataFrame, rules=RULES) -> DataFrame:
    """key, rules (bit i: the text's postings satisfy the query of rule i), of texts that satisfy any; rules without a query have no bit."""
    words = vocabulary(rules)
    queries = [trigram_query(r.pattern) for r in rules]
    used = sorted({words.index(g) for q in queries for clause in q for alt in clause for g in alt})
    cells = range(0, max(len(words), 1), 32)
    bits = [F.bit_or(F.when((F.col("gram") >= at) & (F.col("gram") < at + 32), F.expr(f"shiftleft(1L, gram - {at})")).otherwise(F.lit(0).cast("long"))) for at in cells]
    has = lists.where(F.col("gram").isin(used)).groupBy("key").agg(F.array(*bits).alias("bits"))
    mask = F.lit(0)
    for i, q in enumerate(queries):
        if q:
            mask = mask + F.when(candidate(F.col("bits"), q, words), F.lit(1 << i)).otherwise(F.lit(0))
    return has.select("key", mask.alias("rules")).where("rules <> 0")


def _spans(text: Column, rule: Rule, order: int) -> Column:
    """Array of (start, order, stop) of the matches that pass."""
    rx = F.lit(rule.pattern)
    parts = F.split(text, rule.pattern, -1)
    found = F.regexp_extract_all(text, rx, F.lit(0))
    graded = F.regexp_extract_all(text, rx, F.lit(rule.group)) if rule.group else found
    none = F.expr("cast(array() as array<struct<start:int,k:int,stop:int>>)")
    table = F.arrays_zip(F.slice(parts, 2, F.size(found)).alias("p"), found.alias("m"), graded.alias("g"))
    start = F.struct(F.length(F.element_at(parts, 1)).alias("pos"), none.alias("out"))

    def turn(acc: Column, x: Column) -> Column:
        stop = acc["pos"] + F.length(x["m"])
        span = F.struct(acc["pos"].alias("start"), F.lit(order).alias("k"), stop.alias("stop"))
        return F.struct((stop + F.length(x["p"])).alias("pos"), F.when(F.length(x["g"]) >= rule.least, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(table, start, turn, lambda acc: acc["out"])


def scan(docs: DataFrame, rules=RULES, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, keep, and `found`: array of (start, k, stop), by start and then rule number k."""
    scratch = Scratch(docs.sparkSession)
    lists = scratch.cut(posting_lists(docs, rules), "index")
    hits = scratch.cut(search(lists, rules), "candidates").select(F.col("key").alias("__key"), F.col("rules").alias("__rules"))
    scratch.drop("index")
    rows = docs.select("doc_id", *keep, F.coalesce(F.col("text"), F.lit("")).alias("__text"), row_key("text").alias("__key"))
    rows = rows.join(broadcastable(hits), "__key", "left")
    none = F.expr("cast(array() as array<struct<start:int,k:int,stop:int>>)")
    for i, rule in enumerate(rules):
        ask = F.rlike("__text", F.lit(rule.pattern))
        if trigram_query(rule.pattern):
            ask = F.coalesce(F.col("__rules").bitwiseAND(F.lit(1 << i)) != 0, F.lit(False)) & ask
        rows = rows.withColumn(f"__r{i}", F.when(ask, _spans(F.col("__text"), rule, i)).otherwise(none))
    return rows.withColumn("found", F.array_sort(F.concat(*[F.col(f"__r{i}") for i in range(len(rules))]))).select("doc_id", *keep, "found")


def op2_trigram_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = scan(load(spark, sf_dir, "documents"))
    kinds = F.array(*[F.lit(r.kind) for r in RULES])
    base = [i for i, r in enumerate(RULES) if r.base]

    def text(spans: Column) -> Column:
        return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", kinds[s["k"]], s["start"].cast("string"), s["stop"].cast("string"))), ",")

    def n(i: int) -> Column:
        return F.size(F.filter("found", lambda s: s["k"] == i)).cast("long")

    own = F.filter("found", lambda s: s["k"].isin(base))
    return rows.select("doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"), F.sha2(text(own), 256).alias("base_sha256"), text(F.col("found")).alias("spans"))


def _oracle() -> str:
    parts, spans = [], []
    for i, r in enumerate(RULES):
        rx = r.pattern.replace("'", "''")
        parts.append(f"regexp_extract_all(t, '{rx}') AS m{i}, regexp_extract_all(t, '{rx}', {r.group}) AS g{i}, string_split_regex(t, '{rx}') AS p{i}")
        start = f"list_sum(list_transform(list_slice(p{i}, 1, j), lambda x: length(x))) + coalesce(list_sum(list_transform(list_slice(m{i}, 1, j - 1), lambda x: length(x))), 0)"
        spans.append(f"list_transform(list_filter(range(1, len(m{i}) + 1), lambda j: length(g{i}[j]) >= {r.least}), lambda j: {{'a': CAST({start} AS BIGINT), 'k': {i}, 'n': length(m{i}[j])}})")
    kinds = "[" + ", ".join(f"'{r.kind}'" for r in RULES) + "]"

    def text(xs: str) -> str:
        return f"array_to_string(list_transform({xs}, lambda s: {kinds}[s.k + 1] || ':' || s.a || ':' || (s.a + s.n)), ',')"

    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
m AS (SELECT doc_id, {", ".join(parts)} FROM d),
s AS (SELECT doc_id, list_sort({" || ".join(f"({x})" for x in spans)}) AS f FROM m)
SELECT doc_id, CAST(len(list_filter(f, lambda s: s.k = 0)) AS BIGINT) AS n_assign, CAST(len(list_filter(f, lambda s: s.k = 1)) AS BIGINT) AS n_access,
       CAST(len(list_filter(f, lambda s: s.k = 2)) AS BIGINT) AS n_hex,
       sha256(coalesce({text("list_filter(f, lambda s: s.k < 3)")}, '')) AS base_sha256, coalesce({text("f")}, '') AS spans
FROM s
"""


OP2_SQL = _oracle()
assert all(re.compile(r.pattern) for r in RULES)
