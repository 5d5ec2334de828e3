"""Op 8. URL rules by a bit-parallel wildcard automaton.

Rules are globs over a canonical URL, "." + host + path (host in lower case, no query or fragment). All globs are
packed into multiword Shift-And masks: one bit for each state, a byte's mask says which states it advances, a second
mask which states a wildcard keeps. One shift, two ANDs and an OR move every pattern over one byte of every URL of
an Arrow batch at once. `*` matches any bytes, `+` any but "/" (so it cannot cross from host into path).

The longest rule that fits gives the verdict; where none fits, the method's own globs (`manners`: words anywhere in the host, words that
fill a part of a label, top-level domains, path beginnings and file endings) block and all else is allowed. Null url or one without "://": host and path empty, no rule, allowed. A path that is empty
does not start with "/", so a rule with a path does not fit it. Empty table: empty result. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import load

#: Fixed values of the contract: verdict, host, path.
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: The method's own lists, where no rule fits.
HOST_WORDS = ("casino", "jackpot", "poker", "viagra", "porn", "xxx", "warez", "torrent", "spam", "phish", "malware", "adserver", "doubleclick")
LABEL_WORDS = ("adult", "ads", "bets", "betting", "escort", "pills", "slots", "track", "tracker")
DOMAINS = ("adult", "bet", "casino", "click", "loan", "porn", "xxx")
PATHS = ("/cgi-bin/", "/wp-admin/", "/wp-login.php")
FILES = (".apk", ".dmg", ".exe", ".iso", ".msi", ".zip")


def manners() -> list[str]:
    """Globs over the canonical URL."""
    hosts = [f"+{w}+" for w in HOST_WORDS] + [f"+{a}{w}{b}+" for w in LABEL_WORDS for a in ".-" for b in ".-"] + [f"+.{d}" for d in DOMAINS]
    return [*hosts, *(f"{g}/*" for g in hosts), *(f"+{p}*" for p in PATHS), *(f"+/*{f}" for f in FILES)]


OUT = "page_id long, host string, path string, rule string, verdict string"


class Automaton:
    """Shift-And over many globs; `run` gives a boolean matrix, URLs by globs."""

    def __init__(self, globs: list[bytes]):
        states = sum(sum(b not in b"*+" for b in g) + 1 for g in globs)
        self.words = max(1, -(-states // 64))
        self.step = np.zeros((256, self.words), np.uint64)
        self.stay = np.zeros((256, self.words), np.uint64)
        self.first = np.zeros(self.words, np.uint64)
        self.last: list[tuple[int, np.uint64]] = []
        k = 0
        for g in globs:
            self.first[k // 64] |= np.uint64(1 << k % 64)
            for b in g:
                bit = np.uint64(1 << k % 64)
                if b in b"*+":
                    self.stay[:, k // 64] |= bit
                    if b == ord("+"):
                        self.stay[ord("/"), k // 64] &= ~bit
                else:
                    self.step[b, k // 64] |= bit
                    k += 1
            self.last.append((k // 64, np.uint64(1 << k % 64)))
            k += 1

    def run(self, urls: list[bytes]) -> np.ndarray:
        sizes = np.array([len(u) for u in urls], np.int64)
        order = np.argsort(-sizes, kind="stable")
        flat = np.frombuffer(b"".join(urls), np.uint8)
        begin = np.concatenate([[0], np.cumsum(sizes)])[:-1][order]
        live = np.tile(self.first, (len(urls), 1))
        desc = sizes[order]
        one, top = np.uint64(1), np.uint64(63)
        for at in range(int(desc[0]) if len(desc) else 0):
            n = int(np.searchsorted(-desc, -at, "left"))  # URLs longer than at
            c = flat[begin[:n] + at]
            go = live[:n] & self.step[c]
            new = (go << one) | (live[:n] & self.stay[c])
            new[:, 1:] |= go[:, :-1] >> top
            live[:n] = new
        out = np.empty((len(urls), len(self.last)), bool)
        for j, (word, bit) in enumerate(self.last):
            out[order, j] = (live[:, word] & bit) != 0
        return out


def split_url(url: str | None) -> tuple[str, str]:
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    end = min((i for i in map(rest.find, "?#") if i >= 0), default=len(rest))
    rest = rest[:end]
    cut = rest.find("/")
    host, path = (rest, "") if cut < 0 else (rest[:cut], rest[cut:])
    return host.encode().lower().decode(), path


def judge(pages: DataFrame, rules=RULES, own: list[str] | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict; own: globs that block where no rule fits (by default `manners`)."""
    ranked = sorted(rules, key=lambda r: (-len(r[1]) - len(r[2]), r[1], r[2]))
    globs = [f"+.{host}{path}*".encode() for _, host, path in ranked] + [g.encode() for g in (manners() if own is None else own)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = Automaton(globs)
        for batch in batches:
            parts = [split_url(u) for u in batch.column("url").to_pylist()]
            hit = machine.run([f".{h}{p}".encode() for h, p in parts])
            fits, bad = hit[:, : len(ranked)], hit[:, len(ranked) :].any(axis=1)
            best = np.where(fits.any(axis=1), fits.argmax(axis=1), -1)
            rule = [ranked[b][1] + ranked[b][2] if b >= 0 else None for b in best]
            verdict = [ranked[b][0] if b >= 0 else "block" if o else "allow" for b, o in zip(best, bad, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("page_id").cast(pa.int64()), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()), pa.array(rule, pa.string()), pa.array(verdict, pa.string())],
                names=["page_id", "host", "path", "rule", "verdict"],
            )

    return pages.select("page_id", "url").mapInArrow(run, OUT)


def op8_url_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(load(spark, sf_dir, "pages"))


_BAD = " OR ".join(
    [f"strpos('.' || host, '{w}') > 0" for w in [*HOST_WORDS, *(f"{a}{w}{b}" for w in LABEL_WORDS for a in ".-" for b in ".-")]]
    + [f"ends_with('.' || host, '.{d}')" for d in DOMAINS]
    + [f"starts_with(path, '{p}')" for p in PATHS]
    + [f"path LIKE '/%{f}'" for f in FILES]
)
OP8_SQL = rf"""
WITH u AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
c AS (SELECT page_id, regexp_extract(rest, '^[^?#]*') AS rest FROM u),
p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
             substr(rest, length(regexp_extract(rest, '^[^/]*')) + 1) AS path FROM c),
r(v, h, t) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
m AS (SELECT page_id, host, path, arg_max(h || t, length(h || t)) AS rule, arg_max(v, length(h || t)) AS verdict
      FROM (SELECT row_number() OVER () AS n, * FROM p) LEFT JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, t)
      GROUP BY n, page_id, host, path)
SELECT page_id, host, path, rule,
       coalesce(verdict, CASE WHEN {_BAD} THEN 'block' ELSE 'allow' END) AS verdict
FROM m
"""
