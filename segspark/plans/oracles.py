"""DuckDB statements of the shared stages; a query's oracle is `sql(parts, select)`."""

from __future__ import annotations

from ..functions.script import SENTENCE_END, SYLLABLE, SYMBOLS, TSHEG


def _gold(table: str, ids: str, symbols: str = "drop") -> str:
    words = f"list_filter(string_split_regex(regexp_replace(p, '{SYMBOLS[symbols]}', '', 'g'), ' +'), lambda x: x <> '')"
    return f"""
  SELECT {ids}, sent_no, words, parts, flatten(parts) AS syl, cuts,
         list_transform(range(1, len(phrases) + 1), lambda i: cuts[CAST(list_sum(list_transform(phrases[1:i], lambda q: len(q))) AS BIGINT)]) AS gaps
  FROM (SELECT *, list_transform(range(1, len(parts) + 1), lambda i: CAST(list_sum(list_transform(parts[1:i], lambda q: len(q))) AS INTEGER)) AS cuts
        FROM (SELECT *, flatten(phrases) AS words, list_transform(flatten(phrases), lambda w: regexp_extract_all(w, '{SYLLABLE}')) AS parts
              FROM (SELECT {ids}, sent_no, list_filter(list_transform(string_split(sent, ','), lambda p: {words}), lambda ws: len(ws) > 0) AS phrases
                    FROM (SELECT {ids}, unnest(string_split_regex(lower(text), '{SENTENCE_END}')) AS sent,
                                 generate_subscripts(string_split_regex(lower(text), '{SENTENCE_END}'), 1) - 1 AS sent_no FROM {table}))
              WHERE len(phrases) > 0))"""


def _once(where: str) -> str:
    return f"SELECT * FROM gold WHERE {where} QUALIFY row_number() OVER (PARTITION BY lang, words ORDER BY doc_id, sent_no) = 1"


def katz(k: int, src: str = "bi", by: str = "lang", name: str = "") -> dict[str, str]:
    on = lambda *more: ", ".join([*([by] if by else []), *more])
    b = f"{by}, " if by else ""
    one = f"SELECT DISTINCT {by} FROM coc{name}" if by else "SELECT 1"
    using = f"USING ({by})" if by else "ON true"
    return {
        f"coc{name}": f"SELECT {b}c AS r, count(*) AS n FROM {src} GROUP BY {on('c')}",
        f"disc{name}": f"""SELECT *, coalesce(CASE WHEN raw > 0 AND raw <= 1 THEN raw END, 1.0) AS d, raw IS NULL OR raw <= 0 OR raw > 1 AS guarded FROM (
          SELECT *, CASE WHEN 1 - cut > 0 THEN (r_star / r - cut) / (1 - cut) END AS raw FROM (
            SELECT {b.replace(by, "g." + by) if by else ""}g.r, (g.r + 1) * y.n / x.n AS r_star, {k + 1} * coalesce(z.n, 0) / o.n AS cut
            FROM (SELECT * FROM ({one}), (SELECT unnest(range(1, {k + 1})) AS r)) g
            LEFT JOIN coc{name} x ON {f"x.{by} = g.{by} AND " if by else ""}x.r = g.r LEFT JOIN coc{name} y ON {f"y.{by} = g.{by} AND " if by else ""}y.r = g.r + 1
            LEFT JOIN coc{name} z ON {f"z.{by} = g.{by} AND " if by else ""}z.r = {k + 1} LEFT JOIN coc{name} o ON {f"o.{by} = g.{by} AND " if by else ""}o.r = 1))""",
        f"hist{name}": f"SELECT {b}h, CAST(sum(c) AS BIGINT) AS hc FROM {src} GROUP BY {on('h')}",
        f"seen{name}": f"SELECT {b}h, w, c AS r, c / hc * coalesce(d, 1.0) AS p FROM {src} JOIN hist{name} USING ({on('h')}) LEFT JOIN disc{name} dd ON {f'dd.{by} = {src}.{by} AND ' if by else ''}dd.r = c",
        f"unip{name}": f"SELECT uni{name}.*, c / n AS p, 0.5 / n AS p_unk FROM uni{name} JOIN (SELECT {b}sum(c) AS n FROM uni{name} {f'GROUP BY {by}' if by else ''}) {using}",
        f"back{name}": f"""SELECT {b}h, c, CASE WHEN 1 - top > 1e-12 AND 1 - low > 1e-12 THEN (1 - top) / (1 - low) ELSE 0.0 END AS backoff, top, low
          FROM (SELECT {b}h, CAST(sum(r) AS BIGINT) AS c, sum(s.p) AS top, sum(u.p) AS low FROM seen{name} s JOIN (SELECT {b}w, p FROM unip{name}) u USING ({on('w')}) GROUP BY {on('h')})""",
    }


IDS = "lang, doc_id, sent_no"


def edges(sents: str, lexicon: str = "lex", by: str = "lang", ids: str = IDS, oov: str = "syllable", phrase_cut: bool = True) -> str:
    using = f"{by}, key" if by else "key"
    inside = "WHERE len(list_filter(gaps, lambda g: g > s AND g < e)) = 0" if phrase_cut else ""
    kept = "WHERE known OR e - s = 1" if oov == "syllable" else ""
    return f"""SELECT {ids}, s, e, key, known, CASE WHEN known THEN (e - s) * (e - s) ELSE 0 END AS weight FROM (
      SELECT a.*, l.key IS NOT NULL AS known FROM (
        SELECT {ids}, gaps, s, e, array_to_string(syl[s + 1:e], '{TSHEG}') AS key FROM (
          SELECT *, unnest(range(s + 1, least(s + (SELECT max(n_syl) FROM {lexicon}), len(syl)) + 1)) AS e FROM (SELECT *, unnest(range(0, len(syl))) AS s FROM {sents}))
        {inside}) a
      LEFT JOIN {lexicon} l USING ({using})) {kept}"""


def fewest(sents: str, edge: str, name: str, ids: str = IDS) -> dict[str, str]:
    """The exact fewest-word chain, ties by weight and then cuts: breadth first by words, a place is settled when it is first reached."""
    mine = ", ".join(f"r.{c.strip()}" for c in ids.split(","))
    same = lambda a, b: " AND ".join(f"{a}.{c.strip()} = {b}.{c.strip()}" for c in ids.split(","))
    return {
        f"{name}_walk": f"""SELECT {ids}, 0 AS pos, 0 AS n_words, 0 AS neg_weight, CAST([] AS INTEGER[]) AS cuts FROM {sents} UNION
          SELECT {ids}, e, n_words, neg_weight, cuts FROM (
            SELECT {mine}, CAST(e AS INTEGER) AS e, n_words + 1 AS n_words, CAST(neg_weight - weight AS INTEGER) AS neg_weight, list_append(cuts, CAST(e AS INTEGER)) AS cuts,
                   row_number() OVER (PARTITION BY {mine}, e ORDER BY neg_weight - weight, cuts) AS nth
            FROM {name}_walk r JOIN {edge} x ON {same("r", "x")} AND x.s = r.pos
            WHERE NOT EXISTS (SELECT 1 FROM recurring.{name}_walk v WHERE {same("v", "r")} AND v.pos = x.e)) WHERE nth = 1""",
        name: f"SELECT r.* EXCLUDE (pos) FROM {name}_walk r JOIN {sents} t USING ({ids}) WHERE pos = len(t.syl)",
    }


#: Places that a beam keeps; no entry of the lexicon is longer.
WINDOW = 24


def beam(name: str, sents: str = "test", edge: str = "edges", n: int | None = 20, prune_by: str = "weight", ids: str = IDS) -> dict[str, str]:
    """Survivors at the end of each sentence, place by place: ids, n_words, neg_weight, cuts, and made (chains made on the way)."""
    grown = "{'a': ch.a - x.w, 'b': ch.b + 1, 'c': list_append(ch.c, CAST(r.e + 1 AS INTEGER))}" if prune_by == "weight" else "{'a': ch.a + 1, 'b': ch.b - x.w, 'c': list_append(ch.c, CAST(r.e + 1 AS INTEGER))}"
    first, second = ("neg_weight", "n_words") if prune_by == "weight" else ("n_words", "neg_weight")
    return {
        f"{name}_into": f"SELECT {ids}, e, list({{'s': s, 'w': weight}}) AS xs, count(*) AS k FROM {edge} GROUP BY {ids}, e",
        f"{name}_walk": f"""SELECT {ids}, CAST(len(syl) AS BIGINT) AS m, CAST(0 AS BIGINT) AS e, CAST(0 AS BIGINT) AS made, [[{{'a': CAST(0 AS BIGINT), 'b': CAST(0 AS BIGINT), 'c': CAST([] AS INTEGER[])}}]] AS cells FROM {sents} WHERE len(syl) > 0 UNION ALL
          SELECT {ids}, m, e + 1, made + len(grown), list_append(CASE WHEN len(cells) >= {WINDOW} THEN cells[2:] ELSE cells END, {"grown[1:" + str(n) + "]" if n else "grown"}) FROM (
            SELECT r.*, list_sort(flatten(list_transform(xs, lambda x: list_transform(cells[len(cells) - (r.e - x.s)], lambda ch: {grown})))) AS grown
            FROM {name}_walk r JOIN (SELECT * RENAME (e AS stop) FROM {name}_into) i USING ({ids}) WHERE i.stop = r.e + 1)""",
        name: f"SELECT {ids}, made, CAST(ch.{'b' if first == 'neg_weight' else 'a'} AS INTEGER) AS n_words, CAST(ch.{'a' if first == 'neg_weight' else 'b'} AS INTEGER) AS neg_weight, ch.c AS cuts FROM (SELECT {ids}, made, unnest(cells[len(cells)]) AS ch FROM {name}_walk WHERE e = m)",
    }


def picked(cands: str, select_by: str = "count", ids: str = IDS) -> str:
    """The chain that stage 1 prefers."""
    order = "n_words, neg_weight, cuts" if select_by == "count" else "neg_weight, n_words, cuts"
    return f"SELECT * FROM {cands} QUALIFY row_number() OVER (PARTITION BY {ids} ORDER BY {order}) = 1"


def probs(kind: str, pairs: str, model: str = "") -> str:
    """lang, h, w, p of the distinct pairs."""
    asked = f"(SELECT DISTINCT lang, h, w FROM {pairs}) t"
    low = f"LEFT JOIN (SELECT lang, w, p FROM unip{model}) u USING (lang, w) LEFT JOIN (SELECT lang, max(p_unk) AS p_unk FROM unip{model} GROUP BY lang) k USING (lang)"
    return {
        "katz": f"SELECT t.lang, t.h, t.w, coalesce(s.p, coalesce(b.backoff, 1.0) * coalesce(u.p, k.p_unk, 0.0)) AS p FROM {asked} LEFT JOIN seen{model} s USING (lang, h, w) LEFT JOIN back{model} b USING (lang, h) {low}",
        "unigram": f"SELECT t.lang, t.h, t.w, coalesce(u.p, k.p_unk, 0.0) AS p FROM {asked} {low}",
        "mle": f"SELECT t.lang, t.h, t.w, coalesce(c / hc, 0.0) AS p FROM {asked} LEFT JOIN bi{model} USING (lang, h, w) LEFT JOIN hist{model} USING (lang, h)",
        "add_one": f"SELECT t.lang, t.h, t.w, (coalesce(c, 0) + 1) / (coalesce(hc, 0) + types) AS p FROM {asked} LEFT JOIN bi{model} USING (lang, h, w) LEFT JOIN hist{model} USING (lang, h) JOIN (SELECT lang, count(DISTINCT w) AS types FROM bi{model} GROUP BY lang) USING (lang)",
    }[kind]


def pairs_of(cands: str, sents: str = "test", ids: str = IDS) -> dict[str, str]:
    """Candidates with their stage-1 rank, and the pairs of their words."""
    words = "list_transform(range(1, len(cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE cuts[i - 1] END) + 1:cuts[i]], ''))"
    return {
        f"{cands}_rank": f"SELECT *, row_number() OVER (PARTITION BY {ids} ORDER BY n_words, neg_weight, cuts) AS nth FROM {cands}",
        f"{cands}_pairs": f"SELECT {ids}, nth, unnest(t[1:len(t) - 1]) AS h, unnest(t[2:len(t)]) AS w FROM (SELECT {ids}, nth, list_concat(['<s>'], {words}, ['</s>']) AS t FROM {cands}_rank JOIN (SELECT {ids}, syl FROM {sents}) USING ({ids}))",
    }


def chosen(name: str, cands: str, kind: str = "katz", model: str = "", pool: str = "beam", ids: str = IDS) -> dict[str, str]:
    """The most probable candidate: fewest zero factors, then the log-sum, then the rank."""
    fewest_only = f"QUALIFY n_words = min(n_words) OVER (PARTITION BY {ids})" if pool == "min_count" else ""
    return {
        f"{name}_p": probs(kind, f"{cands}_pairs", model),
        name: f"""SELECT * FROM (SELECT * FROM {cands}_rank {fewest_only}) JOIN (
            SELECT {ids}, nth, sum(CAST(p <= 0 AS BIGINT)) AS n_zero, sum(CASE WHEN p > 0 THEN ln(p) ELSE 0.0 END) AS logp FROM {cands}_pairs JOIN {name}_p USING (lang, h, w) GROUP BY {ids}, nth) USING ({ids}, nth)
          QUALIFY row_number() OVER (PARTITION BY {ids} ORDER BY n_zero, round(logp, 9) DESC, nth) = 1""",
    }


def paths(sents: str, edge: str = "edges", ids: str = "lang, doc_id, sent_no") -> dict[str, str]:
    return {
        "paths": f"""SELECT {ids}, 0 AS pos, 0 AS n_words, 0 AS neg_weight, CAST([] AS INTEGER[]) AS cuts FROM {sents} UNION ALL
          SELECT {ids}, CAST(e AS INTEGER), n_words + 1, CAST(neg_weight - weight AS INTEGER), list_append(cuts, CAST(e AS INTEGER)) FROM paths JOIN {edge} USING ({ids}) WHERE s = pos""",
        "full_paths": f"SELECT p.* FROM paths p JOIN {sents} t USING ({ids}) WHERE pos = len(t.syl)",
        "best": f"SELECT * FROM full_paths QUALIFY row_number() OVER (PARTITION BY {ids} ORDER BY n_words, neg_weight, cuts) = 1",
    }


PARTS: dict[str, str] = {
    "gold": _gold("documents", "doc_id, lang, source"),
    "train": _once("(doc_id // 20) % 10 <> 9"),
    "test": f"SELECT * FROM ({_once('(doc_id // 20) % 10 = 9')}) ANTI JOIN train USING (lang, words)",
    "traintok": f"SELECT lang, doc_id, sent_no, w, array_to_string(p, '{TSHEG}') AS key, len(p) AS n_syl FROM (SELECT lang, doc_id, sent_no, unnest(words) AS w, unnest(parts) AS p FROM train)",
    "testtok": f"SELECT lang, source, doc_id, sent_no, w, array_to_string(p, '{TSHEG}') AS key, len(p) AS n_syl FROM (SELECT lang, source, doc_id, sent_no, unnest(words) AS w, unnest(parts) AS p FROM test)",
    "goldtok": f"SELECT lang, source, doc_id, sent_no, w, array_to_string(p, '{TSHEG}') AS key, len(p) AS n_syl FROM (SELECT lang, source, doc_id, sent_no, unnest(words) AS w, unnest(parts) AS p FROM gold)",
    "lex": "SELECT lang, key, n_syl, count(*) AS c FROM traintok GROUP BY lang, key, n_syl",
    "edges": edges("test"),
    "tiny": "SELECT * FROM test WHERE len(syl) <= 8",
    "tinyedges": "SELECT * FROM edges SEMI JOIN tiny USING (lang, doc_id, sent_no)",
    "pad": "SELECT lang, list_concat(['<s>'], words, ['</s>']) AS t FROM train",
    "bi": "SELECT lang, h, w, count(*) AS c FROM (SELECT lang, unnest(t[1:len(t) - 1]) AS h, unnest(t[2:len(t)]) AS w FROM pad) GROUP BY lang, h, w",
    "uni": "SELECT lang, w, count(*) AS c FROM (SELECT lang, unnest(t[2:len(t)]) AS w FROM pad) GROUP BY lang, w",
    "testpair": "SELECT lang, doc_id, sent_no, unnest(t[1:len(t) - 1]) AS h, unnest(t[2:len(t)]) AS w FROM (SELECT *, list_concat(['<s>'], words, ['</s>']) AS t FROM test)",
    **katz(5),
    **{k: v for k, v in paths("tiny", "tinyedges").items() if k != "best"},
    **fewest("test", "edges", "best"),
    **beam("cands"),
    **pairs_of("cands"),
    **chosen("katz", "cands"),
}
_ORDER = list(PARTS)


def sql(select: str, *names: str, recursive: bool = False, heavy: bool = False, keyed: tuple[str, ...] = (), **extra: str) -> str:
    """WITH the named parts and what they need, in order, then extra parts (heavy: each worked out once; keyed: names of fewest()), then select."""
    needs = {"train": ["gold"], "test": ["gold", "train"], "traintok": ["train"], "testtok": ["test"], "goldtok": ["gold"], "lex": ["traintok"], "edges": ["test", "lex"], "tiny": ["test"], "tinyedges": ["edges", "tiny"], "pad": ["train"], "bi": ["pad"], "uni": ["pad"], "testpair": ["test"], "coc": ["bi"], "disc": ["coc"], "hist": ["bi"], "seen": ["hist", "disc"], "unip": ["uni"], "back": ["seen", "unip"], "paths": ["tinyedges"], "full_paths": ["paths"], "best_walk": ["edges"], "best": ["best_walk"], "cands_into": ["edges"], "cands_walk": ["cands_into"], "cands": ["cands_walk"], "cands_rank": ["cands"], "cands_pairs": ["cands_rank"], "katz_p": ["cands_pairs", "seen", "back", "unip"], "katz": ["katz_p"]}
    want: set[str] = set()
    todo = list(names)
    while todo:
        x = todo.pop()
        if x not in want:
            want.add(x)
            todo += needs.get(x, [])
    walks = {f"{x}_walk": f"{x}_walk({IDS}, pos, n_words, neg_weight, cuts) USING KEY ({IDS}, pos)" for x in ("best", *keyed)}

    def part(k: str, v: str) -> str:
        loose = k == "paths" or k.endswith("_walk") or k in extra and not heavy
        return f"{walks.get(k, k)} AS {'' if loose else 'MATERIALIZED '}({v})"

    parts = [part(x, PARTS[x]) for x in _ORDER if x in want and x not in extra] + [part(k, v) for k, v in extra.items()]
    again = recursive or any(x == "paths" or x.endswith("_walk") for x in [*want, *extra])
    return f"WITH {'RECURSIVE ' if again else ''}{', '.join(parts)} {select}" if parts else select
