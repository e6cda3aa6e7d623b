"""SQL twins: named common table expressions for an independent engine (DuckDB), put together on demand."""

from __future__ import annotations

import re

from affixlm.operators import gold as G
from affixlm.operators import text as T


def _case(make, other: str = "NULL") -> str:
    return "CASE lang " + " ".join(f"WHEN '{g}' THEN {make(g)}" for g in G.PREFIXES) + f" ELSE {other} END"


def _rule(i: int) -> str:
    return _case(lambda g: f"regexp_extract(word, '{G.rule(g)}', {i})", "''")


def _pieces(column: str, lists: dict) -> str:
    return _case(lambda g: f"regexp_extract_all({column}, '{G.alternation(lists[g])}')", "[]")


_PIVOT = "(" + " OR ".join(f"(lang = '{g}' AND word = '{w}')" for g, w in G.PIVOTS.items()) + ")"
_KNOWN = "lang IN (" + ", ".join(f"'{g}'" for g in G.PREFIXES) + ")"
_CLASS = lambda x: "CASE " + " ".join(f"WHEN {x} IN ({', '.join(repr(v) for v in m)}) THEN '{n}'" for n, m in G.TAG_CLASSES) + " ELSE 'STM' END"
_MORPHS = "list_concat(list_concat(list_transform(prefixes, lambda x: x || '#'), [stem]), list_transform(suffixes, lambda x: '+' || x))"
_FUNCTION = "(length(word) <= 3 OR " + " OR ".join(f"(lang = '{g}' AND word IN ({', '.join(repr(x) for x in v)}))" for g, v in G.PREFIXES.items()) + ")"


def gold_sql(source: str, pivot: bool = True) -> str:
    whole = f"(length(word) <= 3 OR NOT {_KNOWN}" + (f" OR ({_PIVOT} AND (prev IS NULL OR length(prev) > 3)))" if pivot else ")")
    return f"""SELECT *, array_to_string({_MORPHS}, ' ') AS split FROM (
      SELECT * EXCLUDE (w, g1, g3), CASE WHEN w THEN [] ELSE {_pieces('g1', G.PREFIXES)} END AS prefixes, CASE WHEN w THEN word ELSE {_rule(2)} END AS stem, CASE WHEN w THEN [] ELSE {_pieces('g3', G.SUFFIXES)} END AS suffixes
      FROM (SELECT *, {whole} AS w, {_rule(1)} AS g1, {_rule(3)} AS g3 FROM {source}))"""


TAGS = f"""list_concat(list_concat(list_transform(prefixes, lambda x: 'PRE'), [CASE WHEN {_FUNCTION} THEN 'FUN' WHEN {_PIVOT} AND stem = word THEN 'ADV' WHEN {_PIVOT} THEN 'NOM' WHEN len(suffixes) > 0 THEN {_CLASS('suffixes[-1]')} ELSE 'STM' END]), list_transform(suffixes, lambda x: 'SUF_' || ({_CLASS('x')})))"""

SIZES = "least(28449, total // 8) AS test_n, least(10000, total // 16) AS dev_n"


def ctes(seed: int = 10_000, lang: str | None = "en", role: str = "test", unknown: str = "hapax", filtered: bool = True, how: str = "any", mode: str = "bigram", extra: str | None = None) -> dict[str, str]:
    """All expressions, each after those it uses."""
    only = f" AND lang = '{lang}'" if lang else ""
    inside = {"seed": f"pos < {seed}", "dev": "pos >= total - test_n - dev_n AND pos < total - test_n", "test": "pos >= total - test_n"}
    lower = lambda t, p: {
        f"{p}h2": f"SELECT lang, a, b, sum(n) AS h2 FROM {t} GROUP BY ALL", f"{p}c2": f"SELECT lang, b, m, sum(n) AS c2 FROM {t} GROUP BY ALL",
        f"{p}h1": f"SELECT lang, b, sum(n) AS h1 FROM {t} GROUP BY ALL", f"{p}c1": f"SELECT lang, m, sum(n) AS c1 FROM {t} GROUP BY ALL", f"{p}tot": f"SELECT lang, sum(n) AS total, count(DISTINCT m) AS v FROM {t} GROUP BY ALL"}
    wide = lambda t, p: f"SELECT * FROM {t} JOIN {p}h2 USING (lang, a, b) JOIN {p}c2 USING (lang, b, m) JOIN {p}h1 USING (lang, b) JOIN {p}c1 USING (lang, m) JOIN {p}tot USING (lang)"
    events = lambda t: f"SELECT lang, coalesce(lag(m, 2) OVER w, '<s>') AS a, coalesce(lag(m, 1) OVER w, '<s>') AS b, m FROM {t} WINDOW w AS (PARTITION BY lang, h, sent_no ORDER BY tok_no, k)"
    surfaces = "SELECT DISTINCT lang, side, surface FROM aff" + (f" UNION SELECT lang, side, surface FROM ({extra})" if extra else "")
    c = {
        "docs": "SELECT lang, md5(text) AS h, min(doc_id) AS doc_id, min(text) AS text, count(*) AS copies FROM documents WHERE text IS NOT NULL GROUP BY lang, md5(text)",
        "sents0": f"SELECT lang, h, doc_id, unnest(range(len(p))) AS sent_no, unnest(p) AS sentence FROM (SELECT *, string_split_regex(text, '{T.SENTENCE_BREAK}') AS p FROM docs)",
        "sents": f"SELECT * FROM (SELECT lang, h, doc_id, sent_no, regexp_extract_all(lower(sentence), '{T.LETTERS}') AS words FROM sents0) WHERE len(words) > 0",
        "tok": "SELECT lang, h, sent_no, unnest(range(len(words))) AS tok_no, unnest(words) AS word, unnest(list_slice(list_prepend(NULL, words), 1, len(words))) AS prev FROM sents",
        "pos": f"SELECT *, {SIZES} FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY h, sent_no, tok_no) - 1 AS pos, count(*) OVER (PARTITION BY lang) AS total FROM tok)",
        "seedtok": f"SELECT * FROM pos WHERE {inside['seed']}{only}",
        "gseed": gold_sql("seedtok"),
        "testtok": f"SELECT * FROM pos WHERE {inside[role]}{only}",
        "gtest": gold_sql("testtok"),
        "morph": f"SELECT lang, h, sent_no, tok_no, unnest(range(len(x))) AS k, unnest(x) AS m FROM (SELECT *, {_MORPHS} AS x FROM gseed)",
        "ev": events("morph"),
        "c3": "SELECT lang, a, b, m, count(*) AS n FROM ev GROUP BY ALL",
        **lower("c3", ""),
        "hapax": "SELECT lang, m FROM c3 WHERE m NOT LIKE '%#' AND m NOT LIKE '+%' GROUP BY ALL HAVING sum(n) = 1",
        "morphu": "SELECT morph.* REPLACE (CASE WHEN hapax.m IS NOT NULL THEN '<unk>' ELSE morph.m END AS m) FROM morph LEFT JOIN hapax ON morph.lang = hapax.lang AND morph.m = hapax.m",
        "evu": events("morphu"),
        "c3u": "SELECT lang, a, b, m, sum(n) AS n FROM (SELECT * FROM c3 UNION ALL SELECT lang, a, b, m, count(*) FROM evu WHERE '<unk>' IN (a, b, m) GROUP BY ALL) GROUP BY ALL" if unknown == "hapax" else "SELECT * FROM c3 UNION ALL SELECT DISTINCT lang, a, b, '<unk>', 1 FROM c3",
        **lower("c3u", "u"),
        "votes": f"SELECT *, CASE WHEN r3 >= r2 AND r3 >= r1 THEN 3 WHEN r2 >= r1 THEN 2 ELSE 1 END AS o, CASE WHEN h2 >= 100 THEN 5 WHEN h2 >= 10 THEN 4 WHEN h2 >= 4 THEN 3 WHEN h2 >= 2 THEN 2 WHEN h2 >= 1 THEN 1 ELSE 0 END AS bucket FROM (SELECT *, CASE WHEN h2 > 1 THEN (n - 1) / (h2 - 1) ELSE 0 END AS r3, CASE WHEN h1 > 1 THEN (c2 - 1) / (h1 - 1) ELSE 0 END AS r2, CASE WHEN total > 1 THEN (c1 - 1) / (total - 1) ELSE 0 END AS r1 FROM ({wide('c3', '')}))",
        "lam": "SELECT lang, sum(n) FILTER (o = 1) / sum(n) AS l1, sum(n) FILTER (o = 2) / sum(n) AS l2, sum(n) FILTER (o = 3) / sum(n) AS l3 FROM votes GROUP BY lang",
        "runs": "SELECT lang, 'p' AS side, prefixes AS pieces FROM gseed WHERE len(prefixes) > 0 UNION ALL SELECT lang, 's', suffixes FROM gseed WHERE len(suffixes) > 0",
        "aff": "SELECT lang, side, array_to_string(pieces, '') AS surface, pieces, count(*) AS n FROM runs GROUP BY ALL",
        "att": "SELECT DISTINCT lang, side, pieces[i] AS x, pieces[i + 1] AS y FROM (SELECT *, unnest(range(1, len(pieces))) AS i FROM runs WHERE len(pieces) > 1)",
        "surf": surfaces,
        "comp0": "SELECT lang, side, surface, string_split(array_to_string(list_transform(range(1, length(surface) + 1), lambda i: substr(surface, i, 1) || CASE WHEN i < length(surface) AND (mask >> (i - 1)) & 1 = 1 THEN chr(1) ELSE '' END), ''), chr(1)) AS pieces FROM (SELECT *, unnest(range(CAST(pow(2, length(surface) - 1) AS BIGINT))) AS mask FROM surf)" if how != "none" else "SELECT lang, side, surface, [surface] AS pieces FROM surf",
        "joint0": "SELECT *, pieces[i] AS x, pieces[i + 1] AS y FROM (SELECT *, unnest(range(1, len(pieces))) AS i FROM comp0 WHERE len(pieces) > 1)",
        "compf": "SELECT * FROM comp0 WHERE NOT EXISTS (SELECT 1 FROM joint0 j WHERE j.lang = comp0.lang AND j.side = comp0.side AND j.surface = comp0.surface AND j.pieces = comp0.pieces AND NOT EXISTS (SELECT 1 FROM att WHERE att.lang = j.lang AND att.side = j.side AND att.x = j.x AND att.y = j.y))" if mode == "bigram" else "SELECT * FROM comp0 WHERE EXISTS (SELECT 1 FROM runs r WHERE r.lang = comp0.lang AND r.side = comp0.side AND r.pieces = comp0.pieces)",
        "comp": "SELECT * FROM compf" if filtered else "SELECT * FROM comp0",
        "types": "SELECT DISTINCT lang, word FROM testtok",
        "match": "SELECT t.lang, word, side, surface FROM types t JOIN surf s ON t.lang = s.lang AND length(s.surface) < length(word) AND ((side = 'p' AND starts_with(word, surface)) OR (side = 's' AND ends_with(word, surface)))",
        "found": "SELECT lang, word, side, surface, pieces FROM match JOIN comp USING (lang, side, surface)",
        "heads": "SELECT lang, word, pieces, length(surface) AS z FROM found WHERE side = 'p' UNION ALL SELECT lang, word, [], 0 FROM types",
        "tails": "SELECT lang, word, pieces, length(surface) AS z FROM found WHERE side = 's' UNION ALL SELECT lang, word, [], 0 FROM types",
        "cand": f"SELECT *, array_to_string({_MORPHS}, ' ') AS split FROM (SELECT p.lang, p.word, p.pieces AS prefixes, substr(p.word, p.z + 1, length(p.word) - p.z - s.z) AS stem, s.pieces AS suffixes FROM heads p JOIN tails s ON p.lang = s.lang AND p.word = s.word AND (p.z + s.z <= length(p.word) - 1 OR p.z + s.z = 0))",
        "vocab": "SELECT DISTINCT lang, m FROM c3u WHERE m <> '<unk>'",
        "read": "SELECT c.*, v.m IS NOT NULL AS known, list_concat(list_concat(list_transform(prefixes, lambda x: x || '#'), [CASE WHEN v.m IS NOT NULL THEN stem ELSE '<unk>' END]), list_transform(suffixes, lambda x: '+' || x)) AS x FROM cand c LEFT JOIN vocab v ON v.lang = c.lang AND v.m = c.stem",
        "step": "SELECT lang, word, split, CASE WHEN i < 3 THEN '<s>' ELSE x[i - 2] END AS a, CASE WHEN i < 2 THEN '<s>' ELSE x[i - 1] END AS b, x[i] AS m FROM (SELECT *, unnest(range(1, len(x) + 1)) AS i FROM read)",
        "need": "SELECT DISTINCT lang, a, b, m FROM step",
        "prob": prob_sql("need"),
        "iso": "SELECT * EXCLUDE (slp), round(slp + CASE WHEN known THEN 0 ELSE ln(1e-9) END, 6) AS score FROM (SELECT r.lang, r.word, r.prefixes, r.stem, r.suffixes, r.split, len(r.x) AS n_morphs, r.known, sum(ln(q.p)) AS slp FROM read r JOIN step s ON s.lang = r.lang AND s.word = r.word AND s.split = r.split JOIN prob q ON q.lang = s.lang AND q.a = s.a AND q.b = s.b AND q.m = s.m GROUP BY ALL)",
        "best": "SELECT *, row_number() OVER (PARTITION BY lang, word ORDER BY score DESC, n_morphs, split) AS rank FROM iso",
        "cmp": "SELECT g.lang, g.h, g.pos, g.word, g.stem, g.split AS gold, b.split AS predicted, CASE WHEN g.split IS DISTINCT FROM b.split THEN 1 ELSE 0 END AS wrong FROM gtest g LEFT JOIN best b ON b.lang = g.lang AND b.word = g.word AND b.rank = 1",
        "mfs": "SELECT *, row_number() OVER (PARTITION BY lang, word ORDER BY n DESC, z, split) AS rank FROM (SELECT lang, word, split, len(prefixes) + len(suffixes) + 1 AS z, count(*) AS n FROM gseed GROUP BY ALL)",
        "cmpb": "SELECT g.lang, g.h, g.pos, g.word, g.stem, g.split AS gold, coalesce(b.split, g.word) AS predicted, CASE WHEN g.split <> coalesce(b.split, g.word) THEN 1 ELSE 0 END AS wrong FROM gtest g LEFT JOIN mfs b ON b.lang = g.lang AND b.word = g.word AND b.rank = 1",
    }
    return c


def prob_sql(source: str, weights: str = "lam", p: str = "u", table: str = "c3u") -> str:
    return f"""SELECT lang, a, b, m, CASE WHEN h2 > 0 THEN l3 * p3 + CASE WHEN h1 > 0 THEN l2 * p2 + l1 * p1 ELSE (l1 + l2) * p1 END WHEN h1 > 0 AND l1 + l2 > 0 THEN (l2 * p2 + l1 * p1) / (l1 + l2) ELSE p1 END AS p FROM (
      SELECT s.*, h2, h1, l1, l2, l3, coalesce(t.n / h2, 0) AS p3, coalesce(c2 / h1, 0) AS p2, coalesce(c1 / total, 1 / (total + v)) AS p1
      FROM {source} s LEFT JOIN {table} t USING (lang, a, b, m) LEFT JOIN {p}h2 USING (lang, a, b) LEFT JOIN {p}c2 USING (lang, b, m) LEFT JOIN {p}h1 USING (lang, b) LEFT JOIN {p}c1 USING (lang, m) JOIN {p}tot USING (lang) JOIN {weights} USING (lang))"""


def sql(final: str, last: str, **options) -> str:
    """The statement `final` after all expressions up to `last`, unused ones left out."""
    c = ctes(**options)
    names, used, todo = list(c), set(), [last, *re.findall(r"\w+", final)]
    while todo:
        x = todo.pop()
        if x in c and x not in used:
            used.add(x)
            todo += [w for w in re.findall(r"\w+", c[x]) if w in c]
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({c[n]})" for n in names if n in used) + "\n" + final
