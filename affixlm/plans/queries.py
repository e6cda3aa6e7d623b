"""Queries of the methods, baselines and measures, each beside its SQL twin where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from affixlm.operators import acquire, affixes, bootstrap, decode, evaluate, joint, split
from affixlm.operators import gold as G
from affixlm.operators import lm as L
from affixlm.operators import text as T
from affixlm.sources.io import at_hand, once, stored

from .sqltwins import TAGS, gold_sql, prob_sql, sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, last: str = "", **options):
    def keep(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = sql(oracle, last, **options) if last else oracle
        return f

    return keep


class Corpus:
    """The cuts of the documents table that the queries share."""

    def __init__(self, spark: SparkSession, sf_dir: str, lang: str | None = "en", seed: int = 10_000):
        self.spark, self.sf_dir, self.lang, self.seed = spark, sf_dir, lang, seed
        self.docs = T.dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
        self.sents = T.sentence_arrays(self.docs if lang is None else self.docs.where(F.col("lang") == lang))
        self._kept: dict[str, DataFrame] = {}

    @property
    def placed(self) -> DataFrame:
        """All sentences with their places, ordered by language and place. The queries of a session share the table of all languages, if one has asked for it, else one of each language asked for: places don't depend on other languages."""
        inputs = [f"{self.sf_dir}/documents.parquet"]
        if self.lang is not None and (every := at_hand(self.spark, inputs, "placed")) is not None:
            return every.where(F.col("lang") == self.lang)

        def make() -> DataFrame:
            docs = self.spark.read.parquet(inputs[0])
            return split.place(docs if self.lang is None else docs.where(F.col("lang") == self.lang))

        return once(self.spark, inputs, "placed" if self.lang is None else f"placed {self.lang}", make, lambda df: [df])

    def tokens(self, role: str | None = None) -> DataFrame:
        """Words with their places; of a role, only the sentences that it touches are opened."""
        if role is None:
            return T.tokens(self.placed).withColumn("pos", F.col("start") + F.col("tok_no"))
        a, b = split.interval(role, self.seed)
        met = self.placed.where((F.col("start") < b) & (F.col("start") + F.size("words") > a))
        return T.tokens(met).withColumn("pos", F.col("start") + F.col("tok_no")).where((F.col("pos") >= a) & (F.col("pos") < b))

    def gold_all(self) -> DataFrame:
        return G.split(self.tokens())

    def kept(self, name: str, make: Callable[[], DataFrame]) -> DataFrame:
        """What several steps of a query share is written once."""
        if name not in self._kept:
            self._kept[name] = stored(make())
        return self._kept[name]

    def gold(self, role: str = "seed") -> DataFrame:
        return self.kept(f"gold {role}", lambda: G.split(self.tokens(role)))

    def sentences(self, role: str) -> DataFrame:
        return self.kept(f"sentences {role}", lambda: split.portion(self.placed, split.interval(role, self.seed)))


# ---- text and cuts


@query("SELECT lang, h, sent_no, length(sentence) AS n FROM sents0", "sents0")
def sentences(spark, sf):
    return T.sentences(T.dedup(spark.read.parquet(f"{sf}/documents.parquet"))).select("lang", "h", "sent_no", F.length("sentence").alias("n"))


@query("SELECT lang, count(*) AS tokens, count(DISTINCT word) AS types FROM tok GROUP BY lang", "tok")
def tokens_by_lang(spark, sf):
    return T.tokens(Corpus(spark, sf, None).sents).groupBy("lang").agg(F.count("*").alias("tokens"), F.countDistinct("word").alias("types"))


@query("SELECT lang, word, count(*) AS n FROM tok GROUP BY ALL", "tok")
def token_freq(spark, sf):
    return T.tokens(Corpus(spark, sf, None).sents).groupBy("lang", "word").agg(F.count("*").alias("n"))


@query("SELECT lang, len(words) AS words, count(*) AS n FROM sents GROUP BY ALL", "sents")
def sentence_lengths(spark, sf):
    return Corpus(spark, sf, None).sents.groupBy("lang", F.size("words").alias("words")).agg(F.count("*").alias("n"))


@query("SELECT lang, sum(len(w)) AS tokens, sum(len(list_filter(w, lambda x: NOT regexp_matches(x, '\\p{L}')))) AS marks FROM (SELECT lang, regexp_extract_all(lower(sentence), '\\p{L}+|[^\\p{L}\\s]') AS w FROM sents0) GROUP BY lang", "sents0")
def tokens_with_punctuation(spark, sf):
    w = T.words(F.col("sentence"), mode="keep_punct")
    rows = T.sentences(T.dedup(spark.read.parquet(f"{sf}/documents.parquet"))).select("lang", w.alias("w"))
    return rows.groupBy("lang").agg(F.sum(F.size("w")).alias("tokens"), F.sum(F.size(F.filter("w", lambda x: ~x.rlike(r"\p{L}")))).alias("marks"))


@query(f"SELECT lang, word, n, split FROM ({gold_sql('(SELECT lang, word, NULL AS prev, count(*) AS n FROM tok GROUP BY lang, word)', False)})", "tok")
def gold_types(spark, sf):
    types = T.tokens(Corpus(spark, sf, None).sents).groupBy("lang", "word").agg(F.count("*").alias("n")).withColumn("prev", F.lit(None).cast("string"))
    return G.split(types, pivot=False).select("lang", "word", "n", G.render().alias("split"))


@query(f"SELECT lang, word, split, count(*) AS n FROM ({gold_sql('pos')}) WHERE word IN ('ther', 'enen', 'aiment', 'ciónar') GROUP BY ALL", "pos")
def gold_pivot(spark, sf):
    words = list(G.PIVOTS.values())
    return G.split(Corpus(spark, sf, None).tokens().where(F.col("word").isin(words))).groupBy("lang", "word", G.render().alias("split")).agg(F.count("*").alias("n"))


@query("""SELECT lang, role, part, count(*) AS n FROM (SELECT lang, CASE WHEN pos < 10000 THEN 'seed' WHEN pos >= total - test_n THEN 'test' WHEN pos >= total - test_n - dev_n THEN 'dev' ELSE 'raw' END AS role,
  CASE WHEN pos < 10000 OR pos >= total - test_n - dev_n THEN 0 WHEN pos < 10000 + (total - test_n - dev_n - 10000) // 2 THEN 0 ELSE 1 END AS part FROM pos) GROUP BY ALL""", "pos")
def split_sizes(spark, sf):
    return split.assign(Corpus(spark, sf, None).placed, 10_000, 2)


# ---- affixes and candidates


@query("SELECT lang, side, surface, array_to_string(pieces, ' ') AS pieces, n FROM aff", "aff", lang=None)
def affix_table(spark, sf):
    return affixes.from_seed(Corpus(spark, sf, None).gold()).select("lang", "side", "surface", F.array_join("pieces", " ").alias("pieces"), "n")


EXTRA = "SELECT l AS lang, s AS side, f AS surface FROM (VALUES " + ", ".join(f"('{g}', '{s}', '{x}{y}')" for g in G.PREFIXES for s, v in (("p", G.PREFIXES[g]), ("s", G.SUFFIXES[g])) for x in v for y in ["", *v]) + ") e(l, s, f)"


def extra_affixes(spark: SparkSession) -> DataFrame:
    """The second affix source: all runs of one and two pieces."""
    rows = [(g, s, x + y) for g in G.PREFIXES for s, v in (("p", G.PREFIXES[g]), ("s", G.SUFFIXES[g])) for x in v for y in ["", *v]]
    return spark.createDataFrame(rows, "lang string, side string, surface string").distinct()


@query("SELECT lang, side, surface FROM surf", "surf", lang=None, extra=EXTRA)
def affix_table_extended(spark, sf):
    return affixes.extend(affixes.from_seed(Corpus(spark, sf, None).gold()), extra_affixes(spark))


@query("SELECT lang, word, side, surface FROM match", "match")
def affix_matches(spark, sf):
    c = Corpus(spark, sf)
    types = T.tokens(c.sentences("test")).select("lang", "word").distinct()
    return affixes.match(types, affixes.from_seed(c.gold()))


@query("SELECT lang, side, surface, array_to_string(pieces, ' ') AS pieces FROM comp0", "comp0")
def affix_compositions(spark, sf):
    return affixes.compositions(affixes.from_seed(Corpus(spark, sf).gold())).select("lang", "side", "surface", F.array_join("pieces", " ").alias("pieces"))


@query("SELECT lang, side, x, y FROM att", "att", lang=None)
def attested_affix_pairs(spark, sf):
    return affixes.attested(Corpus(spark, sf, None).gold())


def _candidates(c: Corpus, filtered: bool = True, mode: str = "bigram", how: str = "any", extra: DataFrame | None = None, role: str = "test") -> DataFrame:
    cfg = bootstrap.Config(seed=c.seed, filtered=filtered, filter_mode=mode, subsplit=how)
    types = T.tokens(c.sentences(role)).select("lang", "word").distinct()
    comps = c.kept(f"comps {filtered} {mode} {how} {extra is None}", lambda: bootstrap.compositions(c.gold(), cfg, extra))
    return affixes.candidates(types, comps)


def _shown(cands: DataFrame) -> DataFrame:
    return cands.select("lang", "word", "stem", G.render().alias("split"))


@query("SELECT lang, word, stem, split FROM cand", "cand", filtered=False)
def candidates_raw(spark, sf):
    return _shown(_candidates(Corpus(spark, sf), False))


@query("SELECT lang, word, stem, split FROM cand", "cand")
def candidates_filtered(spark, sf):
    return _shown(_candidates(Corpus(spark, sf)))


@query("SELECT lang, word, stem, split FROM cand", "cand", mode="sequence")
def candidates_sequence(spark, sf):
    return _shown(_candidates(Corpus(spark, sf), True, "sequence"))


_FLAT = "CASE WHEN len(prefixes) > 0 THEN array_to_string(prefixes, '') || '# ' ELSE '' END || stem || CASE WHEN len(suffixes) > 0 THEN ' +' || array_to_string(suffixes, '') ELSE '' END"


@query(f"SELECT DISTINCT lang, word, {_FLAT} AS flat FROM cand", "cand")
def flat_segmentation(spark, sf):
    return _candidates(Corpus(spark, sf)).select("lang", "word", G.flat().alias("flat")).distinct()


# ---- model


def _stream(c: Corpus) -> DataFrame:
    return L.stream(c.gold())


def _model(c: Corpus) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(seed counts, counts with the unknown class, leave-one-out weights)."""
    s = c.kept("stream", lambda: _stream(c))
    c3 = c.kept("c3", lambda: L.count(s))
    return c3, c.kept("full", lambda: L.with_unknown(c3, s)), c.kept("weights", lambda: L.leave_one_out(c3))


@query("SELECT lang, h, sent_no, '<s> <s> ' || string_agg(m, ' ' ORDER BY tok_no, k) AS morphs FROM morph GROUP BY ALL", "morph")
def morpheme_stream(spark, sf):
    return _stream(Corpus(spark, sf)).select("lang", "h", "sent_no", F.array_join("morphs", " ").alias("morphs"))


@query("SELECT lang, m, c1 FROM c1", "c1", lang=None)
def unigrams(spark, sf):
    return L.lower(L.count(_stream(Corpus(spark, sf, None))))["c1"]


@query("SELECT lang, b, m, c2 FROM c2", "c2", lang=None)
def bigrams(spark, sf):
    return L.lower(L.count(_stream(Corpus(spark, sf, None))))["c2"]


@query("SELECT lang, a, b, m, n FROM c3", "c3", lang=None)
def trigrams(spark, sf):
    return L.count(_stream(Corpus(spark, sf, None)))


@query("SELECT lang, a, b, m, round(n / h2, 6) AS p3, round(c2 / h1, 6) AS p2, round(c1 / total, 6) AS p1 FROM votes", "votes")
def lm_ml(spark, sf):
    return L.relative(L.count(_stream(Corpus(spark, sf)))).select("lang", "a", "b", "m", *[F.round(p, 6).alias(p) for p in ("p3", "p2", "p1")])


FIXED = (0.1, 0.3, 0.6)


@query("SELECT lang, a, b, m, round(0.6 * n / h2 + 0.3 * c2 / h1 + 0.1 * c1 / total, 6) AS p FROM votes", "votes")
def lm_fixed_lambda(spark, sf):
    c3 = L.count(_stream(Corpus(spark, sf)))
    weights = spark.createDataFrame([("en", *FIXED)], "lang string, l1 double, l2 double, l3 double")
    return L.scored(c3.select("lang", "a", "b", "m"), c3, weights).select("lang", "a", "b", "m", F.round("p", 6).alias("p"))


@query("SELECT lang, round(l1, 6) AS l1, round(l2, 6) AS l2, round(l3, 6) AS l3 FROM lam", "lam", lang=None)
def lambda_loo(spark, sf):
    return L.leave_one_out(L.count(_stream(Corpus(spark, sf, None)))).select("lang", *[F.round(x, 6).alias(x) for x in ("l1", "l2", "l3")])


@query("SELECT lang, bucket, round(coalesce(sum(n) FILTER (o = 1), 0) / sum(n), 6) AS l1, round(coalesce(sum(n) FILTER (o = 2), 0) / sum(n), 6) AS l2, round(coalesce(sum(n) FILTER (o = 3), 0) / sum(n), 6) AS l3 FROM votes GROUP BY ALL", "votes", lang=None)
def lambda_bucketed(spark, sf):
    return L.leave_one_out(L.count(_stream(Corpus(spark, sf, None))), ["bucket"]).select("lang", "bucket", *[F.round(x, 6).alias(x) for x in ("l1", "l2", "l3")])


def _em_sql() -> str:
    base = sql("SELECT 1 FROM c3", "h2").rsplit("\n", 1)[0]
    base = base.replace("WITH ", "WITH RECURSIVE ", 1)
    ev = "SELECT ev0.* FROM (SELECT lang, h, sent_no, coalesce(lag(m, 2) OVER w, '<s>') AS a, coalesce(lag(m, 1) OVER w, '<s>') AS b, m FROM morph WINDOW w AS (PARTITION BY lang, h, sent_no ORDER BY tok_no, k)) ev0"
    return base + f""", evs AS ({ev}), cutat AS (SELECT lang, h, sent_no, row_number() OVER (PARTITION BY lang ORDER BY h, sent_no) AS r, count(*) OVER (PARTITION BY lang) AS s FROM (SELECT DISTINCT lang, h, sent_no FROM evs)),
 held AS (SELECT lang, a, b, m, count(*) AS n FROM evs JOIN cutat USING (lang, h, sent_no) WHERE r > s - s // 10 GROUP BY ALL), rest AS (SELECT lang, a, b, m, count(*) AS n FROM evs JOIN cutat USING (lang, h, sent_no) WHERE r <= s - s // 10 GROUP BY ALL),
 q AS (SELECT * FROM (SELECT h0.lang, h0.n, coalesce(t.n / (SELECT sum(n) FROM rest x WHERE x.a = h0.a AND x.b = h0.b), 0) AS p3, coalesce((SELECT sum(n) FROM rest x WHERE x.b = h0.b AND x.m = h0.m) / (SELECT sum(n) FROM rest x WHERE x.b = h0.b), 0) AS p2, coalesce((SELECT sum(n) FROM rest x WHERE x.m = h0.m) / (SELECT sum(n) FROM rest), 0) AS p1 FROM held h0 LEFT JOIN rest t USING (lang, a, b, m)) WHERE p1 > 0),
 it(i, l1, l2, l3) AS (SELECT 0, 1 / 3.0::DOUBLE, 1 / 3.0::DOUBLE, 1 / 3.0::DOUBLE UNION ALL SELECT i + 1, s1 / (s1 + s2 + s3), s2 / (s1 + s2 + s3), s3 / (s1 + s2 + s3) FROM (SELECT i, sum(n * l1 * p1 / (l1 * p1 + l2 * p2 + l3 * p3)) AS s1, sum(n * l2 * p2 / (l1 * p1 + l2 * p2 + l3 * p3)) AS s2, sum(n * l3 * p3 / (l1 * p1 + l2 * p2 + l3 * p3)) AS s3 FROM it, q WHERE i < 8 GROUP BY i, l1, l2, l3))
 SELECT 'en' AS lang, round(l1, 6) AS l1, round(l2, 6) AS l2, round(l3, 6) AS l3 FROM it WHERE i = 8"""


def _held_out(c: Corpus) -> tuple[DataFrame, DataFrame]:
    """Streams of the seed without its last tenth of sentences, and of that tenth."""
    s = _stream(c)
    order = Window.partitionBy("lang").orderBy("h", "sent_no")  # the seed is bounded
    ranked = s.withColumn("r", F.row_number().over(order)).withColumn("s", F.count("*").over(Window.partitionBy("lang")))
    cut = F.col("s") - F.floor(F.col("s") / 10)
    return ranked.where(F.col("r") <= cut), ranked.where(F.col("r") > cut)


@query()
def lambda_em(spark, sf):
    rest, held = _held_out(Corpus(spark, sf))
    weights, _ = L.em(L.count(rest), L.count(held), iters=8, tol=0.0)
    return spark.createDataFrame([(g, *v) for g, v in weights.items()], "lang string, l1 double, l2 double, l3 double").select("lang", *[F.round(x, 6).alias(x) for x in ("l1", "l2", "l3")])


ORACLES["lambda_em"] = _em_sql()


@query("SELECT lang, a, b, m, n FROM c3u WHERE '<unk>' IN (a, b, m)", "c3u")
def unk_counts(spark, sf):
    return _model(Corpus(spark, sf))[1].where(F.lit(L.UNKNOWN).isin(F.col("a"), F.col("b"), F.col("m")))


@query("SELECT lang, k, count(*) FILTER (n >= k) AS trigrams, coalesce(sum(n) FILTER (n >= k), 0) AS events FROM c3, (VALUES (1), (2), (3), (5)) t(k) GROUP BY ALL", "c3")
def lm_pruned_size(spark, sf):
    c3 = L.count(_stream(Corpus(spark, sf)))
    each = [L.prune(c3, k).groupBy("lang").agg(F.count("*").alias("trigrams"), F.sum("n").alias("events")).select("lang", F.lit(k).alias("k"), "trigrams", "events") for k in (1, 2, 3, 5)]
    return each[0].union(each[1]).union(each[2]).union(each[3])


@query("SELECT lang, sum(n) AS events, round(sum(n * ln(p)), 4) AS log_likelihood, round(exp(-sum(n * ln(p)) / sum(n)), 4) AS perplexity FROM (SELECT lang, a, b, m, n, p FROM (SELECT lang, a, b, m, count(*) AS n FROM tev GROUP BY ALL) JOIN tprob USING (lang, a, b, m)) GROUP BY lang")
def perplexity(spark, sf):
    c = Corpus(spark, sf)
    _, full, weights = _model(c)
    known = bootstrap.stems_of(full)
    events = bootstrap.recount(c.gold("dev"), known)
    return evaluate.perplexity(L.scored(events, full, weights))


_dev = sql("SELECT 1 FROM c3u, lam, gtest, vocab", "vocab", role="dev").rsplit("\n", 1)[0]
ORACLES["perplexity"] = _dev + """, dmorph AS (SELECT g.lang, h, sent_no, tok_no, unnest(range(len(prefixes) + len(suffixes) + 1)) AS k, unnest(list_concat(list_concat(list_transform(prefixes, lambda x: x || '#'), [CASE WHEN v.m IS NULL THEN '<unk>' ELSE stem END]), list_transform(suffixes, lambda x: '+' || x))) AS m FROM gtest g LEFT JOIN vocab v ON v.lang = g.lang AND v.m = g.stem),
 tev AS (SELECT lang, coalesce(lag(m, 2) OVER w, '<s>') AS a, coalesce(lag(m, 1) OVER w, '<s>') AS b, m FROM dmorph WINDOW w AS (PARTITION BY lang, h, sent_no ORDER BY tok_no, k)), tneed AS (SELECT DISTINCT lang, a, b, m FROM tev), """ + "uh2 AS (SELECT lang, a, b, sum(n) AS h2 FROM c3u GROUP BY ALL), uc2 AS (SELECT lang, b, m, sum(n) AS c2 FROM c3u GROUP BY ALL), uh1 AS (SELECT lang, b, sum(n) AS h1 FROM c3u GROUP BY ALL), uc1 AS (SELECT lang, m, sum(n) AS c1 FROM c3u GROUP BY ALL), utot AS (SELECT lang, sum(n) AS total, count(DISTINCT m) AS v FROM c3u GROUP BY ALL), " + f"tprob AS ({prob_sql('tneed')}) " + ORACLES["perplexity"]


# ---- decoding


def _isolated(c: Corpus, filtered: bool = True, extra: DataFrame | None = None) -> DataFrame:
    _, full, weights = _model(c)
    return L.isolated(_candidates(c, filtered, extra=extra), full, weights)


@query("SELECT lang, word, split, score FROM iso", "iso")
def score_isolated(spark, sf):
    return _isolated(Corpus(spark, sf)).select("lang", "word", "split", "score")


@query("SELECT lang, word, split, score FROM best WHERE rank = 1", "best")
def decode_types(spark, sf):
    return L.best(_isolated(Corpus(spark, sf))).select("lang", "word", "split", "score")


@query("SELECT lang, word, rank, split, score FROM best WHERE rank <= 3", "best")
def nbest_types(spark, sf):
    return L.best(_isolated(Corpus(spark, sf)), 3).select("lang", "word", "rank", "split", "score")


def seed_state(c: Corpus, **options) -> bootstrap.State:
    return bootstrap.seed(c.gold(), bootstrap.Config(seed=c.seed, **options))


def _tokens(s: bootstrap.State, sents: DataFrame, n: int | None) -> DataFrame:
    return decode.rendered(sents, s.c3, s.weights, s.comps, n).withColumn("logp", F.round("logp", 6))


def _tokens_out(pred: DataFrame) -> DataFrame:
    return pred.select("lang", "h", "sent_no", "start", "word", G.render().alias("split"), F.round("logp", 6).alias("logp"))


@query()
def decode_beam(spark, sf):
    """All sentences of all languages."""
    c = Corpus(spark, sf, None)
    return _tokens(seed_state(c), c.placed, 10)


@query()
def decode_exact_all(spark, sf):
    """The exact search over all sentences of all languages; `decode_exact` is the part of it that SQL can follow."""
    c = Corpus(spark, sf, None)
    return _tokens(seed_state(c), c.placed, None)


@query()
def decode_lattice(spark, sf):
    """The exact search without a broadcast model over all sentences of all languages."""
    c = Corpus(spark, sf, None)
    s = seed_state(c)
    return _tokens_out(decode.lattice_join(c.placed, s.c3, s.weights, s.comps))


def _short(sents: DataFrame, most: int) -> DataFrame:
    return sents.where(F.size("words") <= most)


def _paths_sql(most: int, role: str, final: str) -> str:
    """All paths of short sentences by recursion over words, with the model's scores."""
    base = sql("SELECT 1 FROM read, lam, uh2, uc2, uh1, uc1, utot", "read", role=role).rsplit("\n", 1)[0].replace("WITH ", "WITH RECURSIVE ", 1)
    p = "(CASE WHEN h2.h2 > 0 THEN l3 * coalesce(t.n / h2.h2, 0) + CASE WHEN h1.h1 > 0 THEN l2 * coalesce(c2.c2 / h1.h1, 0) + l1 * q1 ELSE (l1 + l2) * q1 END WHEN h1.h1 > 0 THEN (l2 * coalesce(c2.c2 / h1.h1, 0) + l1 * q1) / (l1 + l2) ELSE q1 END)"
    return base + f""", sent AS (SELECT lang, h, sent_no, list(word ORDER BY tok_no) AS words FROM testtok GROUP BY ALL HAVING count(*) <= {most}),
 cw AS (SELECT lang, word, split, known, x FROM read WHERE word IN (SELECT unnest(words) FROM sent)),
 path(lang, h, sent_no, words, t, seq, split, fixed) AS (SELECT lang, h, sent_no, words, 0, ['<s>', '<s>'], []::VARCHAR[], 0.0::DOUBLE FROM sent UNION ALL SELECT p.lang, p.h, p.sent_no, p.words, t + 1, list_concat(seq, x), list_append(p.split, c.split), fixed + CASE WHEN known THEN 0.0 ELSE ln(1e-9) END FROM path p JOIN cw c ON c.lang = p.lang AND c.word = p.words[t + 1] WHERE t < len(p.words)),
 done AS (SELECT * FROM path WHERE t = len(words)), ste AS (SELECT lang, h, sent_no, split, fixed, seq[i - 2] AS a, seq[i - 1] AS b, seq[i] AS m FROM (SELECT *, unnest(range(3, len(seq) + 1)) AS i FROM done)),
 pr AS (SELECT DISTINCT s.lang, s.a, s.b, s.m, ln({p}) AS lp FROM (SELECT DISTINCT lang, a, b, m FROM ste) s JOIN (SELECT lang, total, v FROM utot) USING (lang) JOIN lam USING (lang) LEFT JOIN c3u t USING (lang, a, b, m) LEFT JOIN uh2 h2 USING (lang, a, b) LEFT JOIN uc2 c2 USING (lang, b, m) LEFT JOIN uh1 h1 USING (lang, b) LEFT JOIN (SELECT lang, m, c1 FROM uc1) USING (lang, m), LATERAL (SELECT coalesce(c1 / total, 1 / (total + v)) AS q1)),
 sc AS (SELECT lang, h, sent_no, split, round(sum(lp) + any_value(fixed), 6) AS logp, count(*) AS z FROM ste JOIN pr USING (lang, a, b, m) GROUP BY lang, h, sent_no, split) """ + final


@query(_paths_sql(6, "dev", "SELECT lang, h, sent_no, max(logp) AS logp FROM sc GROUP BY ALL"))
def decode_exact(spark, sf):
    c = Corpus(spark, sf)
    pred = decode.beam(_short(c.sentences("dev"), 6), seed_state(c).model(), None)
    return pred.groupBy("lang", "h", "sent_no").agg(F.round(F.max("logp"), 6).alias("logp"))


@query(_paths_sql(4, "test", "SELECT lang, h, sent_no, array_to_string(arg_min(split, (-logp, z, array_to_string(split, ' '))), ' ') AS split, max(logp) AS logp FROM sc GROUP BY ALL"))
def bruteforce_argmax(spark, sf):
    c = Corpus(spark, sf)
    best = decode.nbest(_short(c.sentences("test"), 4), seed_state(c).model(), 40, 100_000).withColumn("logp", F.round("logp", 6))
    order = Window.partitionBy("lang", "h", "sent_no").orderBy(F.desc("logp"), F.size(F.split("split", " ")), "split")
    return best.withColumn("r", F.row_number().over(order)).where("r = 1").select("lang", "h", "sent_no", "split", "logp")


# ---- baselines and measures


def most_frequent(seed: DataFrame, test: DataFrame) -> DataFrame:
    """compare()-shaped rows of the baseline: each word's most frequent seed split, unseen words whole."""
    n = seed.groupBy("lang", "word", G.render().alias("predicted"), (F.size("prefixes") + F.size("suffixes") + 1).alias("z")).agg(F.count("*").alias("n"))
    order = Window.partitionBy("lang", "word").orderBy(F.desc("n"), "z", "predicted")
    top = n.withColumn("r", F.row_number().over(order)).where("r = 1").select("lang", "word", "predicted")
    met = test.select("lang", "h", "pos", "word", "stem", G.render().alias("gold"), "prefixes", "suffixes").join(top, ["lang", "word"], "left").withColumn("predicted", F.coalesce("predicted", "word"))
    return met.withColumn("wrong", (F.col("gold") != F.col("predicted")).cast("int"))


_WER = "SELECT lang, count(*) AS tokens, sum(wrong) AS errors, round(100 * sum(wrong) / count(*), 6) AS wer FROM {} GROUP BY lang"


@query(_WER.format("cmpb"), "cmpb", lang=None)
def baseline_mfs(spark, sf):
    c = Corpus(spark, sf, None)
    return evaluate.wer(most_frequent(c.gold(), c.gold("test")))


def compared_isolated(c: Corpus, filtered: bool = True, extra: DataFrame | None = None) -> DataFrame:
    """compare()-shaped rows of the isolated decoder."""
    best = L.best(_isolated(c, filtered, extra)).select("lang", "word", F.col("split").alias("predicted"))
    met = c.gold("test").select("lang", "h", "pos", "word", "stem", G.render().alias("gold"), "prefixes", "suffixes").join(best, ["lang", "word"], "left")
    return met.withColumn("wrong", (~F.col("gold").eqNullSafe(F.col("predicted"))).cast("int"))


@query(_WER.format("cmp"), "cmp", filtered=False)
def wer_lm_isolated(spark, sf):
    return evaluate.wer(compared_isolated(Corpus(spark, sf), False))


@query(_WER.format("cmp"), "cmp")
def wer_ps_isolated(spark, sf):
    return evaluate.wer(compared_isolated(Corpus(spark, sf)))


@query("SELECT lang, count(*) AS tokens, sum(wrong) AS errors, round(100 * sum(wrong) / count(*), 6) AS wer FROM cmp GROUP BY lang", "cmp", extra=EXTRA)
def wer_extra_affixes(spark, sf):
    return evaluate.wer(compared_isolated(Corpus(spark, sf), True, extra_affixes(spark)))


@query("SELECT lang, round(100 - 100 * sum(wrong) / count(*), 6) AS accuracy FROM cmp GROUP BY lang", "cmp")
def accuracy(spark, sf):
    return evaluate.wer(compared_isolated(Corpus(spark, sf))).select("lang", F.round(100 - F.col("wer"), 6).alias("accuracy"))


@query("SELECT lang, count(*) AS tokens, sum(CASE WHEN split = word THEN 0 ELSE 1 END) AS errors, round(100 * sum(CASE WHEN split = word THEN 0 ELSE 1 END) / count(*), 6) AS wer FROM gtest GROUP BY lang", "gtest", lang=None)
def wer_whole(spark, sf):
    g = Corpus(spark, sf, None).gold("test")
    return evaluate.wer(g.select("lang", (G.render() != F.col("word")).cast("int").alias("wrong")))




@query(f"""SELECT lang, against, count(*) AS tokens, sum(CASE WHEN g = bf THEN 0 ELSE 1 END) AS errors, round(100 * sum(CASE WHEN g = bf THEN 0 ELSE 1 END) / count(*), 6) AS wer FROM (
  SELECT g.lang, unnest(['flat', 'full']) AS against, unnest([g.flat, g.split]) AS g, b.flat AS bf FROM (SELECT *, {_FLAT} AS flat FROM gtest) g LEFT JOIN (SELECT lang, word, {_FLAT} AS flat FROM best WHERE rank = 1) b ON b.lang = g.lang AND b.word = g.word) GROUP BY ALL""", "best")
def wer_flat(spark, sf):
    c = Corpus(spark, sf)
    best = L.best(_isolated(c)).select("lang", "word", G.flat().alias("bf"))
    pair = F.array(F.struct(F.lit("flat").alias("against"), G.flat().alias("g")), F.struct(F.lit("full").alias("against"), G.render().alias("g")))
    met = c.gold("test").select("lang", "word", F.inline(pair)).join(best, ["lang", "word"], "left")
    return evaluate.wer(met.select("lang", "against", (~F.col("g").eqNullSafe(F.col("bf"))).cast("int").alias("wrong")), "against")


def compared_beam(c: Corpus, **options) -> DataFrame:
    return evaluate.compare(seed_state(c, **options).split(c.sentences("test"), 10), c.gold("test"))


@query()
def wer_lm(spark, sf):
    return evaluate.wer(compared_beam(Corpus(spark, sf), filtered=False))


@query()
def wer_ps(spark, sf):
    return evaluate.wer(compared_beam(Corpus(spark, sf)))


SMALL = {"parts": 2, "threshold": 2}


def grown(c: Corpus, cfg: bootstrap.Config, top_seed: int | None = None, start: bootstrap.State | None = None) -> tuple[list[dict], bootstrap.State]:
    """All growth rounds, and the state of the round with the least development error. Queries of a session that ask for the same rounds share them. start: the seed's state under cfg, where it is at hand."""

    def make():
        held = c.placed.where((F.col("start") < cfg.seed) | (F.col("start") + F.size("words") > F.col("total") - split.test_size() - split.dev_size()))  # what the seed, development and test words touch
        tokens = G.split(T.tokens(held).withColumn("pos", F.col("start") + F.col("tok_no")))
        rounds, states = bootstrap.run(c.placed, tokens if start is None else bootstrap.Start(tokens, c.gold(), start), cfg, top_seed)
        return rounds, states[min(rounds, key=lambda r: (r["wer"], r["round"]))["round"]], states

    rounds, best, _ = once(c.spark, [f"{c.sf_dir}/documents.parquet"], f"grown {c.lang} {cfg} {top_seed}", make, lambda made: [df for s in made[2] if s for df in (s.c3, s.weights, s.comps, s.stems)])
    return rounds, best


def grown_first(c: Corpus, cfg: bootstrap.Config) -> bootstrap.State:
    """The state that `bootstrap.select` names: the first whose successor does not lower the error."""
    rounds, _ = grown(c, cfg)
    states = once(c.spark, [f"{c.sf_dir}/documents.parquet"], f"grown {c.lang} {cfg} None", lambda: None)[2]
    table = c.spark.createDataFrame([(r["round"], r["wer"]) for r in rounds], "round int, error double")
    return states[bootstrap.select(table).first()["round"]]


@query()
def bootstrap_rounds(spark, sf):
    rounds, _ = grown(Corpus(spark, sf), bootstrap.Config(**SMALL))
    return spark.createDataFrame([(r["round"], r["wer"], r["stems"]) for r in rounds], "round int, wer double, stems long")


#: Languages, or seed sizes of a grid, that grow at a time.
AT_ONCE = 4
TEN = {"parts": 10, "threshold": 10}


def languages(spark: SparkSession, sf: str) -> list[str]:
    return sorted(r["lang"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("lang").distinct().collect() if r["lang"])


@query()
def bootstrap_rounds_ten(spark, sf):
    """Ten raw parts and the published frequency threshold, in each language; `bootstrap_rounds` is the small profile."""
    _, langs = Corpus(spark, sf, None).placed, languages(spark, sf)  # placed once for all
    with ThreadPoolExecutor(AT_ONCE) as pool:  # rounds follow each other, so several languages share the cores
        every = pool.map(lambda lang: grown(Corpus(spark, sf, lang), bootstrap.Config(**TEN))[0], langs)
        out = [(lang, r["round"], r["wer"], r["stems"]) for lang, rounds in zip(langs, every, strict=True) for r in rounds]
    return spark.createDataFrame(out, "lang string, round int, wer double, stems long")


@query()
def wer_stems(spark, sf):
    c = Corpus(spark, sf)
    return evaluate.wer(evaluate.compare(grown_first(c, bootstrap.Config(**SMALL)).split(c.sentences("test")), c.gold("test")))


@query()
def decode_joint(spark, sf):
    """All sentences of all languages."""
    c = Corpus(spark, sf, None)
    s = seed_state(c)
    pred = decode.split(c.placed, s.c3, s.weights, s.comps, 10, joint.tables(c.gold()))
    return pred.select("lang", "h", "sent_no", "start", "word", G.render().alias("split"), F.array_join("tags", " ").alias("tags"), F.round("logp", 6).alias("logp"))


@query("SELECT lang, a, b, m, count(*) AS n FROM (SELECT lang, coalesce(lag(m, 2) OVER w, '<s>') AS a, coalesce(lag(m, 1) OVER w, '<s>') AS b, m FROM (SELECT lang, h, sent_no, tok_no, unnest(range(len(t))) AS k, unnest(t) AS m FROM (SELECT *, " + TAGS + " AS t FROM gseed)) WINDOW w AS (PARTITION BY lang, h, sent_no ORDER BY tok_no, k)) GROUP BY ALL", "gseed", lang=None)
def tag_trigrams(spark, sf):
    return joint.tag_trigrams(Corpus(spark, sf, None).gold())


@query("""SELECT lang, t, m, n, round(n / sum(n) OVER (PARTITION BY lang, t), 6) AS p FROM (SELECT lang, t, m, sum(n) AS n FROM (
  SELECT lang, t, m, count(*) AS n FROM e GROUP BY ALL UNION ALL SELECT lang, t, '<unk>', count(*) FROM e WHERE m NOT LIKE '%#' AND m NOT LIKE '+%' AND (lang, m) IN (SELECT lang, m FROM e GROUP BY ALL HAVING count(*) = 1) GROUP BY ALL) GROUP BY ALL)""")
def emission(spark, sf):
    return joint.emission(Corpus(spark, sf).gold()).withColumn("p", F.round("p", 6))


_seed = sql("SELECT 1 FROM gseed", "gseed").rsplit("\n", 1)[0]
ORACLES["emission"] = _seed + f", e AS (SELECT lang, unnest({TAGS}) AS t, unnest(list_concat(list_concat(list_transform(prefixes, lambda x: x || '#'), [stem]), list_transform(suffixes, lambda x: '+' || x))) AS m FROM gseed) " + ORACLES["emission"]


@query("SELECT lang, count(*) AS morphemes, sum(CASE WHEN m LIKE '%#' OR m LIKE '+%' THEN 0 ELSE 1 END) AS stems, sum(CASE WHEN m LIKE '%#' OR m LIKE '+%' THEN 1 ELSE 0 END) AS affixes FROM (SELECT DISTINCT lang, m FROM c3) GROUP BY lang", "c3", lang=None)
def vocab_size(spark, sf):
    return evaluate.vocab_size(L.count(_stream(Corpus(spark, sf, None))))


_OOV = "SELECT g.lang, round(100 * avg(CASE WHEN v.stem IS NULL THEN 1 ELSE 0 END), 6) AS oov_tokens, round(100 * count(DISTINCT CASE WHEN v.stem IS NULL THEN g.stem END) / count(DISTINCT g.stem), 6) AS oov_types FROM gtest g LEFT JOIN (SELECT DISTINCT lang, stem FROM gseed) v ON v.lang = g.lang AND v.stem = g.stem GROUP BY g.lang"


@query(_OOV, "gtest", lang=None)
def oov_ratio(spark, sf):
    c = Corpus(spark, sf, None)
    return evaluate.oov_ratio(c.gold("test"), c.gold().select("lang", "stem"))


_BUCKETS = "SELECT lang, bucket, count(*) AS errors, round(100 * count(*) / sum(count(*)) OVER (PARTITION BY lang), 6) AS share FROM (SELECT c.lang, CASE WHEN v.stem IS NULL THEN 'unknown stem' WHEN (c.lang, c.word) IN (('en', 'ther'), ('de', 'enen'), ('fr', 'aiment'), ('es', 'ciónar')) THEN 'pivot' ELSE 'other' END AS bucket FROM cmp c LEFT JOIN (SELECT DISTINCT lang, stem FROM gseed) v ON v.lang = c.lang AND v.stem = c.stem WHERE wrong = 1) GROUP BY lang, bucket"


@query(_BUCKETS, "cmp")
def error_buckets(spark, sf):
    c = Corpus(spark, sf)
    return evaluate.error_buckets(compared_isolated(c), c.gold().select("lang", "stem"))


@query("SELECT lang, system, wer, round(CASE WHEN was > 0 THEN 100 * (was - wer) / was END, 4) AS reduction FROM (SELECT *, lag(wer) OVER (PARTITION BY lang ORDER BY place) AS was FROM (SELECT lang, 1 AS place, 'baseline' AS system, round(100 * sum(wrong) / count(*), 6) AS wer FROM cmpb GROUP BY lang UNION ALL SELECT lang, 2, 'trigram+filter', round(100 * sum(wrong) / count(*), 6) FROM cmp GROUP BY lang))", "cmp")
def relative_reduction(spark, sf):
    c = Corpus(spark, sf)
    a = evaluate.wer(most_frequent(c.gold(), c.gold("test"))).select("lang", F.lit("baseline").alias("system"), "wer")
    b = evaluate.wer(compared_isolated(c)).select("lang", F.lit("trigram+filter").alias("system"), "wer")
    return evaluate.relative_reduction(a.union(b), ["baseline", "trigram+filter"])


@query("SELECT lang, round(sum(c0) / count(*), 6) AS coverage, round(avg(z), 6) AS fan_out FROM (SELECT g.lang, CASE WHEN list_contains(a, g.split) THEN 1 ELSE 0 END AS c0, z FROM gtest g JOIN (SELECT lang, word, list(split) AS a, count(*) AS z FROM cand GROUP BY ALL) USING (lang, word)) GROUP BY lang", "cand")
def lattice_stats(spark, sf):
    c = Corpus(spark, sf)
    return evaluate.lattice_stats(c.gold("test"), _candidates(c))


@query("""SELECT lang, round(sum(len(list_intersect(g, p))) / sum(len(p)), 6) AS precision, round(sum(len(list_intersect(g, p))) / sum(len(g)), 6) AS recall, round(2 * sum(len(list_intersect(g, p))) / (sum(len(g)) + sum(len(p))), 6) AS f1
  FROM (SELECT lang, list_transform(range(1, len(x)), lambda i: list_sum(x[1:i])) AS g, list_transform(range(1, len(y)), lambda i: list_sum(y[1:i])) AS p FROM (SELECT lang, list_transform(string_split(regexp_replace(gold, '[#+]', '', 'g'), ' '), lambda s: length(s)) AS x, list_transform(string_split(regexp_replace(predicted, '[#+]', '', 'g'), ' '), lambda s: length(s)) AS y FROM cmp)) GROUP BY lang""", "cmp")
def boundary_prf(spark, sf):
    return evaluate.boundary_prf(compared_isolated(Corpus(spark, sf)))


@query("SELECT lang, quality, count(*) AS tokens, sum(wrong) AS errors, round(100 * sum(wrong) / count(*), 6) AS wer FROM cmp JOIN docs USING (lang, h) JOIN labels USING (doc_id) GROUP BY ALL", "cmp")
def error_by_quality(spark, sf):
    c = Corpus(spark, sf)
    labels = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", "quality")
    met = compared_isolated(c).join(c.docs.select("lang", "h", "doc_id"), ["lang", "h"]).join(labels, "doc_id")
    return evaluate.wer(met, "quality")


# ---- acquisition


@query("SELECT lang, surface, coalesce(num, 0) AS num, coalesce(den, 0) AS den, round(num / den, 6) AS score FROM (SELECT DISTINCT lang, surface FROM aff WHERE side = 'p') LEFT JOIN (SELECT a.lang, a.surface, sum(CASE WHEN array_to_string(prefixes, '') = a.surface THEN 1 ELSE 0 END) AS num, count(*) AS den FROM (SELECT DISTINCT lang, surface FROM aff WHERE side = 'p') a JOIN gseed g ON g.lang = a.lang AND starts_with(g.word, a.surface) GROUP BY ALL) USING (lang, surface)", "aff")
def p_score(spark, sf):
    g = Corpus(spark, sf).gold()
    return acquire.likelihood(g, affixes.from_seed(g), "p")


@query("SELECT lang, surface, coalesce(num, 0) AS num, coalesce(den, 0) AS den, round(num / den, 6) AS score FROM (SELECT DISTINCT lang, surface FROM aff WHERE side = 's') LEFT JOIN (SELECT a.lang, a.surface, sum(CASE WHEN array_to_string(suffixes, '') = a.surface THEN 1 ELSE 0 END) AS num, count(*) AS den FROM (SELECT DISTINCT lang, surface FROM aff WHERE side = 's') a JOIN gseed g ON g.lang = a.lang AND ends_with(g.word, a.surface) GROUP BY ALL) USING (lang, surface)", "aff")
def s_score(spark, sf):
    g = Corpus(spark, sf).gold()
    return acquire.likelihood(g, affixes.from_seed(g), "s")


_PS = "SELECT g.lang, p.surface AS p, s.surface AS s, sum(CASE WHEN array_to_string(prefixes, '') = p.surface AND array_to_string(suffixes, '') = s.surface THEN 1 ELSE 0 END) AS num, count(*) AS den FROM gseed g JOIN (SELECT DISTINCT lang, surface FROM aff WHERE side = 'p') p ON p.lang = g.lang AND starts_with(g.word, p.surface) JOIN (SELECT DISTINCT lang, surface FROM aff WHERE side = 's') s ON s.lang = g.lang AND ends_with(g.word, s.surface) WHERE length(p.surface) + length(s.surface) <= length(g.word) GROUP BY ALL"


@query(f"SELECT *, round(num / den, 6) AS score FROM ({_PS})", "aff")
def ps_score(spark, sf):
    g = Corpus(spark, sf).gold()
    return acquire.pair_likelihood(g, affixes.from_seed(g))


def _raw_isolated(c: Corpus) -> DataFrame:
    """Development tokens with their isolated best split, as a stand-in for a raw part that SQL can follow."""
    _, full, weights = _model(c)
    best = L.best(L.isolated(_candidates(c, role="dev"), full, weights))
    return T.tokens(c.sentences("dev")).join(best, ["lang", "word"])


_NEW = "SELECT lang, stem, count(*) AS n FROM raw WHERE (lang, stem) NOT IN (SELECT lang, m FROM vocab) GROUP BY ALL HAVING count(*) > 2"
_rawbase = sql("SELECT 1 FROM best, testtok, vocab, aff", "best", role="dev").rsplit("\n", 1)[0] + f", raw AS (SELECT t.lang, t.word, b.prefixes, b.stem, b.suffixes FROM testtok t JOIN best b ON b.lang = t.lang AND b.word = t.word AND rank = 1), new AS ({_NEW})"
_likely = f"""{_rawbase}, ps0 AS (SELECT *, num / den AS score FROM ({_PS})),
 p0 AS (SELECT a.lang, a.side, a.surface, avg(CASE WHEN (a.side = 'p' AND array_to_string(prefixes, '') = a.surface) OR (a.side = 's' AND array_to_string(suffixes, '') = a.surface) THEN 1.0 ELSE 0.0 END) AS score FROM (SELECT DISTINCT lang, side, surface FROM aff) a JOIN gseed g ON g.lang = a.lang AND ((a.side = 'p' AND starts_with(g.word, a.surface)) OR (a.side = 's' AND ends_with(g.word, a.surface))) GROUP BY ALL),
 kept AS (SELECT * FROM new WHERE NOT EXISTS (SELECT 1 FROM p0 WHERE p0.lang = new.lang AND round(score, 6) >= 0.5 AND length(surface) < length(stem) AND ((side = 'p' AND starts_with(stem, surface)) OR (side = 's' AND ends_with(stem, surface))))
  AND NOT EXISTS (SELECT 1 FROM ps0 WHERE ps0.lang = new.lang AND round(score, 6) >= 0.5 AND length(p) + length(s) < length(stem) AND starts_with(stem, p) AND ends_with(stem, s)))"""
_nb = lambda t: f"(SELECT lang, stem, 'p' AS side, prefixes[-1] AS affix FROM {t} WHERE len(prefixes) > 0 UNION ALL SELECT lang, stem, 's', suffixes[1] FROM {t} WHERE len(suffixes) > 0)"
_sh = lambda t: f"(SELECT lang, stem, side, affix, count(*) AS n, any_value(tokens) AS tokens, count(*) / any_value(tokens) AS share FROM {_nb(t)} JOIN (SELECT lang, stem, count(*) AS tokens FROM {t} GROUP BY ALL) USING (lang, stem) GROUP BY lang, stem, side, affix)"
_caps = f"(SELECT lang, side, affix, round(max(share) + 0.2, 6) AS cap FROM {_sh('gseed')} WHERE tokens >= 5 GROUP BY ALL)"


def _new(c: Corpus) -> tuple[DataFrame, DataFrame, DataFrame]:
    raw, gold = c.kept("raw", lambda: _raw_isolated(c)), c.gold()
    return acquire.frequent(raw, bootstrap.stems_of(_model(c)[1]), 2), raw, gold


@query(_rawbase + " SELECT * FROM new")
def new_stem_candidates(spark, sf):
    return _new(Corpus(spark, sf))[0]


@query(_likely + " SELECT * FROM kept")
def stems_after_likelihood(spark, sf):
    new, _, gold = _new(Corpus(spark, sf))
    table = affixes.from_seed(gold)
    return acquire.likelihood_filter(new, acquire.likelihood(gold, table, "p"), acquire.likelihood(gold, table, "s"), acquire.pair_likelihood(gold, table), 0.5)


@query(_rawbase + f" SELECT * FROM new WHERE (lang, stem) NOT IN (SELECT lang, stem FROM {_nb('raw')} WHERE (lang, side, affix) NOT IN (SELECT lang, side, affix FROM {_nb('gseed')}))")
def stems_context_unseen(spark, sf):
    new, raw, gold = _new(Corpus(spark, sf))
    return acquire.context_unseen(new, raw, gold)


@query(sql(f"SELECT * FROM {_caps}", "gseed", lang=None))
def affix_share_caps(spark, sf):
    return acquire.caps(Corpus(spark, sf, None).gold())


@query(_rawbase + f" SELECT * FROM new WHERE (lang, stem) NOT IN (SELECT lang, stem FROM {_sh('raw')} JOIN {_caps} USING (lang, side, affix) WHERE round(share, 6) > cap)")
def stems_context_share(spark, sf):
    new, raw, gold = _new(Corpus(spark, sf))
    return acquire.context_share(new, raw, acquire.caps(gold))


@query(_likely + f" SELECT * FROM kept WHERE (lang, stem) NOT IN (SELECT lang, stem FROM {_nb('raw')} WHERE (lang, side, affix) NOT IN (SELECT lang, side, affix FROM {_nb('gseed')})) AND (lang, stem) NOT IN (SELECT lang, stem FROM {_sh('raw')} JOIN {_caps} USING (lang, side, affix) WHERE round(share, 6) > cap)")
def harvested_vocab(spark, sf):
    c = Corpus(spark, sf)
    _, raw, gold = _new(c)
    return acquire.harvest(raw, bootstrap.stems_of(_model(c)[1]), gold, affixes.from_seed(gold), 2, 0.5, True)


# The same steps on all raw words of all languages, with the published threshold; their splits are the beam's, which SQL can't follow.


def _raw_counted(spark: SparkSession, sf: str, seed: int = 10_000) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """(new stems, different splits of raw words with their tokens, gold of the seed, stems of the seed)."""
    c = Corpus(spark, sf, None, seed)
    s = seed_state(c)
    raw = c.kept("raw", lambda: decode.counted(s.sentences(split.portion(c.placed, split.interval("raw", c.seed)), 10)))
    return acquire.frequent(raw, s.stems, acquire.THRESHOLD), raw, c.gold(), s.stems


def _raw_all(spark: SparkSession, sf: str, seed: int = 10_000) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """`_raw_counted` with a row for each raw word."""
    new, raw, gold, known = _raw_counted(spark, sf, seed)
    return new, raw.select("lang", "prefixes", "stem", "suffixes", F.explode(F.sequence(F.lit(1), F.col("n").cast("int")))).drop("col"), gold, known


@query()
def new_stem_candidates_raw(spark, sf):
    return _raw_counted(spark, sf)[0]


@query()
def stems_after_likelihood_raw(spark, sf):
    new, _, gold, _ = _raw_counted(spark, sf)
    table = affixes.from_seed(gold)
    return acquire.likelihood_filter(new, acquire.likelihood(gold, table, "p"), acquire.likelihood(gold, table, "s"), acquire.pair_likelihood(gold, table), 0.5)


@query()
def stems_context_unseen_raw(spark, sf):
    new, raw, gold, _ = _raw_counted(spark, sf)
    return acquire.context_unseen(new, raw, gold)


@query()
def stems_context_share_raw(spark, sf):
    new, raw, gold, _ = _raw_counted(spark, sf)
    return acquire.context_share(new, raw, acquire.caps(gold))


@query()
def harvested_vocab_raw(spark, sf):
    _, raw, gold, known = _raw_counted(spark, sf)
    return acquire.harvest(raw, known, gold, affixes.from_seed(gold), acquire.THRESHOLD, 0.5, True)


@query("SELECT lang, count(DISTINCT m) FILTER (m NOT LIKE '%#' AND m NOT LIKE '+%' AND m <> '<unk>') AS stems, count(*) AS trigrams, sum(n) AS events FROM c3u GROUP BY lang", "c3u", lang=None)
def seed_model_stats(spark, sf):
    s = seed_state(Corpus(spark, sf, None))
    return s.c3.groupBy("lang").agg(F.count("*").alias("trigrams"), F.sum("n").alias("events")).join(s.stems.groupBy("lang").agg(F.count("*").alias("stems")), "lang").select("lang", "stems", "trigrams", "events")


_ROUNDS = "SELECT (row_number() OVER (ORDER BY l_quantity) - 1)::INT AS round, error FROM (SELECT l_quantity, round(CAST(100 * sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS DOUBLE) / count(*), 6) AS error FROM lineitem WHERE l_quantity IS NOT NULL GROUP BY l_quantity)"


@query(f"WITH r AS ({_ROUNDS}) SELECT * FROM (SELECT 'first' AS mode, min(round)::INT AS round FROM (SELECT *, lead(error) OVER (ORDER BY round) AS nx FROM r) WHERE nx IS NULL OR nx >= error UNION ALL SELECT 'argmin', (SELECT round FROM r ORDER BY error, round LIMIT 1))")
def best_round(spark, sf):
    """The stop rule on a table of rounds: the quantities of lines in their order, with the share of lines that came back as error."""
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_quantity IS NOT NULL")
    error = F.round(100 * F.sum(F.when(F.col("l_returnflag") == "R", 1).otherwise(0)) / F.count("*"), 6)
    each = lines.groupBy("l_quantity").agg(error.alias("error"))
    r = stored(each.select((F.row_number().over(Window.orderBy("l_quantity")) - 1).alias("round"), "error"))  # quantities: bounded
    return bootstrap.select(r).select(F.lit("first").alias("mode"), "round").union(bootstrap.select(r, "argmin").select(F.lit("argmin"), "round"))
