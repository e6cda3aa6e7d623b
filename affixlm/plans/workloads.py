"""Experiment workloads: grids over seed sizes, systems and thresholds, on the given tables."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from affixlm.operators import acquire, affixes, bootstrap, decode, evaluate, joint, split
from affixlm.operators import lm as L
from affixlm.operators import text as T

from affixlm.sources.io import once, stored

from .queries import AT_ONCE, EXTRA, SMALL, TEN, Corpus, compared_beam, compared_isolated, extra_affixes, grown, most_frequent, seed_state
from .sqltwins import sql

QUERIES, ORACLES = {}, {}
SEEDS = (10_000, 20_000, 40_000, 110_000)
#: Growth until the development error no longer falls. The published threshold (more than 10 in a part of 10-15 million words) finds next to nothing in parts of these tables, so it is
#: scaled down with them; `bootstrap_rounds_ten` has the literal one.
UNTIL = {**SMALL, "stop": True}


def query(oracle: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return keep


def profile(seed: int, **more) -> bootstrap.Config:
    """The published settings for a seed size: likelihood threshold, and context only for the largest seed."""
    return bootstrap.Config(seed=seed, tau=0.85 if seed >= 110_000 else 0.5, context=seed >= 110_000, **more)


def fits(c: Corpus) -> bool:
    """Whether the seed ends before the development words begin, so that seed and test share no word."""
    dev = c.placed.select((F.col("total") - split.test_size() - split.dev_size()).alias("dev")).first()
    return dev is not None and dev["dev"] >= c.seed


SYSTEMS = ("baseline", "trigram", "trigram+filter", "trigram+filter+stems")


def system_errors(spark: SparkSession, sf_dir: str, lang: str = "en", seeds=SEEDS, grow: dict | None = None) -> list[tuple]:
    """(lang, seed, system, wer, oov, stems) for each system and seed size; grow: settings of the growth rounds, or None to leave them out. Where a seed does not fit the table the numbers are null."""
    fitting = [k for k in seeds if fits(Corpus(spark, sf_dir, lang, k))]

    def cells(seed: int) -> list[tuple]:
        if seed not in fitting:
            return [(lang, seed, system, None, None, None) for system in SYSTEMS[: 3 if grow is None else 4]]
        c = Corpus(spark, sf_dir, lang, seed)
        gold, test, words = c.gold(), c.gold("test"), c.sentences("test")
        cfg = profile(seed, **(grow or {}))
        oov = evaluate.oov_ratio(test, gold.select("lang", "stem")).first()["oov_tokens"]
        stems = gold.select("stem").distinct().count()
        one = lambda df: float(evaluate.wer(df).first()["wer"])
        state = bootstrap.seed(gold, cfg)
        every = replace(state, comps=stored(bootstrap.compositions(gold, replace(cfg, filtered=False))))
        out = [(lang, seed, "baseline", one(most_frequent(gold, test)), oov, stems)]
        out += [(lang, seed, name, one(evaluate.compare(s.split(words), test)), oov, stems) for name, s in (("trigram", every), ("trigram+filter", state))]
        if grow is not None:
            _, best = grown(c, cfg, max(fitting), state)
            after = evaluate.oov_ratio(test, best.stems).first()["oov_tokens"]
            out.append((lang, seed, "trigram+filter+stems", one(evaluate.compare(best.split(words), test)), after, best.stems.count()))
        return out

    if not fitting:
        return [x for seed in seeds for x in cells(seed)]
    with ThreadPoolExecutor(AT_ONCE) as pool:  # steps of a seed size are short and follow each other, so several sizes share the cores
        return [x for rows in pool.map(cells, seeds) for x in rows]


def grid(spark: SparkSession, sf_dir: str, lang: str = "en") -> list[tuple]:
    """The cells of all seed sizes and systems with growth; queries of a session share them."""
    return once(spark, [f"{sf_dir}/documents.parquet"], f"grid {lang}", lambda: system_errors(spark, sf_dir, lang, grow=UNTIL))


GRID = "lang string, seed int, system string, wer double, oov double, stems long"


@query()
def grid_systems(spark, sf):
    """Four seed sizes against four systems, with the stems known and out-of-vocabulary words before and after growth."""
    return spark.createDataFrame(grid(spark, sf), GRID)


def correlations(rows: DataFrame) -> DataFrame:
    """(system, cells, pearson, spearman) of error and out-of-vocabulary words over the seed sizes of each system, and over all cells. Ranks of ties are averaged; the grid is bounded."""
    both = rows.where("wer IS NOT NULL AND oov IS NOT NULL")
    each = both.unionByName(both.withColumn("system", F.lit("all")))
    for c in ("wer", "oov"):
        own, ties = Window.partitionBy("system").orderBy(c), Window.partitionBy("system", c)
        each = each.withColumn(f"{c}_rank", F.rank().over(own) + (F.count("*").over(ties) - 1) / 2)
    return each.groupBy("system").agg(F.count("*").alias("cells"), F.round(F.corr("wer", "oov"), 4).alias("pearson"), F.round(F.corr("wer_rank", "oov_rank"), 4).alias("spearman"))


@query()
def error_oov_corr(spark, sf):
    return correlations(spark.createDataFrame(grid(spark, sf), GRID))


@query()
def error_buckets_grown(spark, sf):
    """Wrong words of the full system by cause, for each seed size that fits the table."""
    fitting = [k for k in SEEDS if fits(Corpus(spark, sf, "en", k))]

    def buckets(seed: int) -> DataFrame:
        c = Corpus(spark, sf, "en", seed)
        _, best = grown(c, profile(seed, **UNTIL), max(fitting))
        return stored(evaluate.error_buckets(evaluate.compare(best.split(c.sentences("test")), c.gold("test")), best.stems).withColumn("seed", F.lit(seed)))

    out = None
    with ThreadPoolExecutor(AT_ONCE) as pool:
        for one in pool.map(buckets, fitting):
            out = one if out is None else out.unionByName(one)
    return out.select("seed", "lang", "bucket", "errors", "share") if out is not None else spark.createDataFrame([], "seed int, lang string, bucket string, errors long, share double")


@query()
def extra_list_by_seed(spark, sf):
    """Error of the beam with and without the second affix list, for each seed size that fits the table."""
    out = []
    for seed in (k for k in SEEDS if fits(Corpus(spark, sf, "en", k))):
        c = Corpus(spark, sf, "en", seed)
        for name, extra in (("without", None), ("with", extra_affixes(spark))):
            state = bootstrap.seed(c.gold(), bootstrap.Config(seed=seed), extra)
            out.append((seed, name, float(evaluate.wer(evaluate.compare(state.split(c.sentences("test")), c.gold("test"))).first()["wer"])))
    return spark.createDataFrame(out, "seed int, list string, wer double")


@query()
def more_raw_text(spark, sf):
    """Error on the test words after growth over one, two, five and all ten tenths of the raw text, in one round each: whether more raw text helps."""
    c = Corpus(spark, sf)
    gold, test = c.gold(), c.gold("test")
    cfg = bootstrap.Config(parts=1, threshold=SMALL["threshold"])
    state = seed_state(c)
    known, out = bootstrap.lasting(gold, state), [(0, float(evaluate.wer(evaluate.compare(state.split(c.sentences("test")), test)).first()["wer"]), state.stems.count())]
    total = c.placed.agg(F.max("total").alias("total"))
    a, b = split.interval("raw", c.seed)
    tenths = (1, 2, 5, 10)
    bounds = total.select(a.cast("long").alias("a"), *((a + F.floor((b - a) * k / 10)).cast("long").alias(f"e{k}") for k in tenths)).first()
    for k, after in zip(tenths, bootstrap.nested(state, c.placed, list(bounds), gold, cfg, known), strict=True):
        out.append((k, float(evaluate.wer(evaluate.compare(after.split(c.sentences("test")), test)).first()["wer"]), after.stems.count()))
    return spark.createDataFrame(out, "tenths int, wer double, stems long")


@query()
def decoder_cost(spark, sf):
    """Size of the decoder's work on the test words: words, sentences, candidates, candidate pairs at word borders, trigrams of the model and its bytes."""
    c = Corpus(spark, sf)
    s, test = seed_state(c), c.sentences("test")
    fan = affixes.candidates(T.tokens(test).select("lang", "word").distinct(), s.comps).groupBy("lang", "word").agg(F.count("*").alias("c"))
    before = Window.partitionBy("lang", "h", "start").orderBy("tok_no")
    each = T.tokens(test).join(fan, ["lang", "word"]).withColumn("prev_c", F.coalesce(F.lag("c").over(before), F.lit(1)))
    work = each.groupBy("lang").agg(F.count("*").alias("words"), F.sum("c").alias("candidates"), F.sum(F.col("c") * F.col("prev_c")).alias("border_pairs"))
    model = s.c3.groupBy("lang").agg(F.count("*").alias("trigrams"))
    return work.join(test.groupBy("lang").agg(F.count("*").alias("sentences")), "lang").join(model, "lang").withColumn("model_bytes", F.lit(decode.model_bytes(s.c3)).cast("long"))


@query(sql("SELECT lang, toxic, count(*) AS tokens, sum(wrong) AS errors, round(100 * sum(wrong) / count(*), 6) AS wer FROM cmp JOIN docs USING (lang, h) JOIN labels USING (doc_id) GROUP BY ALL", "cmp"))
def error_by_toxic(spark, sf):
    c = Corpus(spark, sf)
    labels = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", "toxic")
    return evaluate.wer(compared_isolated(c).join(c.docs.select("lang", "h", "doc_id"), ["lang", "h"]).join(labels, "doc_id"), "toxic")


@query(" UNION ALL ".join(f"SELECT * FROM ({sql(f'SELECT lang, {k} AS seed, count(DISTINCT m) AS morphemes FROM c3 GROUP BY lang', 'c3', seed=k)})" for k in (10_000, 20_000, 40_000)))
def grid_vocabulary(spark, sf):
    out = None
    for k in (10_000, 20_000, 40_000):
        one = L.vocabulary(L.count(L.stream(Corpus(spark, sf, "en", k).gold()))).groupBy("lang").agg(F.count("*").alias("morphemes")).select("lang", F.lit(k).alias("seed"), "morphemes")
        out = one if out is None else out.union(one)
    return out


@query(sql("SELECT a.lang, round(100 * avg(a.wrong), 6) AS with_extra FROM cmp a GROUP BY a.lang", "cmp", extra=EXTRA))
def extra_list_effect(spark, sf):
    return evaluate.wer(compared_isolated(Corpus(spark, sf), True, extra_affixes(spark))).select("lang", F.col("wer").alias("with_extra"))


@query()
def threshold_sweep(spark, sf):
    """New stems by frequency threshold and likelihood threshold, on the beam's splits of the development words."""
    c = Corpus(spark, sf)
    gold, s = c.gold(), seed_state(c)
    splits, tab = stored(s.split(c.sentences("dev"))), affixes.from_seed(gold)
    scores = [stored(df) for df in (acquire.likelihood(gold, tab, "p"), acquire.likelihood(gold, tab, "s"), acquire.pair_likelihood(gold, tab))]
    out = None
    for freq in (2, 5, 10, 20):
        new = stored(acquire.frequent(splits, s.stems, freq))
        for tau in (0.5, 0.65, 0.85, 0.95):
            one = acquire.likelihood_filter(new, *scores, tau).agg(F.count("*").alias("stems")).select(F.lit(freq).alias("threshold"), F.lit(tau).alias("tau"), "stems")
            out = one if out is None else out.union(one)
    return out


@query()
def grid_vocabulary_largest(spark, sf):
    """The largest seed's cell of `grid_vocabulary`."""
    c = Corpus(spark, sf, "en", SEEDS[-1])
    return L.vocabulary(L.count(L.stream(c.gold()))).groupBy("lang").agg(F.count("*").alias("morphemes")).select("lang", F.lit(c.seed).alias("seed"), "morphemes")


@query()
def context_filter_effect(spark, sf):
    """Rounds with and without the context filter at the largest seed; no rows where it does not fit the table."""
    c = Corpus(spark, sf, "en", SEEDS[-1])
    out, cfg = [], profile(c.seed, **UNTIL)
    if fits(c):
        state = bootstrap.seed(c.gold(), cfg)  # both start from it, and count its splits of the first part once
        for context in (False, True):
            out += [(context, r["round"], r["wer"], r["stems"]) for r in grown(c, replace(cfg, context=context), None, state)[0]]
    return spark.createDataFrame(out, "context boolean, round int, wer double, stems long")


@query()
def joint_effect(spark, sf):
    """Error of the morpheme model and of the joint model on the test words, at the largest seed after growth; no rows where it does not fit the table."""
    c = Corpus(spark, sf, "en", SEEDS[-1])
    if not fits(c):
        return spark.createDataFrame([], "lang string, tokens long, errors long, wer double, system string")
    _, s = grown(c, profile(c.seed, **UNTIL))
    a = evaluate.wer(evaluate.compare(s.split(c.sentences("test")), c.gold("test"))).withColumn("system", F.lit("morphemes"))
    both = decode.split(c.sentences("test"), s.counts, s.weights, s.comps, 10, joint.tables(c.gold()))
    b = evaluate.wer(evaluate.compare(both, c.gold("test"))).withColumn("system", F.lit("joint"))
    return a.unionByName(b)


@query()
def other_languages(spark, sf):
    c = Corpus(spark, sf, None)
    return evaluate.wer(compared_beam(c))


@query()
def foreign_words(spark, sf):
    """English model on words of the other languages: share of words that it splits."""
    c = Corpus(spark, sf)
    other = T.tokens(split.portion(split.positions(T.sentence_arrays(c.docs.where("lang <> 'en'"))), split.interval("dev", 1000)))
    words = other.select("lang", "word").distinct().groupBy("lang", "word").agg(F.count("*").alias("start")).select("lang", F.lit("en").alias("as"), "word")
    sents = words.select(F.lit("en").alias("lang"), F.concat_ws("/", "lang", "word").alias("h"), F.lit(0).alias("sent_no"), F.lit(0).cast("long").alias("start"), F.array("word").alias("words"))
    pred = seed_state(c).split(sents, 1)
    cut = (F.size("prefixes") + F.size("suffixes") > 0).cast("int")
    return pred.groupBy(F.substring_index("h", "/", 1).alias("lang")).agg(F.count("*").alias("words"), F.round(100 * F.avg(cut), 4).alias("split_share"))


__all__ = ["GRID", "ORACLES", "QUERIES", "SMALL", "TEN", "DataFrame", "profile", "system_errors"]
