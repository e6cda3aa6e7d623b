"""Relational, window, set and function queries around the methods, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from affixlm.operators import affixes, decode, evaluate, relops
from affixlm.operators import gold as G
from affixlm.operators import lm as L
from affixlm.operators import text as T
from affixlm.functions import udfs
from affixlm.sources.io import stored

from .queries import Corpus, _candidates, _model, compared_isolated, seed_state
from .sqltwins import sql

QUERIES, ORACLES = {}, {}


def query(oracle: str | None = None, last: str = "", **options):
    def keep(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = sql(oracle, last, **options) if last else oracle
        return f

    return keep


def table(spark, sf, name):
    return spark.read.parquet(f"{sf}/{name}.parquet")


# ---- scans, filters, text


@query("SELECT doc_id, lang, length(text) AS n FROM documents")
def scan_documents(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "lang", F.length("text").alias("n"))


_TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in _TABLES))
def scan_all_counts(spark, sf):
    out = None
    for t in _TABLES:
        one = table(spark, sf, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.union(one)
    return out


@query("SELECT doc_id, source FROM documents WHERE lang IN ('de', 'fr') AND n_chars BETWEEN 500 AND 2000 AND source LIKE 'src1%'")
def filter_lang_len(spark, sf):
    return table(spark, sf, "documents").where(F.col("lang").isin("de", "fr") & F.col("n_chars").between(500, 2000) & F.col("source").like("src1%")).select("doc_id", "source")


@query("SELECT doc_id FROM documents WHERE regexp_matches(text, '[A-Z]{5,}!!') AND NOT (lang IS NOT DISTINCT FROM 'es')")
def filter_rlike(spark, sf):
    return table(spark, sf, "documents").where(F.col("text").rlike("[A-Z]{5,}!!") & ~F.col("lang").eqNullSafe("es")).select("doc_id")


@query("""SELECT page_id, md5(trim(regexp_replace(replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)\\b.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '[ \\t\\r\\f]+', ' ', 'g'))) AS h FROM pages""")
def pages_text(spark, sf):
    return T.from_html(table(spark, sf, "pages")).select("page_id", F.md5("text").alias("h"))


@query("SELECT lang, h, doc_id, copies FROM docs", "docs")
def dedup_exact(spark, sf):
    return T.dedup(table(spark, sf, "documents")).select("lang", "h", "doc_id", "copies")


@query("SELECT line, count(*) AS n FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM documents) WHERE line <> '' GROUP BY line HAVING count(*) > 1")
def repeated_lines(spark, sf):
    lines = table(spark, sf, "documents").select(F.explode(F.split("text", "\n")).alias("line")).where("line <> ''")
    return lines.groupBy("line").agg(F.count("*").alias("n")).where("n > 1")


# ---- joins


@query("SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_inner(spark, sf):
    l, o = table(spark, sf, "lineitem"), table(spark, sf, "orders")
    return l.join(o, l.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
def join_left(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels").select("doc_id", "quality"), "doc_id", "left")


@query("SELECT coalesce(a.k, b.k) AS k, a.n AS docs, b.n AS events FROM (SELECT doc_id AS k, count(*) AS n FROM documents GROUP BY 1) a FULL JOIN (SELECT user_id AS k, count(*) AS n FROM events GROUP BY 1) b ON a.k = b.k")
def join_full(spark, sf):
    a = table(spark, sf, "documents").groupBy(F.col("doc_id").alias("k")).agg(F.count("*").alias("docs"))
    b = table(spark, sf, "events").groupBy(F.col("user_id").alias("k")).agg(F.count("*").alias("events"))
    return a.join(b, "k", "full").select("k", "docs", "events")


@query("SELECT DISTINCT lang, word FROM testtok WHERE (lang, word) IN (SELECT lang, word FROM seedtok)", "testtok")
def join_semi(spark, sf):
    c = Corpus(spark, sf)
    words = lambda role: T.tokens(c.sentences(role)).select("lang", "word")
    return words("test").distinct().join(words("seed"), ["lang", "word"], "left_semi")


@query("SELECT DISTINCT lang, word FROM testtok WHERE (lang, word) NOT IN (SELECT lang, word FROM seedtok)", "testtok")
def join_anti(spark, sf):
    c = Corpus(spark, sf)
    words = lambda role: T.tokens(c.sentences(role)).select("lang", "word")
    return words("test").distinct().join(words("seed"), ["lang", "word"], "left_anti")


@query("SELECT l_orderkey, l_linenumber, s.k AS span FROM lineitem JOIN (SELECT l_orderkey AS o, l_linenumber AS k, sum(l_quantity) OVER w - l_quantity AS a, sum(l_quantity) OVER w AS b FROM lineitem WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_linenumber)) s ON o = l_orderkey AND l_partkey % 100 >= a AND l_partkey % 100 < b")
def join_range_spans(spark, sf):
    l = table(spark, sf, "lineitem")
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber")
    spans = l.select("l_orderkey", F.col("l_linenumber").alias("span"), (F.sum("l_quantity").over(w) - F.col("l_quantity")).alias("a"), F.sum("l_quantity").over(w).alias("b"))
    points = l.select("l_orderkey", "l_linenumber", (F.col("l_partkey") % 100).alias("at"))
    return relops.span_join(points, spans, "l_orderkey", "at", "a", "b", 32).select("l_orderkey", "l_linenumber", "span")


@query("SELECT event_id, o_orderkey FROM (SELECT e.event_id, o.o_orderkey, row_number() OVER (PARTITION BY event_id ORDER BY o_orderdate DESC NULLS LAST, o_orderkey DESC) AS r FROM events e LEFT JOIN (SELECT o_custkey % 50 AS k, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) o ON o.k = e.user_id % 50 AND o_orderdate <= ts) WHERE r = 1")
def join_asof_events(spark, sf):
    e = table(spark, sf, "events").select("event_id", "ts", (F.col("user_id") % 50).alias("k"))
    o = table(spark, sf, "orders").groupBy((F.col("o_custkey") % 50).alias("k"), "o_orderdate").agg(F.max("o_orderkey").alias("o_orderkey"))
    return relops.asof(e, o, "ts", "o_orderdate", ["k"], ["o_orderkey"]).select("event_id", "o_orderkey")


@query("SELECT count(*) AS n, sum(event_id % 97) AS s FROM events JOIN (SELECT DISTINCT o_orderdate FROM orders) ON ts >= o_orderdate AND ts < o_orderdate + INTERVAL 2 DAY")
def join_interval(spark, sf):
    e, o = table(spark, sf, "events").select("event_id", "ts"), table(spark, sf, "orders").select("o_orderdate").distinct()
    return relops.interval_join(o, e, "o_orderdate", "ts", 2).agg(F.count("*").alias("n"), F.sum(F.col("event_id") % 97).alias("s"))


@query("SELECT tau, k, tau * k AS x FROM (SELECT DISTINCT l_linenumber AS tau FROM lineitem) a, (SELECT DISTINCT CAST(floor(l_quantity) AS INT) AS k FROM lineitem) b")
def join_cross_grid(spark, sf):
    """The grid of all line numbers and all quantities."""
    lines = table(spark, sf, "lineitem")
    tau, k = lines.select(F.col("l_linenumber").alias("tau")).distinct(), lines.select(F.floor("l_quantity").cast("int").alias("k")).distinct()
    return tau.crossJoin(k).withColumn("x", F.col("tau") * F.col("k"))


# ---- aggregates


@query("SELECT lang, source, count(*) AS n, sum(n_chars) AS s, round(avg(n_chars), 6) AS a, min(n_chars) AS lo, max(n_chars) AS hi, round(coalesce(stddev_samp(n_chars), 0), 4) AS sd, max(doc_id) FILTER (n_chars > 500) AS f, bool_or(n_chars > 10000) AS long_one FROM documents GROUP BY 1, 2")
def agg_lang_source(spark, sf):
    n = F.col("n_chars")
    return table(spark, sf, "documents").groupBy("lang", "source").agg(F.count("*").alias("n"), F.sum(n).alias("s"), F.round(F.avg(n), 6).alias("a"), F.min(n).alias("lo"), F.max(n).alias("hi"), F.round(F.coalesce(F.stddev_samp(n), F.lit(0.0)), 4).alias("sd"), F.max(F.when(n > 500, F.col("doc_id"))).alias("f"), F.bool_or(n > 10000).alias("long_one"))


@query("SELECT lang, count(DISTINCT word) AS types, count(DISTINCT h) AS docs FROM tok GROUP BY lang", "tok")
def agg_distinct_types(spark, sf):
    return T.tokens(Corpus(spark, sf, None).sents).groupBy("lang").agg(F.countDistinct("word").alias("types"), F.countDistinct("h").alias("docs"))


_ERR = "SELECT lang, source, length(word) > 6 AS long_word, wrong FROM cmp JOIN docs USING (lang, h) JOIN (SELECT doc_id, source FROM documents) USING (doc_id)"


def _errors(spark, sf):
    c = Corpus(spark, sf)
    src = table(spark, sf, "documents").select("doc_id", "source")
    return compared_isolated(c).join(c.docs.select("lang", "h", "doc_id"), ["lang", "h"]).join(src, "doc_id").select("lang", "source", (F.length("word") > 6).alias("long_word"), "wrong")


@query(f"SELECT source, long_word, count(*) AS tokens, sum(wrong) AS errors FROM ({_ERR}) GROUP BY ROLLUP (source, long_word)", "cmp")
def agg_rollup(spark, sf):
    return _errors(spark, sf).rollup("source", "long_word").agg(F.count("*").alias("tokens"), F.sum("wrong").cast("long").alias("errors"))


@query(f"SELECT source, long_word, grouping_id(source, long_word) AS gid, count(*) AS tokens, sum(wrong) AS errors, round(100 * sum(wrong) / count(*), 6) AS wer FROM ({_ERR}) GROUP BY CUBE (source, long_word)", "cmp")
def agg_cube(spark, sf):
    return relops.cube_errors(_errors(spark, sf), ["source", "long_word"])


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(spark, sf):
    return table(spark, sf, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT lang, round(quantile_cont(n_chars, 0.5), 6) AS p50, round(quantile_cont(n_chars, 0.95), 6) AS p95 FROM documents GROUP BY lang")
def agg_percentile(spark, sf):
    return table(spark, sf, "documents").groupBy("lang").agg(F.round(F.percentile("n_chars", 0.5), 6).alias("p50"), F.round(F.percentile("n_chars", 0.95), 6).alias("p95"))


@query("SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source")
def agg_pivot(spark, sf):
    return table(spark, sf, "documents").groupBy("source").pivot("lang", ["en", "de", "fr"]).agg(F.count("doc_id")).na.fill(0)


# ---- windows, order, sets


@query("SELECT doc_id, rank() OVER w AS r, dense_rank() OVER w AS d, row_number() OVER (PARTITION BY source ORDER BY lang, doc_id) AS n, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM documents WINDOW w AS (PARTITION BY source ORDER BY lang)")
def win_rank(spark, sf):
    w = Window.partitionBy("source").orderBy("lang")
    return table(spark, sf, "documents").select("doc_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.row_number().over(Window.partitionBy("source").orderBy("lang", "doc_id")).alias("n"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"))


@query("SELECT conv_id, turn, lag(role) OVER w AS before, lead(length(text), 2, 0) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def win_lag(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, sf, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead(F.length("text"), 2, 0).over(w).alias("after"))


@query("SELECT lang, word, n, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS rank, round(sum(n) OVER (PARTITION BY lang ORDER BY n DESC, word ROWS UNBOUNDED PRECEDING) / sum(n) OVER (PARTITION BY lang), 6) AS share FROM (SELECT lang, word, count(*) AS n FROM seedtok GROUP BY ALL)", "seedtok")
def win_running(spark, sf):
    return relops.zipf(T.tokens(Corpus(spark, sf).sentences("seed")).groupBy("lang", "word").agg(F.count("*").alias("n")))


@query("SELECT l_orderkey, l_linenumber, round(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING), 4) AS s FROM lineitem")
def win_range_frame(spark, sf):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber").rangeBetween(-1, 1)
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sum("l_quantity").over(w), 4).alias("s"))


@query("SELECT doc_id, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS q FROM documents")
def win_ntile(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.ntile(4).over(Window.partitionBy("lang").orderBy("n_chars", "doc_id")).alias("q"))


@query("SELECT conv_id, turn, first_value(role) OVER w AS f, last_value(role) OVER w AS l, nth_value(role, 2) OVER w AS n FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "conversations").select("conv_id", "turn", F.first("role").over(w).alias("f"), F.last("role").over(w).alias("l"), F.nth_value("role", 2).over(w).alias("n"))


@query("SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 25")
def topk_global(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(25)


@query("SELECT lang, word, n, rank FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS rank FROM (SELECT lang, word, count(*) AS n FROM tok GROUP BY ALL)) WHERE rank <= 20", "tok")
def topk_per_lang(spark, sf):
    n = T.tokens(Corpus(spark, sf, None).sents).groupBy("lang", "word").agg(F.count("*").alias("n"))
    return relops.topk(n, ["lang"], 20, [F.desc("n"), F.col("word")])


def _two(spark, sf):
    c = Corpus(spark, sf)
    return (T.tokens(c.sentences(r)).select("word") for r in ("seed", "dev"))


_PAIR = "(SELECT word FROM seedtok) {} (SELECT word FROM testtok)"


@query("SELECT word, count(*) AS n FROM (" + _PAIR.format("UNION") + ") GROUP BY word", "testtok", role="dev")
def set_union(spark, sf):
    a, b = _two(spark, sf)
    return a.union(b).distinct().groupBy("word").agg(F.count("*").alias("n"))


@query("SELECT word, count(*) AS n FROM (" + _PAIR.format("INTERSECT ALL") + ") GROUP BY word", "testtok", role="dev")
def set_intersect(spark, sf):
    a, b = _two(spark, sf)
    return a.intersectAll(b).groupBy("word").agg(F.count("*").alias("n"))


@query("SELECT word, count(*) AS n FROM (" + _PAIR.format("EXCEPT ALL") + ") GROUP BY word", "testtok", role="dev")
def set_except(spark, sf):
    a, b = _two(spark, sf)
    return a.exceptAll(b).groupBy("word").agg(F.count("*").alias("n"))


# ---- subqueries, functions


def _sql_query(name, spark_sql, duck_sql=None):
    def f(spark, sf):
        for t in _TABLES:
            table(spark, sf, t).createOrReplaceTempView(t)
        return spark.sql(spark_sql)

    f.__name__ = name
    QUERIES[name], ORACLES[name] = f, duck_sql or spark_sql


_sql_query("sub_scalar", "SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)")
_sql_query("sub_exists", "SELECT doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.toxic = 1)")
_STEPS = "SELECT CAST(row_number() OVER (ORDER BY l_quantity) AS INT) AS n, k FROM (SELECT l_quantity, count(*) AS k FROM lineitem WHERE l_quantity IS NOT NULL GROUP BY l_quantity)"
_RUNNING = "WITH RECURSIVE {}t(n, s) AS (SELECT n, k FROM d WHERE n = 1 UNION ALL SELECT d.n, t.s + d.k FROM t JOIN d ON d.n = t.n + 1) SELECT n, CAST(s AS BIGINT) AS s FROM t"


@query(_RUNNING.format(f"d AS ({_STEPS}), "))
def cte_recursive(spark, sf):
    """Lines up to each quantity, summed by recursion over the quantities (bounded), which are counted once."""
    table(spark, sf, "lineitem").createOrReplaceTempView("lineitem")
    stored(spark.sql(_STEPS)).createOrReplaceTempView("d")
    return spark.sql(_RUNNING.format(""))


_sql_query("fn_string", "SELECT doc_id, lower(source) AS a, length(text) AS b, substring(text, 3, 5) AS c, left(text, 4) AS d, right(text, 3) AS e, reverse(left(text, 6)) AS f, instr(text, 'the') AS g, translate(left(text, 9), 'aeiou', 'AEIOU') AS h, regexp_replace(left(text, 40), '[a-e]+', '_') AS i, levenshtein(lang, source) AS j, md5(text) AS k, concat_ws('-', lang, source) AS l FROM documents",
           "SELECT doc_id, lower(source) AS a, length(text) AS b, substring(text, 3, 5) AS c, left(text, 4) AS d, right(text, 3) AS e, reverse(left(text, 6)) AS f, instr(text, 'the') AS g, translate(left(text, 9), 'aeiou', 'AEIOU') AS h, regexp_replace(left(text, 40), '[a-e]+', '_', 'g') AS i, levenshtein(lang, source) AS j, md5(text) AS k, concat_ws('-', lang, source) AS l FROM documents")
_sql_query("fn_math", "SELECT doc_id, round(ln(n_chars + 1), 6) AS a, round(exp(-n_chars / 1000.0D), 6) AS b, round(ln(exp(1.5D) + exp(0.5D)), 6) AS c, greatest(n_chars, 100) AS d, least(n_chars, 100) AS e, round(pow(n_chars, 0.5D), 6) AS f, n_chars & 255 AS g, shiftleft(1, CAST(doc_id % 8 AS INT)) AS h FROM documents",
           "SELECT doc_id, round(ln(n_chars + 1), 6) AS a, round(exp(-n_chars / 1000.0), 6) AS b, round(ln(exp(1.5) + exp(0.5)), 6) AS c, greatest(n_chars, 100) AS d, least(n_chars, 100) AS e, round(pow(n_chars, 0.5), 6) AS f, n_chars & 255 AS g, 1 << CAST(doc_id % 8 AS INT) AS h FROM documents")
_sql_query("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofmonth(o_orderdate) AS d, CAST(date_trunc('month', o_orderdate) AS date) AS t, datediff(DATE'2000-01-01', CAST(o_orderdate AS date)) AS n, CAST(date_add(CAST(o_orderdate AS date), 10) AS date) AS p FROM orders",
           "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, CAST(date_trunc('month', o_orderdate) AS date) AS t, date_diff('day', CAST(o_orderdate AS date), DATE '2000-01-01') AS n, CAST(CAST(o_orderdate AS date) + 10 AS date) AS p FROM orders")
_sql_query("fn_array", "SELECT vec_id, size(embedding) AS n, round(array_max(embedding), 5) AS hi, round(element_at(embedding, 2), 5) AS e, size(slice(embedding, 2, 3)) AS s, array_join(transform(sequence(1, 4), x -> CAST(x * vec_id AS STRING)), ',') AS j FROM embeddings",
           "SELECT vec_id, len(embedding) AS n, round(list_max(embedding), 5) AS hi, round(embedding[2], 5) AS e, len(embedding[2:4]) AS s, array_to_string(list_transform(range(1, 5), lambda x: CAST(x * vec_id AS VARCHAR)), ',') AS j FROM embeddings")
_sql_query("fn_hof", "SELECT vec_id, round(aggregate(embedding, 0.0D, (s, x) -> s + x * x), 4) AS norm, size(filter(embedding, x -> x > 0)) AS pos, exists(embedding, x -> x > 0.3) AS ex, forall(embedding, x -> x > -5) AS al FROM embeddings",
           "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS norm, len(list_filter(embedding, lambda x: x > 0)) AS pos, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS ex, len(list_filter(embedding, lambda x: x > -5)) = len(embedding) AS al FROM embeddings")
_sql_query("fn_map", "SELECT doc_id, element_at(map('lang', lang, 'source', source), 'lang') AS a, array_join(map_keys(map_filter(map('en', 1, 'de', 2, 'fr', 3), (k, v) -> v > 1 AND k <> lang)), ',') AS b FROM documents",
           "SELECT doc_id, lang AS a, array_to_string(list_filter(['de', 'fr'], lambda k: k <> lang), ',') AS b FROM documents")
_sql_query("fn_json", "SELECT event_id, length(props) > 2 AS a, get_json_object(to_json(named_struct('k', event_type)), '$.k') AS b FROM events",
           "SELECT event_id, length(props) > 2 AS a, event_type AS b FROM events")
_sql_query("sample_hash", "SELECT doc_id FROM documents WHERE CAST(conv(substring(md5(CAST(doc_id AS STRING)), 1, 4), 16, 10) AS BIGINT) % 10 = 3",
           "SELECT doc_id FROM documents WHERE CAST('0x' || substring(md5(CAST(doc_id AS VARCHAR)), 1, 4) AS BIGINT) % 10 = 3")
_sql_query("win_tumbling", "SELECT CAST(window.start AS STRING) AS start, count(*) AS n FROM events GROUP BY window(ts, '1 hour')",
           "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY 1")
_sql_query("win_sliding", "SELECT CAST(window.start AS STRING) AS start, count(*) AS n FROM events GROUP BY window(ts, '2 hours', '1 hour')",
           "SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 1 HOUR, ts), time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR]) AS s FROM events) GROUP BY 1")
_sql_query("win_session", "SELECT user_id, CAST(session_window.start AS STRING) AS start, count(*) AS n FROM events GROUP BY user_id, session_window(ts, '30 minutes')",
           "SELECT user_id, CAST(min(ts) AS VARCHAR) AS start, count(*) AS n FROM (SELECT *, sum(CASE WHEN prev IS NULL OR ts >= prev + INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events)) GROUP BY user_id, g")


# ---- functions of the segmenter


@query("SELECT lang, word, split FROM best WHERE rank = 1", "best", role="dev")
def udf_segment(spark, sf):
    c = Corpus(spark, sf)
    words = T.tokens(c.sentences("dev")).select("lang", "word").distinct()
    s = udfs.segment(seed_state(c).model(), "en")(F.col("word"))
    return words.withColumn("s", s).select("lang", "word", F.col("s.prefixes"), F.col("s.stem"), F.col("s.suffixes")).select("lang", "word", G.render().alias("split"))


@query("SELECT word, split, score FROM iso", "iso", role="dev")
def udtf_splits(spark, sf):
    c = Corpus(spark, sf)
    T.tokens(c.sentences("dev")).select("word").distinct().createOrReplaceTempView("affixlm_words")
    udfs.register(spark, seed_state(c).model(), "en")
    return spark.sql("SELECT word, concat_ws(' ', nullif(prefix_run, ''), stem, nullif(suffix_run, '')) AS split, score FROM affixlm_words, LATERAL splits(word)")


__all__ = ["ORACLES", "QUERIES", "_candidates", "_model", "L", "affixes", "decode", "evaluate"]
