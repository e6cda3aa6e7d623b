"""Documents to sentences and words. One row per sentence carries its words as an array, so that history needs no exchange."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SENTENCE_BREAK = r"[.!?\n]+"
LETTERS = r"\p{L}+"
WITH_PUNCTUATION = r"\p{L}+|[^\p{L}\s]"


def dedup(docs: DataFrame) -> DataFrame:
    """(lang, h, doc_id, text, copies): one row per language and distinct text, the least id. Null texts go."""
    return docs.where("text IS NOT NULL").groupBy("lang", F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.min("text").alias("text"), F.count("*").alias("copies"))


def sentences(docs: DataFrame, pattern: str = SENTENCE_BREAK) -> DataFrame:
    """(lang, h, doc_id, sent_no, sentence)."""
    return docs.select("lang", "h", "doc_id", F.posexplode(F.split("text", pattern)).alias("sent_no", "sentence"))


def words(sentence: Column, lower: bool = True, mode: str = "letters") -> Column:
    pattern = LETTERS if mode == "letters" else WITH_PUNCTUATION
    return F.regexp_extract_all(F.lower(sentence) if lower else sentence, F.lit(pattern), F.lit(0))


def sentence_arrays(docs: DataFrame, lower: bool = True, mode: str = "letters") -> DataFrame:
    """(lang, h, doc_id, sent_no, words) of the sentences that have words."""
    return sentences(docs).select("lang", "h", "doc_id", "sent_no", words(F.col("sentence"), lower, mode).alias("words")).where(F.size("words") > 0)


def tokens(sents: DataFrame) -> DataFrame:
    """sents with one row per word: tok_no, word and the word before it in the sentence."""
    keep = [c for c in sents.columns if c != "words"]
    each = sents.select(*keep, "words", F.posexplode("words").alias("tok_no", "word"))
    return each.select(*keep, "tok_no", "word", F.when(F.col("tok_no") > 0, F.get("words", F.col("tok_no") - 1)).alias("prev"))


def from_html(pages: DataFrame, html: str = "html") -> DataFrame:
    """pages with the text of its HTML: scripts, styles, comments and tags go, common entities are resolved."""
    out = F.coalesce(html, F.lit(""))
    for pattern, to in ((r"(?is)<(script|style)\b.*?</(script|style)>", " "), (r"(?s)<!--.*?-->", " "), (r"(?s)<[^>]*>", " "), ("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"), (r"[ \t\r\f]+", " ")):
        out = F.regexp_replace(out, pattern, to)
    return pages.withColumn("text", F.trim(out))
