"""Rule-made stand-in for hand annotation: gold splits of words, a word whose split depends on its neighbour, and tags.

Only this module and the SQL twins know the affix lists; decoders see seed rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Affix lists, pivot words and tag classes of the four languages.
PREFIXES = {
    "en": "from that with and are for the was as be by in of re to un".split(),
    "de": "das den der die ent mit und ver von be er ge zu".split(),
    "fr": "des les une de du en et la le re un".split(),
    "es": "con del las los por una de el en la un y".split(),
}
SUFFIXES = {
    "en": "tion ble ing ed er es ly".split(),
    "de": "heit keit lich ung en er te".split(),
    "fr": "elle ment tion aux eux ier ré".split(),
    "es": "mente ción ado ar as os".split(),
}
PIVOTS = {"en": "ther", "de": "enen", "fr": "aiment", "es": "ciónar"}
TAG_CLASSES = (
    ("NOM", "tion ung heit keit ment ción".split()),
    ("VRB", "ing ed te er en ier ar ado".split()),
    ("MOD", "ly ble lich mente elle".split()),
)


def alternation(items: list[str]) -> str:
    return "|".join(sorted(items, key=lambda x: (-len(x), x)))


def rule(lang: str) -> str:
    return rf"^((?:{alternation(PREFIXES[lang])}){{0,2}})(\p{{L}}{{2,}}?)((?:{alternation(SUFFIXES[lang])}){{0,2}})$"


def _by_lang(make) -> Column:
    out = F.lit(None)
    for lang in PREFIXES:
        out = F.when(F.col("lang") == lang, make(lang)).otherwise(out)
    return out


def split(tokens: DataFrame, pivot: bool = True) -> DataFrame:
    """tokens (lang, word, prev, ...) with prefixes, stem, suffixes, tags."""
    word = F.col("word")
    whole = F.length(word) <= 3
    if pivot:
        is_pivot = _by_lang(lambda g: word == PIVOTS[g])
        whole = whole | (is_pivot & (F.col("prev").isNull() | (F.length("prev") > 3)))
    part = lambda i: _by_lang(lambda g: F.regexp_extract(word, rule(g), i))
    pieces = lambda text, lists: _by_lang(lambda g: F.regexp_extract_all(F.col(text), F.lit(alternation(lists[g])), F.lit(0)))
    none = F.array().cast("array<string>")
    known = F.col("lang").isin(list(PREFIXES))
    held = tokens.withColumn("__whole", whole | ~known).withColumns({"__p": part(1), "__s": part(3)})
    out = held.withColumns({
        "prefixes": F.when(F.col("__whole"), none).otherwise(pieces("__p", PREFIXES)),
        "stem": F.when(F.col("__whole"), word).otherwise(part(2)),
        "suffixes": F.when(F.col("__whole"), none).otherwise(pieces("__s", SUFFIXES)),
    })
    return with_tags(out, pivot).drop("__whole", "__p", "__s")


def _class(affix: Column) -> Column:
    out = F.lit("STM")
    for name, members in reversed(TAG_CLASSES):
        out = F.when(affix.isin(members), name).otherwise(out)
    return out


def with_tags(split_: DataFrame, pivot: bool = True) -> DataFrame:
    """Adds tags, one for each morpheme."""
    function = (F.length("word") <= 3) | _by_lang(lambda g: F.col("word").isin(PREFIXES[g]))
    stem = F.when(function, "FUN")
    if pivot:
        is_pivot = _by_lang(lambda g: F.col("word") == PIVOTS[g])
        stem = stem.when(is_pivot, F.when(F.col("stem") == F.col("word"), "ADV").otherwise("NOM"))
    stem = stem.when(F.size("suffixes") > 0, _class(F.element_at("suffixes", -1))).otherwise("STM")
    tags = F.concat(F.transform("prefixes", lambda p: F.lit("PRE")), F.array(stem), F.transform("suffixes", lambda s: F.concat(F.lit("SUF_"), _class(s))))
    return split_.withColumn("tags", tags)


def morphemes() -> Column:
    """The marked morphemes of a split: x#, stem, +x."""
    return F.concat(F.transform("prefixes", lambda p: F.concat(p, F.lit("#"))), F.array("stem"), F.transform("suffixes", lambda s: F.concat(F.lit("+"), s)))


def render() -> Column:
    return F.array_join(morphemes(), " ")


def flat() -> Column:
    """At most one prefix and one suffix: each run as one piece."""
    p, s = F.array_join("prefixes", ""), F.array_join("suffixes", "")
    return F.concat(F.when(p != "", F.concat(p, F.lit("# "))).otherwise(""), F.col("stem"), F.when(s != "", F.concat(F.lit(" +"), s)).otherwise(""))
