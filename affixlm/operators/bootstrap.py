"""Seed segmenter and growth rounds: split a raw part, harvest stems, recount, stop when held-out error no longer falls.

What a round leaves behind is written as Parquet in the shared folder, so plans stay short and no round holds memory for the next."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from affixlm.sources.io import stored

from . import acquire, affixes, decode, evaluate, packed, split
from . import lm as L


#: Stems up to which a vocabulary is sent to all executors.
SMALL_STEMS = 1_000_000


@dataclass
class Config:
    seed: int = 10_000
    parts: int = 2
    filtered: bool = True
    filter_mode: str = "bigram"
    subsplit: str = "any"
    unknown: str = "hapax"
    beam: int | None = 10
    threshold: float = 10
    tau: float = 0.5
    context: bool = False
    seed_weight: int = 1
    stop_on: str = "dev"
    stop: bool = False


@dataclass
class State:
    """What a round hands to the next: counts, weights, vocabulary of stems, and the packed trigrams of the earlier parts with all stems as written. coded: the counts as packed parts, where there are."""

    c3: DataFrame
    weights: DataFrame
    comps: DataFrame
    stems: DataFrame
    raw: DataFrame | None = None
    coded: packed.Coded | None = None
    _shared: Broadcast | None = field(default=None, init=False, repr=False, compare=False)
    _tallied: dict = field(default_factory=dict, init=False, repr=False, compare=False)

    @property
    def counts(self) -> DataFrame | packed.Coded:
        return self.coded or self.c3

    def model(self) -> decode.Model:
        return decode.Model(self.counts, self.weights, self.comps)

    def shared(self) -> Broadcast | None:
        """The model as it is sent to all executors, once for all that use it; None if it is too large."""
        if self._shared is None:
            self._shared = decode.published(self.stems, self.counts, self.weights, self.comps)
        return self._shared

    def release(self) -> None:
        """Drops the model that was sent; what used it must be stored."""
        if self._shared is not None:
            self._shared.unpersist()
            self._shared = None

    def split(self, sents: DataFrame, beam: int | None = 10) -> DataFrame:
        """sents split by this state's model, broadcast or joined as its size asks."""
        shared = self.shared()
        return decode.lattice_join(sents, self.counts, self.weights, self.comps, beam) if shared is None else decode.beam(sents, shared, beam)

    def sentences(self, sents: DataFrame, beam: int | None = 10) -> DataFrame:
        """As split, with a row for each sentence."""
        return decode.sentences(sents, self.counts, self.weights, self.comps, beam)

    def tally(self, sents: DataFrame, beam: int | None = 10, name: tuple | None = None) -> tuple[DataFrame, DataFrame]:
        """The different splits of sents, and their packed trigrams, stored. name: of the part, which is then counted once for all runs that start from this state."""
        if name is not None:
            if name not in self._tallied:
                self._tallied[name] = self.tally(sents, beam)
            return self._tallied[name]
        return decode.tally(sents, self.counts, self.weights, self.comps, beam, shared=self.shared())


@dataclass
class Seed:
    """What all rounds need of the annotated words and the affix table; written once. arrays: the counts as arrays, marks: the affixes of each language as morphemes (all bounded by the seed)."""

    counts: DataFrame
    seen: DataFrame
    scores: tuple[DataFrame, DataFrame, DataFrame]
    arrays: dict[str, tuple]
    marks: dict[str, set[str]]


def stems_of(c3: DataFrame) -> DataFrame:
    return L.vocabulary(c3).where(~(F.col("m").endswith("#") | F.col("m").startswith("+"))).withColumnRenamed("m", "stem")


def compositions(gold: DataFrame, cfg: Config, extra: DataFrame | None = None) -> DataFrame:
    table = affixes.from_seed(gold)
    comps = affixes.compositions(table if extra is None else affixes.extend(table, extra), cfg.subsplit)
    return affixes.sequence_filter(comps, gold, cfg.filter_mode) if cfg.filtered else comps


def seed(gold: DataFrame, cfg: Config, extra: DataFrame | None = None) -> State:
    """The seed segmenter's state from gold tokens."""
    streams = stored(L.stream(gold))
    c3 = stored(L.count(streams))
    full = stored(L.with_unknown(c3, streams, cfg.unknown))
    return State(full, stored(decode.weights(c3)), stored(compositions(gold, cfg, extra)), stored(stems_of(full)))


@dataclass
class Start:
    """Gold tokens of the whole order, and what is at hand of a run's start: the seed's tokens, stored, and its state."""

    tokens: DataFrame
    gold: DataFrame
    state: State


def lasting(gold: DataFrame, state: State, extra: DataFrame | None = None) -> Seed:
    table = affixes.from_seed(gold)
    table = stored(table if extra is None else affixes.extend(table, extra))
    scores = stored(acquire.likelihood(gold, table, "p")), stored(acquire.likelihood(gold, table, "s")), stored(acquire.pair_likelihood(gold, table))
    arrays, marks = L.arrays(state.c3), {}
    for lang, (names, *_) in arrays.items():
        marks.setdefault(lang, set()).update(x for x in names if x.endswith("#") or x.startswith("+"))
    for r in state.comps.toArrow().to_pylist():
        marks.setdefault(r["lang"], set()).update(x + "#" if r["side"] == "p" else "+" + x for x in r["pieces"])
    return Seed(state.c3, gold, scores, arrays, marks)


def recount(splits: DataFrame, stems: DataFrame) -> DataFrame:
    """Trigrams of machine-split text under a vocabulary: other stems are read as the unknown class."""
    return under(L.count(L.stream(splits)), stems)


def under(raw: DataFrame, stems: DataFrame) -> DataFrame:
    """Trigrams with stems as written, read under a vocabulary: other stems become the unknown class, so sums of several trigrams meet."""
    known = stems.select("lang", "stem").distinct()
    if known.count() <= SMALL_STEMS:
        known = F.broadcast(known)
    out = raw
    for c in ("a", "b", "m"):
        stem = ~(F.col(c).endswith("#") | F.col(c).startswith("+")) & (F.col(c) != L.PAD)
        out = out.join(known.select("lang", F.col("stem").alias(c), F.lit(True).alias("__k")), ["lang", c], "left").withColumn(c, F.when(stem & F.col("__k").isNull(), L.UNKNOWN).otherwise(F.col(c))).drop("__k")
    return out.groupBy("lang", "a", "b", "m").agg(F.sum("n").alias("n"))


def grow(state: State, part: DataFrame, gold: DataFrame, cfg: Config, extra: DataFrame | None = None, known: Seed | None = None, last: bool = False, name: tuple | None = None) -> State:
    """One round: earlier parts keep their splits, of which only trigrams are kept, and are read anew under the grown vocabulary. last: no round follows; name: as for `State.tally`."""
    known = known or lasting(gold, state, extra)
    return renew(state, *state.tally(part, cfg.beam, name), gold, cfg, known, last)


def _names(stems: DataFrame, marks: dict[str, set[str]]) -> dict[str, list[str]] | None:
    """All morphemes that a model of these stems can have; None if there are too many stems."""
    if stems.count() > SMALL_STEMS:
        return None
    found, out = stems.select("lang", "stem").toArrow(), {}
    for lang in {*found["lang"].unique().to_pylist(), *marks}:
        own = found.filter(pc.equal(found["lang"], lang))["stem"].to_pylist()
        out[lang] = [*packed.NONE, *sorted({*own, *marks.get(lang, ())} - {*packed.NONE})]
    return out


def renew(state: State, splits: DataFrame, raw: DataFrame, gold: DataFrame, cfg: Config, known: Seed, last: bool = False) -> State:
    """The state after a part, from its different splits (with n) and its packed trigrams; with last, it keeps no trigrams with stems as written."""
    splits = stored(splits) if cfg.context else splits
    new = acquire.frequent(splits, state.stems, cfg.threshold)
    new = acquire.likelihood_filter(stored(new), *known.scores, cfg.tau)
    if cfg.context:
        new = acquire.context_share(acquire.context_unseen(stored(new), splits, gold), splits, acquire.caps(gold))
    stems = stored(state.stems.unionByName(new.select("lang", "stem")).distinct())
    if state.raw is not None:
        raw = raw.unionByName(state.raw)
    names, kept = _names(stems, known.marks), None if last else raw
    if names is None:
        c3 = known.counts.withColumn("n", F.col("n") * cfg.seed_weight).unionByName(under(packed.texts(raw), stems)).groupBy("lang", "a", "b", "m").agg(F.sum("n").alias("n"))
        c3 = stored(c3)
        seen = c3.where(~F.lit(L.UNKNOWN).isin(F.col("a"), F.col("b"), F.col("m")))
        return State(c3, stored(decode.weights(seen)), state.comps, stems, kept)
    coded = packed.merged(raw.unionByName(packed.of_arrays(raw.sparkSession, known.arrays, cfg.seed_weight)), names)
    weights = raw.sparkSession.createDataFrame([(lang, *w) for lang, w in coded.weights().items()], "lang string, l1 double, l2 double, l3 double")
    return State(coded.texts(), weights, state.comps, stems, kept, coded)


def nested(state: State, placed: DataFrame, bounds: list[int], gold: DataFrame, cfg: Config, known: Seed) -> Iterator[State]:
    """The states after one round each over the words of one language from bounds[0] to each of the others, in order. Each sentence is split and counted once, and those that a bound cuts once more."""
    first, *ends = bounds
    place = lambda a, b: (F.lit(a).cast("long"), F.lit(b).cast("long"))
    end = F.col("start") + F.size("words")
    splits = raw = None
    for i, (e, before) in enumerate(zip(ends, [first, *ends], strict=False)):
        band = split.portion(placed, place(first, ends[-1])).where((end > before) if i else (end <= e))
        own, counts = state.tally(band.where((end <= e) & (F.col("start") < e)), cfg.beam)
        splits, raw = (own, counts) if splits is None else (splits.unionByName(own), raw.unionByName(counts))
        own, counts = splits, raw
        if i < len(ends) - 1:
            edge = state.tally(split.portion(placed.where((F.col("start") < e) & (end > e)), place(first, e)), cfg.beam)
            own, counts = own.unionByName(edge[0]), counts.unionByName(edge[1])
        yield renew(state, own, counts, gold, cfg, known, True)


def run(placed: DataFrame, gold_tokens: DataFrame | Start, cfg: Config, top_seed: int | None = None, extra: DataFrame | None = None) -> tuple[list[dict], list[State]]:
    """All rounds; with cfg.stop, until the error no longer falls. gold_tokens: gold splits of the whole order (lang, pos, total, ...). One error number reaches the driver per round."""
    start = gold_tokens if isinstance(gold_tokens, Start) else None
    tokens = start.tokens if start else gold_tokens
    inside = lambda role: tokens.where((F.col("pos") >= split.interval(role, cfg.seed)[0]) & (F.col("pos") < split.interval(role, cfg.seed)[1]))
    gold = start.gold if start else stored(inside("seed"))
    held, want = stored(split.portion(placed, split.interval(cfg.stop_on, cfg.seed))), stored(inside(cfg.stop_on))
    state, rounds, states = start.state if start else seed(gold, cfg, extra), [], []
    known = lasting(gold, state, extra) if cfg.parts else None
    for i in range(cfg.parts + 1):
        if i:
            before, state = state, grow(state, split.portion(placed, split.interval("raw", top_seed or cfg.seed, cfg.parts, i - 1)), gold, cfg, extra, known, i == cfg.parts, (top_seed or cfg.seed, cfg.parts, i, cfg.beam))
            before.release()
        error = evaluate.wer(evaluate.compare(state.split(held, cfg.beam), want)).first()
        rounds.append({"round": i, "wer": float(error["wer"]), "stems": state.stems.count()})
        states.append(state)
        if cfg.stop and i and rounds[-1]["wer"] >= rounds[-2]["wer"]:
            break
    return rounds, states


def select(rounds: DataFrame, mode: str = "first") -> DataFrame:
    """The round to use of (round, error): the first whose successor does not lower the error, or the one with the least."""
    if mode == "argmin":
        return rounds.orderBy("error", "round").limit(1)
    after = rounds.select((F.col("round") - 1).alias("round"), F.col("error").alias("next"))
    return rounds.join(after, "round", "left").where(F.col("next").isNull() | (F.col("next") >= F.col("error"))).orderBy("round").limit(1).select("round", "error")
