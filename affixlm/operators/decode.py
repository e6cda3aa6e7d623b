"""Decoders over sentences, each decoded as a whole however long it is: hypotheses share their pasts, so memory grows with the words, as the output does. The model travels as a broadcast table behind a size check; beyond it, `lattice_join` looks scores up by a shuffle join."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from threading import Lock

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from affixlm.sources.io import stored

from . import gold as G
from . import lm as L
from . import packed
from .kernel import UNKNOWN, Lattice, Tagger, Trigrams, decode
from .lockstep import Asking, Counts, Found, Lockstep, Scorer, Table, _spread
from .tagged import Tagged

#: Bytes that a model may take in a worker, bytes of a trigram in its arrays besides its letters, and trigrams of a language up to which it is held as Python tables (of 640 bytes each).
#: KEY_BYTES: of a trigram of a model that travels as sorted keys.
BROADCAST_BYTES, ROW_BYTES, KEY_BYTES, TABLES = 512 << 20, 160, 64, 100_000
#: Different trigrams, and morphemes or splits (below 2^21), of a language that a task counts before it hands them on.
MOST_KEYS, MOST_NAMES = 3_000_000, 1 << 20
#: Words of a block whose trigrams are looked up together, and morphemes of a model up to which their counts are sent to all executors.
#: Of the filter that drops what was not counted before it is looked up: 2^29 bits at most.
BLOCK, NAMES, FILTER, ASKED = 250_000, 1_000_000, 29, "lang string, block long, k int, a string, b string, m string"
OUT = "lang string, h string, sent_no int, tok_no int, start long, word string, prefixes array<string>, stem string, suffixes array<string>, tags array<string>, logp double"


PUBLISHING = Lock()


class ModelTooLarge(ValueError):
    pass


def model_bytes(c3: DataFrame) -> int:
    """What the counts take as arrays."""
    return c3.agg(F.coalesce(F.sum(F.lit(ROW_BYTES) + 3 * F.octet_length(F.concat("a", "b", "m"))), F.lit(0)).alias("bytes")).first()["bytes"]


def collected(c3: DataFrame) -> dict[str, tuple]:
    """`lm.arrays` behind the check of its bytes."""
    if model_bytes(c3) > BROADCAST_BYTES:
        raise ModelTooLarge("prune the model, or use split or lattice_join")
    return L.arrays(c3)


def weights(c3: DataFrame) -> DataFrame:
    """`lm.leave_one_out`; of counts that the driver can hold, by arrays."""
    try:
        found = {lang: L.left_out(*rows) for lang, rows in collected(c3).items()}
    except ModelTooLarge:
        return L.leave_one_out(c3)
    return c3.sparkSession.createDataFrame([(lang, *w) for lang, w in found.items()], "lang string, l1 double, l2 double, l3 double")


class Model:
    """A published model: plain tables of each language, small enough to broadcast."""

    def __init__(self, c3: DataFrame | packed.Coded, weights: DataFrame, comps: DataFrame, fraction: float = L.FRACTION, tags: tuple | None = None):
        if isinstance(c3, packed.Coded):
            if c3.size * KEY_BYTES > BROADCAST_BYTES:
                raise ModelTooLarge("use split or lattice_join")
            self.rows, self.fraction = c3.collected(), fraction
        else:
            self.rows, self.fraction = collected(c3), fraction
        self.weights = {r["lang"]: (r["l1"], r["l2"], r["l3"]) for r in weights.collect()}
        self.runs: dict[str, dict] = {}
        for r in comps.toArrow().to_pylist():
            self.runs.setdefault(r["lang"], {}).setdefault((r["side"], r["surface"]), []).append(tuple(r["pieces"]))
        self.tags = tags
        self._ready: dict[str, tuple] = {}
        self._together: dict[str, Lockstep] = {}
        self._tagged: dict[str, Tagged] = {}

    def of(self, lang: str) -> tuple[Lattice, Trigrams]:
        if lang not in self._ready:
            names, *columns = self.rows.get(lang, ([], *[np.zeros(0, np.int64)] * 4))
            weights = self.weights.get(lang, (1.0, 0.0, 0.0))
            if len(columns) == 2 and len(columns[0]) > TABLES:
                t = Counts.keyed(names, *columns, weights, self.fraction)
            elif len(columns[-1]) > TABLES:
                t = Counts(names, *columns, weights, self.fraction)
            else:
                if len(columns) == 2:
                    keys, n = columns
                    columns = keys >> 2 * packed.BITS, keys >> packed.BITS & packed.IDS, keys & packed.IDS, n
                a, b, m, n = (x.tolist() for x in columns)
                t = Trigrams([(names[i], names[j], names[k], c) for i, j, k, c in zip(a, b, m, n, strict=True)], weights, self.fraction)
            self._ready[lang] = Lattice(self.runs.get(lang, {}), t.vocabulary), t
        return self._ready[lang]

    def tagger(self, lang: str) -> tuple[Lattice, Tagger]:
        lattice, t = self.of(lang)
        rows, weights, emission, options, open_tags = self.tags[lang]
        return lattice, Tagger(t, Trigrams(rows, weights), emission, options, open_tags)

    def together(self, lang: str) -> Lockstep:
        if lang not in self._together:
            self._together[lang] = Lockstep(*self.of(lang))
        return self._together[lang]

    def tagged(self, lang: str) -> Tagged:
        if lang not in self._tagged:
            self._tagged[lang] = Tagged(*self.tagger(lang))
        return self._tagged[lang]

    def __getstate__(self):
        return self.__dict__ | {"_ready": {}, "_together": {}, "_tagged": {}}


def published(sents: DataFrame, c3: DataFrame | packed.Coded, weights: DataFrame, comps: DataFrame, fraction: float = L.FRACTION, tags: dict | None = None) -> Broadcast | None:
    """A model as it is sent to all executors; None if it is too large. The driver holds one at a time."""
    try:
        with PUBLISHING:
            return sents.sparkSession.sparkContext.broadcast(Model(c3, weights, comps, fraction, tags))
    except ModelTooLarge:
        return None


def _by_lang(batch: pa.RecordBatch) -> Iterator[tuple[str | None, pa.RecordBatch]]:
    """The sentences of each language that have words."""
    batch = batch.filter(pc.greater(pc.list_value_length(batch["words"]), 0))
    found = batch["lang"].unique().to_pylist()
    for g in found:
        yield g, batch if len(found) == 1 else batch.filter(pc.is_null(batch["lang"]) if g is None else pc.equal(batch["lang"], g))


def _searched(batch: pa.RecordBatch, model: Model, n: int | None) -> Iterator[tuple]:
    """(sentences, candidate number of each word, score of each sentence, candidates by number) of each language."""
    for lang, own in _by_lang(batch):
        search, words = model.together(lang), own["words"].flatten().dictionary_encode()
        chosen, score = search.decode(words.dictionary.to_pylist(), words.indices.to_numpy().astype(np.int64), pc.list_value_length(own["words"]).to_numpy().astype(np.int64), n)
        yield own, chosen, score, search.candidates


def _columns(batch: pa.RecordBatch, chosen: np.ndarray, score: np.ndarray, candidates: list[tuple], tags: pa.Array | None = None) -> pa.RecordBatch:
    """OUT of sentences and the candidate of each of their words."""
    texts, size = pa.list_(pa.string()), pc.list_value_length(batch["words"]).to_numpy()
    row = np.repeat(np.arange(len(size)), size)
    place = np.arange(len(row)) - (np.cumsum(size) - size)[row]
    used, each = np.unique(chosen, return_inverse=True)
    made = [candidates[k] for k in used.tolist()]
    prefixes, stems, suffixes = (pa.array([c[i] for c in made], t).take(pa.array(each)) for i, t in ((0, texts), (1, pa.string()), (2, texts)))
    start = batch["start"].to_numpy(zero_copy_only=False)[row] + place
    of = pa.array(row)
    columns = [batch["lang"].take(of), batch["h"].take(of), batch["sent_no"].take(of), pa.array(place, pa.int32()), pa.array(start, pa.int64()), batch["words"].flatten(), prefixes, stems, suffixes, pa.nulls(len(row), texts) if tags is None else tags, pa.array(score[row])]
    return pa.RecordBatch.from_arrays(columns, [x.strip().split(" ")[0] for x in OUT.split(", ")])


def beam(sents: DataFrame, model: Model | Broadcast, n: int | None = 10) -> DataFrame:
    """sents (lang, h, sent_no, start, words) to one row per token with its split; n=None is the exact search."""
    shared = model if isinstance(model, Broadcast) else sents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for own, chosen, score, candidates in _searched(batch, shared.value, n):
                yield _columns(own, chosen, score, candidates)

    return sents.select("lang", "h", "sent_no", "start", "words").mapInArrow(run, OUT)


def _as_sentences(own: pa.RecordBatch, chosen: np.ndarray, score: np.ndarray, candidates: list[tuple]) -> pa.RecordBatch:
    used, each = np.unique(chosen, return_inverse=True)
    texts = pa.array([" ".join(candidates[k][5]) for k in used.tolist()], pa.string()).take(pa.array(each))
    ends = np.append(0, np.cumsum(pc.list_value_length(own["words"]).to_numpy()))
    return pa.RecordBatch.from_arrays([*(own[c] for c in ("lang", "h", "sent_no", "start", "words")), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), texts), pa.array(score)], ["lang", "h", "sent_no", "start", "words", "splits", "logp"])


def sentences(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = 10, fraction: float = L.FRACTION) -> DataFrame:
    """(lang, h, sent_no, start, words, splits, logp): `split` with the splits of each sentence as one array of texts, so that no word needs a row."""
    schema = "lang string, h string, sent_no int, start long, words array<string>, splits array<string>, logp double"
    shared = published(sents, c3, weights, comps, fraction)
    if shared is None:
        return _looked_up(sents, c3, weights, comps, n, fraction, None, lambda own, search, chosen, score, _: [_as_sentences(own, chosen, score, search.candidates)], schema)

    def run(batches):
        for batch in batches:
            for own, chosen, score, candidates in _searched(batch, shared.value, n):
                yield _as_sentences(own, chosen, score, candidates)

    return sents.select("lang", "h", F.col("sent_no").cast("int"), F.col("start").cast("long"), "words").mapInArrow(run, schema)


def rendered(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = 10, fraction: float = L.FRACTION) -> DataFrame:
    """(lang, h, sent_no, start, word, split, logp) of `split`, with splits as text; they travel as arrays of sentences."""
    each = sentences(sents, c3, weights, comps, n, fraction).select("lang", "h", "sent_no", "start", "splits", "logp", F.posexplode("words").alias("i", "word"))
    return each.select("lang", "h", "sent_no", (F.col("start") + F.col("i")).alias("start"), "word", F.get("splits", "i").alias("split"), "logp")


def counted(cut: DataFrame, *by: str) -> DataFrame:
    """(lang, [by], prefixes, stem, suffixes, n): the different splits of `sentences` and their tokens."""
    return _parts(cut.select("lang", *by, F.explode("splits").alias("split")).groupBy("lang", *by, "split").agg(F.count("*").alias("n")), *by)


def _parts(n: DataFrame, *by: str) -> DataFrame:
    """(lang, [by], split, n) with the parts of each split."""
    m = F.split("split", " ")
    part = lambda keep, strip: F.transform(F.filter(m, keep), strip)
    return n.select("lang", *by, part(lambda x: x.endswith("#"), lambda x: F.substring(x, F.lit(1), F.length(x) - 1)).alias("prefixes"),
                    F.element_at(F.filter(m, lambda x: ~x.endswith("#") & ~x.startswith("+")), 1).alias("stem"), part(lambda x: x.startswith("+"), lambda x: F.substring(x, F.lit(2), F.length(x))).alias("suffixes"), "n")


class _Tally:
    """One language's trigrams and splits of a task."""

    def __init__(self):
        self.number: dict[str, int] = {L.PAD: 0}
        self.splits: dict[str, int] = {}
        self.keys, self.counts, self.more = np.zeros(0, np.int64), np.zeros(0, np.int64), []

    def add(self, size: np.ndarray, chosen: np.ndarray, candidates: list[tuple]) -> bool:
        """Adds sentences of these sizes with the candidates of their words; whether it is time to hand on what there is."""
        used, each, n = np.unique(chosen, return_inverse=True, return_counts=True)
        own = [candidates[k][5] for k in used.tolist()]
        for c, k in zip(own, n.tolist(), strict=True):
            text = " ".join(c)
            self.splits[text] = self.splits.get(text, 0) + k
        length = np.array([len(c) for c in own])
        morphs = np.array([self.number.setdefault(m, len(self.number)) for c in own for m in c], np.int64)
        words, place, _ = _spread(length[each])
        flat = morphs[(np.cumsum(length) - length)[each][words] + place]
        first = np.cumsum(size) - size  # of words
        start = np.append(0, np.cumsum(length[each]))[first]  # of morphemes
        where = np.arange(len(flat)) + 2 * np.searchsorted(start, np.arange(len(flat)), "right")
        padded = np.zeros(len(flat) + 2 * len(size), np.int64)
        padded[where] = flat
        keys, n = np.unique((padded[where - 2] << 42) | (padded[where - 1] << 21) | flat, return_counts=True)
        self.more.append((keys, n))
        if sum(len(k) for k, _ in self.more) > max(MOST_KEYS // 4, len(self.keys)):
            self.merge()
        return len(self.keys) > MOST_KEYS or len(self.number) > MOST_NAMES or len(self.splits) > MOST_NAMES

    def merge(self) -> None:
        keys = np.concatenate([self.keys, *(k for k, _ in self.more)])
        counts = np.concatenate([self.counts, *(n for _, n in self.more)])
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
        new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
        self.keys, self.counts, self.more = keys[new], np.add.reduceat(counts, new) if len(new) else counts, []

    def batches(self, lang: str | None) -> Iterator[pa.RecordBatch]:
        self.merge()
        for row in packed.pack(lang, pa.array(self.number, pa.string()), self.keys, self.counts):
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((row[0], None, *row[1:]), TALLY.values(), strict=True)], list(TALLY))
        size = len(self.splits)
        columns = [lang] * size, self.splits, self.splits.values(), *[[None] * size] * 3
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, TALLY.values(), strict=True)], list(TALLY))


TALLY = {"lang": pa.string(), "split": pa.string(), "n": pa.int64(), "names": pa.list_(pa.string()), "keys": pa.binary(), "counts": pa.binary()}
TALLIED = "lang string, split string, n long, names array<string>, keys binary, counts binary"


def tally(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = 10, fraction: float = L.FRACTION, shared: Broadcast | None = None) -> tuple[DataFrame, DataFrame]:
    """(`counted`, rows of `packed`) of `sentences`, stored. With a broadcast model (shared: one that is at hand) tasks count what they split, so that no sentence or word is written."""
    shared = shared or published(sents, c3, weights, comps, fraction)
    if shared is None:

        def block(own, search, chosen, score, _):
            t = _Tally()
            t.add(pc.list_value_length(own["words"]).to_numpy(), chosen, search.candidates)
            return t.batches(own["lang"][0].as_py())

        return _tables(_looked_up(sents, c3, weights, comps, n, fraction, None, block, TALLIED))

    def run(batches):
        held: dict[str | None, _Tally] = {}
        for batch in batches:
            for own, chosen, _, candidates in _searched(batch, shared.value, n):
                lang = own["lang"][0].as_py()
                if held.setdefault(lang, _Tally()).add(pc.list_value_length(own["words"]).to_numpy(), chosen, candidates):
                    yield from held.pop(lang).batches(lang)
        for lang, t in held.items():
            yield from t.batches(lang)

    return _tables(sents.select("lang", "words").mapInArrow(run, TALLIED))


def _tables(part: DataFrame) -> tuple[DataFrame, DataFrame]:
    every = stored(part)
    splits = every.where("split IS NOT NULL").groupBy("lang", "split").agg(F.sum("n").alias("n"))
    return _parts(splits), every.where("split IS NULL").select("lang", "n", "names", "keys", "counts")


def tallied(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = 10, fraction: float = L.FRACTION) -> tuple[DataFrame, DataFrame]:
    """(`counted`, `lm.count` of `lm.stream_of`) of `sentences`."""
    splits, rows = tally(sents, c3, weights, comps, n, fraction)
    return splits, packed.texts(rows).groupBy("lang", "a", "b", "m").agg(F.sum("n").alias("n"))


def joint(sents: DataFrame, model: Model | Broadcast, n: int | None = 10) -> DataFrame:
    """As beam (n=None: exact), with the joint morpheme and tag score; the model must hold tags."""
    shared = model if isinstance(model, Broadcast) else sents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for lang, own in _by_lang(batch):
                search, words = shared.value.tagged(lang), own["words"].flatten().dictionary_encode()
                chosen, row, score = search.decode(words.dictionary.to_pylist(), words.indices.to_numpy().astype(np.int64), pc.list_value_length(own["words"]).to_numpy().astype(np.int64), n)
                used, each = np.unique(row, return_inverse=True)
                yield _columns(own, chosen, score, search.candidates, pa.array([search.row_tags[k] for k in used.tolist()], pa.list_(pa.string())).take(pa.array(each)))

    return sents.select("lang", "h", "sent_no", "start", "words").mapInArrow(run, OUT)


def split(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = 10, tags: dict | None = None, fraction: float = L.FRACTION) -> DataFrame:
    """sents split by beam (or joint, with tags) search: with a broadcast model if it is small enough, else with its scores joined. The result is the same."""
    model = published(sents, c3, weights, comps, fraction, tags)
    if model is None:
        return lattice_join(sents, c3, weights, comps, n, fraction, tags)
    return beam(sents, model, n) if tags is None else joint(sents, model, n)


def nbest(sents: DataFrame, model: Model, k: int = 3, n: int = 30) -> DataFrame:
    """(lang, h, sent_no, rank, split, logp): the k best splits of each sentence."""
    shared = sents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                lattice, t = shared.value.of(r["lang"])
                for i, (score, path) in enumerate(decode(r["words"], lattice, t, t.fraction, n, recombine=False)[:k], 1):
                    out.append((r["lang"], r["h"], r["sent_no"], i, " ".join(" ".join(c[5]) for c in path), score))
            columns = list(zip(*out, strict=True)) if out else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.string(), pa.int32(), pa.int32(), pa.string(), pa.float64()), strict=True)], ["lang", "h", "sent_no", "rank", "split", "logp"])

    return sents.select("lang", "h", "sent_no", "words").mapInArrow(run, "lang string, h string, sent_no int, rank int, split string, logp double")


def lattice_join(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None = None, fraction: float = L.FRACTION, tags: dict | None = None) -> DataFrame:
    """The search (n=None: exact; with tags, which the seed bounds: joint) without a broadcast model, as one row per token."""
    texts = pa.list_(pa.string())
    return _looked_up(sents, c3, weights, comps, n, fraction, tags, lambda own, search, chosen, score, found: [_columns(own, chosen, score, search.candidates, None if found is None else pa.array(found, texts))], OUT)


def _places(keys: np.ndarray, k: int, bits: int) -> np.ndarray:
    """Places of triples (k = 3) or pairs in a filter of 2^bits bits."""
    return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15 if k == 3 else 0xC2B2AE3D27D4EB4F) >> np.uint64(64 - bits)).astype(np.int64)


def _filter(table: DataFrame, keys_of: Callable, bits: int) -> np.ndarray:
    """The bits of all rows of table (lang, k, a, b, m), made in stretches of 2^16 bits."""

    def places(batches):
        for batch in batches:
            for lang, k, keys in keys_of(batch):
                at = np.unique(_places(keys, k, bits))
                yield pa.RecordBatch.from_arrays([pa.array((at >> 16).astype(np.int32)), pa.array((at & 0xFFFF).astype(np.int32))], ["part", "place"])

    def packed(key, rows):
        own = np.zeros(1 << 16, np.uint8)
        own[rows["place"].to_numpy()] = 1
        return pa.table({"part": [key[0].as_py()], "bits": [np.packbits(own).tobytes()]}, pa.schema([("part", pa.int32()), ("bits", pa.binary())]))

    out = np.zeros(1 << (bits - 3), np.uint8)
    for r in table.mapInArrow(places, "part int, place int").groupBy("part").applyInArrow(packed, "part int, bits binary").toArrow().to_pylist():
        out[r["part"] << 13 : (r["part"] + 1) << 13] = np.frombuffer(r["bits"], np.uint8)
    return out


def _asked(lang: str | None, block: int, keys: list[np.ndarray], names: pa.Array, kept: np.ndarray | None = None) -> Iterator[pa.RecordBatch]:
    """(lang, block, k, a, b, m): trigrams that a block needs (k = 3) and the pairs in them (k = 2, m empty); without those that a filter shows not to have been counted."""
    v, keys = len(names), np.unique(np.concatenate(keys))
    pairs = np.unique(np.concatenate([keys // v, keys % (v * v)]))
    for k, found in ((3, keys), (2, pairs)):
        if kept is not None:
            at = _places(found, k, len(kept).bit_length() + 2)
            found = found[kept[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1 > 0]
        for i in range(0, len(found), 100_000):
            x = found[i : i + 100_000]
            m = names.take(pa.array(x % v)) if k == 3 else pa.array([""] * len(x), pa.string())
            x = x // v if k == 3 else x
            ends = names.take(pa.array(x // v)), names.take(pa.array(x % v))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(x), pa.string()), pa.array([block] * len(x), pa.int64()), pa.array([k] * len(x), pa.int32()), *ends, m], ["lang", "block", "k", "a", "b", "m"])


class _Names:
    """The morphemes of a language (or of a block of it) with their counts, and all that its affix table can make."""

    def __init__(self, runs: dict, m: list[str], c1: np.ndarray, h1: np.ndarray):
        known = set(m)
        more = {x + "#" if side == "p" else "+" + x for (side, _), found in runs.items() for run in found for x in run} | {L.PAD, UNKNOWN}
        self.names = [*m, *sorted(more - known)]
        self.number = {x: i for i, x in enumerate(self.names)}
        self.c1, self.h1 = (np.append(x, np.zeros(len(self.names) - len(m))) for x in (c1, h1))
        self.array = pa.array(self.names, pa.string())
        self.lattice = Lattice(runs, {x for x, n in zip(m, c1.tolist(), strict=True) if n} - {UNKNOWN})

    @staticmethod
    def of(runs: dict, rows: pa.Table) -> _Names:
        return _Names(runs, rows["m"].to_pylist(), *(rows[c].to_numpy().astype(np.float64) for c in ("n", "o")))


def _numbered(words: pa.Array) -> tuple[list[str], np.ndarray]:
    coded = words.dictionary_encode()
    return coded.dictionary.to_pylist(), coded.indices.to_numpy().astype(np.int64)


def _letters(batches):
    """Each block of a batch as one row."""
    for batch in batches:
        for lang, every in _by_lang(batch):
            for block in every["block"].unique().to_pylist():
                own, sink = every.filter(pc.equal(every["block"], block)), pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, own.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                    out.write_batch(own)
                yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([block], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["lang", "block", "data"])


def _unpacked(left):
    return [b for x in left["data"] for b in pa.ipc.open_stream(x.as_buffer())]


def _in_blocks(sents: DataFrame) -> DataFrame:
    return sents.where(F.size("words") > 0).select("lang", F.floor(F.col("start") / BLOCK).cast("long").alias("block"), "h", F.col("sent_no").cast("int"), F.col("start").cast("long"), "words")


def _looked_up_coded(sents: DataFrame, c3: packed.Coded, weights: DataFrame, comps: DataFrame, n: int | None, fraction: float, make: Callable, schema: str) -> DataFrame:
    """`_looked_up` of packed counts: what a block asks for goes to the parts that have it, as keys; a filter of the bits of each part spares most of what was not counted."""
    spark, base, parts, names_of = sents.sparkSession, 1 << packed.BITS, c3.parts, c3.names
    runs: dict[str, dict] = {}
    for r in comps.toArrow().to_pylist():  # the affix table: bounded
        runs.setdefault(r["lang"], {}).setdefault((r["side"], r["surface"]), []).append(tuple(r["pieces"]))
    mixing = {r["lang"]: (r["l1"], r["l2"], r["l3"]) for r in weights.collect()}
    shared = spark.sparkContext.broadcast((runs, names_of, {g: x[:2] for g, x in c3.single().items()}))
    bits = min(max((48 * c3.size // max(parts, 1)).bit_length(), 10), max(FILTER - max(parts * max(len(names_of), 1), 1).bit_length(), 10))
    kept: dict[str | None, list] = {}  # of a task

    def of(lang: str | None) -> list:
        """[names, their numbers, c1, h1, lattice, what asks, what searches] of a language."""
        if lang not in kept:
            runs, names, single = shared.value
            own = names[lang].to_pylist() if lang in names else list(packed.NONE)
            c1, h1 = single.get(lang, (np.zeros(len(own)),) * 2)
            number = {x: i for i, x in enumerate(own)}
            kept[lang] = [own, number, c1, h1, Lattice(runs.get(lang, {}), {own[i] for i in np.flatnonzero(c1).tolist()} - {UNKNOWN}), None, None]
        return kept[lang]

    def kinds(keys: np.ndarray) -> Iterator[tuple]:
        """(k, different keys, their morphemes in the middle): triples, and the pairs that they begin and end with."""
        keys = np.unique(keys)
        ab, bm = np.unique(keys >> packed.BITS), np.unique(keys & packed.PAIR)
        return (3, keys, keys >> packed.BITS & packed.IDS), (2, ab, ab & packed.IDS), (1, bm, bm >> packed.BITS)

    def places(keys: np.ndarray, k: int) -> np.ndarray:
        return _places(keys * 4 + k, 3, bits)

    def marked(batches):
        for batch in batches:
            for lang, part, x in zip(batch["lang"].to_pylist(), batch["part"].to_pylist(), batch["keys"], strict=True):
                own = np.zeros(1 << bits, np.uint8)
                for k, keys, _ in kinds(np.frombuffer(x.as_buffer(), np.int64)):
                    own[places(keys, k)] = 1
                yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([part], pa.int32()), pa.array([np.packbits(own).tobytes()], pa.binary())], ["lang", "part", "bits"])

    seen: dict[str | None, np.ndarray] = {}
    for r in c3.table.select("lang", "part", "keys").mapInArrow(marked, "lang string, part int, bits binary").toArrow().to_pylist():
        seen.setdefault(r["lang"], np.zeros((parts, (1 << bits) // 8), np.uint8))[r["part"]] = np.frombuffer(r["bits"], np.uint8)
    seen = spark.sparkContext.broadcast(seen)

    def asked(lang: str | None, block: int, found: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        if lang not in seen.value:
            return
        for k, keys, b in kinds(np.concatenate(found)):
            part, at = packed.part_of(b, parts), places(keys, k)
            own = seen.value[lang][part, at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1 > 0
            for p, some in packed.dealt(part[own], keys[own]):
                yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([p], pa.int32()), pa.array([block], pa.int64()), pa.array([k], pa.int32()), pa.array([some.tobytes()], pa.binary())], ["lang", "part", "block", "k", "keys"])

    def needs(batches):
        held: dict[tuple, list] = {}
        for batch in batches:
            if sum(len(k) for found in held.values() for k in found) > MOST_KEYS:
                for (lang, block), found in held.items():
                    yield from asked(lang, block, found)
                held = {}
            for lang, every in _by_lang(batch):
                own = of(lang)
                own[5] = own[5] or Asking(own[4], own[1], base)
                for block in every["block"].unique().to_pylist():
                    some = every.filter(pc.equal(every["block"], block))
                    held.setdefault((lang, block), []).append(own[5].asked(*_numbered(some["words"].flatten()), pc.list_value_length(some["words"]).to_numpy().astype(np.int64)))
        for (lang, block), found in held.items():
            yield from asked(lang, block, found)

    kind = pa.schema([("lang", pa.string()), ("block", pa.int64()), ("k", pa.int32()), ("keys", pa.binary()), ("counts", pa.binary())])

    def counted_in(key, left, right):
        """The counts of what was asked of a part."""
        keys, counts = (np.concatenate([np.zeros(0, np.int64), *(np.frombuffer(x.as_buffer(), np.int64) for x in right[c])]) for c in ("keys", "counts"))
        tables = {3: Table((keys, counts)), 2: Table((keys >> packed.BITS, counts)), 1: Table((keys & packed.PAIR, counts))}
        out = []
        for block, k, x in zip(left["block"].to_pylist(), left["k"].to_pylist(), left["keys"], strict=True):
            wanted = np.frombuffer(x.as_buffer(), np.int64)
            got = tables[k](wanted)
            own = got > 0
            out.append((key[0].as_py(), block, k, wanted[own].tobytes(), got[own].astype(np.int64).tobytes()))
        return pa.table([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kind.types, strict=True)], kind) if out else kind.empty_table()

    def run(key, left, right):
        lang, out = key[0].as_py(), []
        own = of(lang)
        tables = {}
        for k in (3, 2, 1):
            rows = right.filter(pc.equal(right["k"], k))
            keys, counts = (np.concatenate([np.zeros(0, np.int64), *(np.frombuffer(x.as_buffer(), np.int64) for x in rows[c])]) for c in ("keys", "counts"))
            keys, i = np.unique(keys, return_index=True)  # a block that several tasks met asked several times
            tables[k] = Table((keys, counts[i].astype(np.float64)), True)
        t = Found(own[0], own[1], tables[3], tables[2], tables[1], own[3], own[2], int(own[2].sum()), int(np.count_nonzero(own[2])), mixing.get(lang, (1.0, 0.0, 0.0)), fraction, base)
        own[6] = own[6] or Lockstep(own[4], t)
        search = own[6]
        search.t, search.score = t, Scorer(t, set())
        for some in _unpacked(left):
            out += make(some, search, *search.decode(*_numbered(some["words"].flatten()), pc.list_value_length(some["words"]).to_numpy().astype(np.int64), n), None)
        return pa.Table.from_batches(out)

    cut = _in_blocks(sents)
    wanted = cut.select("lang", "block", "words").mapInArrow(needs, "lang string, part int, block long, k int, keys binary")
    found = wanted.groupBy("lang", "part").cogroup(c3.table.select("lang", "part", "keys", "counts").groupBy("lang", "part")).applyInArrow(counted_in, "lang string, block long, k int, keys binary, counts binary")
    return cut.mapInArrow(_letters, "lang string, block long, data binary").groupBy("lang", "block").cogroup(found.groupBy("lang", "block")).applyInArrow(run, schema)


def _looked_up(sents: DataFrame, c3: DataFrame, weights: DataFrame, comps: DataFrame, n: int | None, fraction: float, tags: dict | None, make: Callable, schema: str) -> DataFrame:
    """What make returns for (sentences, search, candidate of each word, score of each sentence, tags of each word) of each block, a stretch of BLOCK words in a language's order. A block names once
    each trigram that it needs, a join finds those with counts, and its sentences are searched with these. A filter of bits spares most of those without. Beyond NAMES morphemes, these are looked up for each block too, without a filter."""
    if isinstance(c3, packed.Coded):
        if tags is None:
            return _looked_up_coded(sents, c3, weights, comps, n, fraction, make, schema)
        c3 = c3.texts()
    spark = sents.sparkSession
    runs: dict[str, dict] = {}
    for r in comps.toArrow().to_pylist():  # the affix table: bounded
        runs.setdefault(r["lang"], {}).setdefault((r["side"], r["surface"]), []).append(tuple(r["pieces"]))
    zero = F.lit(0).cast("long")
    rolled = lambda x, y, *by: c3.select("lang", *x, F.col("n"), zero.alias("o")).unionByName(c3.select("lang", *y, zero.alias("n"), F.col("n").alias("o"))).groupBy("lang", *by).agg(F.sum("n").alias("n"), F.sum("o").alias("o"))
    one = stored(rolled(["m"], [F.col("b").alias("m")], "m"))  # n: c1, o: h1
    two = rolled(["a", "b"], [F.col("b").alias("a"), F.col("m").alias("b")], "a", "b")  # n: h2, o: c2
    table = stored(c3.select("lang", F.lit(3).alias("k"), "a", "b", "m", "n", zero.alias("o")).unionByName(two.select("lang", F.lit(2).alias("k"), "a", "b", F.lit("").alias("m"), "n", "o")))
    sizes = {r["lang"]: (r["total"], r["types"]) for r in one.groupBy("lang").agg(F.sum("n").alias("total"), F.count_if(F.col("n") > 0).alias("types")).collect()}
    mixing = {r["lang"]: (r["l1"], r["l2"], r["l3"]) for r in weights.collect()}
    cut = _in_blocks(sents)
    few = one.count() <= NAMES
    rows = one.toArrow() if few else None
    shared = spark.sparkContext.broadcast((runs, {g: rows.filter(pc.equal(rows["lang"], g)) for g in rows["lang"].unique().to_pylist()} if few else None))
    none = pa.table({"m": pa.array([], pa.string()), "n": pa.array([], pa.int64()), "o": pa.array([], pa.int64())})
    kept: dict[str | None, list] = {}  # of a task

    def names(lang: str | None, own: pa.Table | None = None) -> list:
        """[names, what searches with them]; kept by a task where they are of the whole language."""
        if own is not None:
            return [_Names.of(shared.value[0].get(lang, {}), own), None]
        if lang not in kept:
            kept[lang] = [_Names.of(shared.value[0].get(lang, {}), shared.value[1].get(lang, none)), None]
        return kept[lang]

    def ask(of: list, own: pa.RecordBatch) -> np.ndarray:
        of[1] = of[1] or Asking(of[0].lattice, of[0].number)
        return of[1].asked(*_numbered(own["words"].flatten()), pc.list_value_length(own["words"]).to_numpy().astype(np.int64))

    def keys_of(batch):
        for lang in batch["lang"].unique().to_pylist():
            array = names(lang)[0].array
            for k in (3, 2):
                own = batch.filter(pc.and_(pc.equal(batch["lang"], lang), pc.equal(batch["k"], k)))
                a, b, *m = (pc.index_in(own[c], value_set=array).to_numpy().astype(np.int64) for c in ("a", "b", "m")[:k])
                yield lang, k, (a * len(array) + b) * len(array) + m[0] if m else a * len(array) + b

    bits = min(max((16 * table.count()).bit_length(), 16), FILTER)
    seen = spark.sparkContext.broadcast(_filter(table, keys_of, bits) if few else None)

    def needs(batches):
        held: dict[tuple, list] = {}
        for batch in batches:
            if sum(len(k) for found in held.values() for k in found) > MOST_KEYS:
                for (lang, block), found in held.items():
                    yield from _asked(lang, block, found, names(lang)[0].array, seen.value)
                held = {}
            for lang, every in _by_lang(batch):
                for block in every["block"].unique().to_pylist():
                    held.setdefault((lang, block), []).append(ask(names(lang), every.filter(pc.equal(every["block"], block))))
        for (lang, block), found in held.items():
            yield from _asked(lang, block, found, names(lang)[0].array, seen.value)

    def morphemes(batches):
        lattices: dict[str | None, Lattice] = {}
        for batch in batches:
            for lang, every in _by_lang(batch):
                own = shared.value[0].get(lang, {})
                lattice = lattices.setdefault(lang, Lattice(own, set()))
                affixes = _Names(own, [], np.zeros(0), np.zeros(0)).names
                for block in every["block"].unique().to_pylist():
                    found = {c[1] for w in every.filter(pc.equal(every["block"], block))["words"].flatten().unique().to_pylist() for c in lattice(w)} | set(affixes)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(found), pa.string()), pa.array([block] * len(found), pa.int64()), pa.array(list(found), pa.string())], ["lang", "block", "m"])

    def block_needs(key, left, right):
        lang, block = (x.as_py() for x in key)
        of = names(lang, right)
        asked = [ask(of, b) for b in _unpacked(left)]
        return pa.Table.from_batches(_asked(lang, block, asked, of[0].array)) if asked else none.select([])

    def run(key, left, right):
        lang, out = key[0].as_py(), []
        of = names(lang, None if few else right.filter(pc.equal(right["k"], 1)))
        known, v = of[0], len(of[0].names)
        no = lambda rows, c: pc.index_in(rows[c], value_set=known.array).to_numpy().astype(np.int64)
        three, two = (right.filter(pc.equal(right["k"], k)) for k in (3, 2))
        count = lambda rows, c: rows[c].to_numpy().astype(np.float64)
        (triple, i), (pair, j) = (np.unique(x, return_index=True) for x in ((no(three, "a") * v + no(three, "b")) * v + no(three, "m"), no(two, "a") * v + no(two, "b")))  # a block that several tasks met asked several times
        t = Found(known.names, known.number, Table((triple, count(three, "n")[i])), Table((pair, count(two, "n")[j])), Table((pair, count(two, "o")[j])),
                  known.h1, known.c1, *sizes.get(lang, (0, 0)), mixing.get(lang, (1.0, 0.0, 0.0)), fraction)
        if of[1] is None:
            of[1] = Lockstep(known.lattice, t)
        search = of[1]
        search.t, search.score = t, Scorer(t, set())
        for own in _unpacked(left):
            words, size = own["words"].flatten(), pc.list_value_length(own["words"]).to_numpy().astype(np.int64)
            if tags is None:
                out += make(own, search, *search.decode(*_numbered(words), size, n), None)
                continue
            tag_rows, tag_weights, emission, options, open_tags = tags[lang]
            tagger, chosen, score, found = Tagger(t, Trigrams(tag_rows, tag_weights), emission, options, open_tags), [], [], []
            texts = words.unique().to_pylist()
            types = search.numbers(texts)
            first = dict(zip(texts, search.first[types].tolist(), strict=True))
            for sent in own["words"].to_pylist():
                best, path, own_tags = tagger.decode(sent, known.lattice, n)
                score.append(best)
                found += own_tags
                chosen += [first[w] + next(j for j, c in enumerate(known.lattice(w)) if c[0] == got[0] and c[2] == got[2]) for w, got in zip(sent, path, strict=True)]
            out += make(own, search, np.array(chosen), np.array(score), found)
        return pa.Table.from_batches(out)

    letters = cut.mapInArrow(_letters, "lang string, block long, data binary")  # a row for each block of a batch: as rows, words take several times their letters
    if few:
        wanted = cut.select("lang", "block", "words").mapInArrow(needs, ASKED)
    else:
        singles = cut.select("lang", "block", "words").mapInArrow(morphemes, "lang string, block long, m string").distinct().join(one, ["lang", "m"], "left").select("lang", "block", F.lit(1).alias("k"), F.lit("").alias("a"), F.lit("").alias("b"), "m", *(F.coalesce(c, zero).alias(c) for c in ("n", "o")))
        singles = stored(singles)
        wanted = letters.groupBy("lang", "block").cogroup(singles.groupBy("lang", "block")).applyInArrow(block_needs, ASKED)
    found = wanted.join(table, ["lang", "k", "a", "b", "m"]).select("lang", "block", "k", "a", "b", "m", "n", "o")
    found = found if few else found.unionByName(singles)
    return letters.groupBy("lang", "block").cogroup(found.groupBy("lang", "block")).applyInArrow(run, schema)


__all__ = ["BROADCAST_BYTES", "UNKNOWN", "Model", "ModelTooLarge", "beam", "joint", "lattice_join", "counted", "model_bytes", "nbest", "published", "rendered", "sentences", "split", "tallied", "tally"]
