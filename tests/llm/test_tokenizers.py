"""SentencePiece scan against the library on the same vocabulary, and edit-aware counts against whole encodings."""

import random

import numpy as np
import pytest

from affixlm.llm import sentencepiece_scan as sp
from affixlm.llm import token_counts as tc

sentencepiece = pytest.importorskip("sentencepiece")


def samples(seed, n=60):
    rnd = random.Random(seed)
    words = ["the", "Thing", "ononiere", "été", "x", "12", "漢字", "a b", "🙂", "\n", "\t", "  ", "mentauque", "!!", "<0x41>", "▁", "\u0000"]
    return [None, "", " ", "  a", "a  ", "x" * 700, "ab" * 300] + ["".join(rnd.choice(words) + rnd.choice([" ", "", "  ", "   "]) for _ in range(rnd.randint(1, 120))) for _ in range(n)] + [" ".join(rnd.choice(["the", "thingly", "ononiere", "mentauque", "is", "Thnt", "eration"]) for _ in range(rnd.randint(1, 80))) for _ in range(30)]


def test_scan_equals_the_library(spark):
    with open(sp.MODEL, "rb") as f:
        unigram = sentencepiece.SentencePieceProcessor(model_proto=f.read() + b"\x12\x02\x18\x01")  # the same vocabulary under unigram inference
    table = sp.pieces(sp.MODEL)
    #: Its lattice search; the library's one-best fast path misses the best segmentation of a few words, "the" among them.
    lattice = lambda t: unigram.nbest_encode_as_ids(t, 2)[0] if t else []
    texts = [t for t in samples(1) if t is None or ("▁" not in t and "\u0000" not in t)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")

    def worth(ids):
        total = 0
        for i in ids:
            total += 0 if i in table.bytes else table.score[table.model.id_to_piece(i)]
        return total

    #: The library adds in 32-bit floats, which can't tell sums apart that hold a piece of score -1e9; elsewhere both must agree.
    sound = {i for i, t in enumerate(texts) if all(x not in table.bytes and table.score[table.model.id_to_piece(x)] > -1e8 for x in lattice(t))}
    assert len(sound) > 20
    first = None
    for chunk in (1 << 16, 1, 17):
        #: Segmentations of one score may differ from the library's, so scores are compared; where chunks end makes no difference.
        got = {r.doc_id: r.ids for r in sp.encode(docs, chunk=chunk).collect()}
        assert len(got) == len(texts) and got == (first := first or got)
        for i, t in enumerate(texts):
            want = lattice(t)
            assert sp.decode_ids(table, got[i]) == (t or "")
            if i in sound:
                assert worth(got[i]) == worth(want), (chunk, t)
            elif not any(x in table.bytes for x in [*want, *got[i]]):
                assert worth(got[i]) >= worth(want), (chunk, t)


def test_matrices_are_associative():
    table = sp.pieces(sp.MODEL)
    text = sp.marked("the thinginglynondation therereof")
    parts = [text[a : a + 7] for a in range(0, len(text), 7)]
    ms = [table.matrix(p, text[7 * (k + 1) :][: table.longest - 1]) for k, p in enumerate(parts)]
    left = ms[0]
    for m in ms[1:]:
        left = sp.combine(left, m)
    right = ms[-1]
    for m in reversed(ms[:-1]):
        right = sp.combine(m, right)
    assert np.array_equal(left[0], right[0]) and left[0, 0] == table.worth(text)


def test_units_of_one_hash_are_told_apart():
    table = sp.Pieces(sp.MODEL)
    want = [table.ids_of_texts([sp.marked(t)])[0].tolist() for t in ("the thing was", "other words")]
    table.forget()
    table.value[:] = 1  # units of one length now have one hash
    both, at = table.ids_of_texts([sp.marked(t) for t in ("the thing was", "other words")])
    assert [both[a:b].tolist() for a, b in zip(at[:-1], at[1:], strict=True)] == want


def test_digest_of_any_id_and_chunk(spark):
    texts = ["the thing " * 30, None, "", "漢字 the, was\n\n12 ²., x", "x" * 90, "the thing " * 30]
    docs = spark.createDataFrame([(None if i == 3 else f"d{i}", t, 1) for i, t in enumerate(texts)], "doc_id string, text string, key int")
    rows = [sorted((str(r.doc_id), r.n_pieces, r.pieces_sha256, r.exact) for r in sp.digest(docs, chunk=c).collect()) for c in (5, 1 << 16)]
    assert rows[0] == rows[1] and len(rows[0]) == 6 and all(r[3] for r in rows[0])


def test_merge_order_and_round_trip(spark):
    model = sentencepiece.SentencePieceProcessor(model_file=sp.MODEL)
    texts = [t for t in samples(2) if t is None or ("▁" not in t and "\u0000" not in t)]
    docs = spark.createDataFrame([(i, t, 1, 2) for i, t in enumerate(texts)], "doc_id long, text string, h int, ids int")
    assert {r.doc_id: r.ids for r in sp.encode(docs, method="merges").collect()} == {i: model.encode(t or "") for i, t in enumerate(texts)}
    assert all(r.exact for r in sp.digest(docs, chunk=50).collect()) and sp.digest(docs.limit(0)).count() == 0


def test_counts_follow_edits(spark):
    rnd = random.Random(7)
    enc = tc.encoding(tc.RANKS)
    texts = samples(3)
    rows = []
    for i, t in enumerate(texts):
        n, edits, at = len(t or ""), [], 0
        for _ in range(rnd.randint(0, 4)):
            a = rnd.randint(at, max(at, n))
            b = min(n, a + rnd.choice([0, 1, 5, 300]))
            edits.append((a, b, rnd.choice(["", " ", "x", "new words here", "\n\n", "'s"])))
            at = b + 1
            if at > n:
                break
        rows.append((i, t, edits, 5))
    docs = spark.createDataFrame(rows, "doc_id long, text string, e array<struct<start:int,end:int,new:string>>, n_tokens int")
    for size in (1, 16, 256):
        for r in tc.count(docs, edits=docs["e"], size=size).collect():
            t = texts[r.doc_id] or ""
            assert r.n_tokens == len(enc.encode_ordinary(t))
            for a, b, new in sorted(rows[r.doc_id][2], reverse=True):
                t = t[:a] + new + t[b:]
            assert r.n_edited == len(enc.encode_ordinary(t)) == sum(r.counts), (size, rows[r.doc_id])
            assert sum(r.lengths) == len(t)
    assert tc.count(docs.limit(0)).count() == 0


def test_only_touched_leaves_are_encoded():
    counter = tc.Counter(tc.RANKS, 32)
    text = "some words that go on " * 400
    tree = counter.build(text)
    after, again = counter.edit(tree, text, 4000, 4003, "new")
    assert again < 200 and tree.total == len(tc.encoding(tc.RANKS).encode_ordinary(after))
