"""Joint search against all segmentations and tag sequences; searches with a broadcast and a joined model agree; what queries share is made anew when its tables are gone."""

import itertools
import math
import os
import shutil

import pytest
from pyspark.sql import functions as F

from affixlm.operators import decode, joint
from affixlm.operators.kernel import PAD, Lattice, Tagger, Trigrams
from affixlm.plans import queries as Q
from affixlm.sources import io

SF = "/root/testdata/sf0.001"


def test_joint_equals_all_paths():
    rows = [("<s>", "<s>", "un#", 2), ("<s>", "un#", "do", 2), ("un#", "do", "+ing", 1), ("<s>", "<s>", "do", 3), ("<s>", "do", "<unk>", 1), ("do", "<unk>", "+ing", 1), ("<s>", "<s>", "<unk>", 1)]
    tags = [("<s>", "<s>", "P", 2), ("<s>", "P", "V", 2), ("P", "V", "S", 1), ("<s>", "<s>", "V", 2), ("<s>", "<s>", "N", 1), ("<s>", "V", "N", 1), ("V", "N", "S", 1)]
    morphs, lm = Trigrams(rows, (0.2, 0.3, 0.5)), Trigrams(tags, (0.2, 0.3, 0.5))
    emission = {("P", "un#"): -0.1, ("V", "do"): -0.4, ("N", "do"): -1.2, ("S", "+ing"): -0.2}
    options = {"un#": ["P"], "do": ["V", "N"], "+ing": ["S"]}
    open_tags = {"N": -2.0, "V": -2.5}
    lattice = Lattice({("p", "un"): [("un",)], ("s", "ing"): [("ing",)], ("p", "u"): [("u",)]}, morphs.vocabulary)
    tagger = Tagger(morphs, lm, emission, options, open_tags)
    for words in (["undoing"], ["do", "dig"], ["undo", "singing"], ["uning", "do", "undoing"]):
        best = -math.inf
        for path in itertools.product(*map(lattice, words)):
            seq = [m for c in path for m in c[3]]
            fixed = sum(0.0 if c[4] else morphs.fraction for c in path)
            for chosen in itertools.product(*map(tagger.choices, seq)):
                m, t = [PAD, PAD, *seq], [PAD, PAD, *(x for x, _ in chosen)]
                best = max(best, fixed + sum(morphs(*m[i : i + 3]) + lm(*t[i : i + 3]) for i in range(len(seq))) + sum(e for _, e in chosen))
        score, path, found = tagger.decode(words, lattice, None)
        assert abs(score - best) < 1e-9 and [len(c[3]) for c in path] == [len(t) for t in found]


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_joined_model_gives_the_same(spark, monkeypatch):
    c = Q.Corpus(spark, SF, "en", 1000)
    s, tags = Q.seed_state(c), joint.tables(c.gold())
    sents = c.sentences("test").where(F.size("words") <= 12).limit(40)
    shown = lambda df: sorted((r.h, r.start, r.stem, tuple(r.prefixes), tuple(r.suffixes), r.tags and tuple(r.tags), round(r.logp, 6)) for r in df.collect())
    want = [shown(decode.split(sents, s.c3, s.weights, s.comps, 10, t)) for t in (None, tags)]
    monkeypatch.setattr(decode, "BROADCAST_BYTES", 10)
    assert [shown(decode.split(sents, s.c3, s.weights, s.comps, 10, t)) for t in (None, tags)] == want and want[0]


def test_once_follows_inputs_and_tables(spark, tmp_path):
    path, made = str(tmp_path / "in"), []

    def make():
        made.append(1)
        return io.stored(spark.range(3).toDF("x"))

    ask = lambda: io.once(spark, [path], "t", make, lambda df: [df])
    spark.range(1).write.parquet(path)
    first = ask()
    assert ask() is first and len(made) == 1
    shutil.rmtree(first.inputFiles()[0].replace("file://", "").rsplit("/", 1)[0])
    assert ask().count() == 3 and len(made) == 2
    spark.range(5).write.mode("overwrite").parquet(path)
    assert ask().count() == 3 and len(made) == 3
