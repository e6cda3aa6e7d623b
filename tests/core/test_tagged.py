"""The joint search over many sentences at once against `Tagger.decode` over each."""

import random

import numpy as np
import pytest

from affixlm.operators import tagged
from affixlm.operators.kernel import Lattice, Tagger, Trigrams

ROWS = [("<s>", "<s>", "un#", 2), ("<s>", "un#", "do", 2), ("un#", "do", "+ing", 1), ("do", "+ing", "do", 2), ("<s>", "<s>", "do", 3), ("<s>", "do", "<unk>", 1), ("do", "<unk>", "+ing", 1), ("<s>", "<s>", "<unk>", 1), ("+ing", "+s", "do", 1)]
RUNS = {("p", "un"): [("un",), ("u", "n")], ("p", "u"): [("u",)], ("s", "ing"): [("ing",), ("i", "ng")], ("s", "ings"): [("ing", "s")], ("s", "s"): [("s",)]}
TAGS = [("<s>", "<s>", "P", 2), ("<s>", "P", "V", 2), ("P", "V", "S", 1), ("<s>", "<s>", "V", 2), ("<s>", "<s>", "N", 1), ("<s>", "V", "N", 1), ("V", "N", "S", 1), ("V", "S", "N", 3)]
EMISSION = {("P", "un#"): -0.1, ("V", "do"): -0.4, ("N", "do"): -1.2, ("S", "+ing"): -0.2, ("S", "+s"): -0.3}
OPTIONS = {"un#": ["P"], "do": ["V", "N"], "+ing": ["S"], "+s": ["S"]}


@pytest.mark.parametrize("beam", [1, 2, 3, 10, None])
@pytest.mark.parametrize("weights", [(1.0, 1.0, 1.0), (0.5, 2.0, 0.7)])
def test_together_as_each_alone(beam, weights, monkeypatch):
    pick = random.Random(5)
    words = ["undoing", "do", "doings", "unsings", "u", "s", "uning", "xyz", "undo"]
    sents = [[pick.choice(words) for _ in range(pick.choice((1, 1, 2, 5, 9, 20)))] for _ in range(150)] + [[pick.choice(words) for _ in range(200)]]
    t = Trigrams(ROWS, (0.2, 0.3, 0.5))
    tagger = Tagger(t, Trigrams(TAGS, (0.2, 0.3, 0.5)), EMISSION, OPTIONS, {"N": -2.0, "V": -2.5, "P": -3.0}, weights)
    lattice = Lattice(RUNS, t.vocabulary)
    for ways, dense in ((tagged.WAYS, tagged.TAGS), (2000, tagged.TAGS), (tagged.WAYS, 2)):
        monkeypatch.setattr(tagged, "WAYS", ways)
        monkeypatch.setattr(tagged, "TAGS", dense)
        search = tagged.Tagged(lattice, tagger)
        chosen, row, score = search.decode(words, np.array([words.index(w) for s in sents for w in s]), np.array([len(s) for s in sents]), beam)
        at = 0
        for s, got in zip(sents, score, strict=True):
            want, path, tags = tagger.decode(s, lattice, beam)
            assert abs(got - want) <= 1e-6
            assert [search.candidates[k][:3] for k in chosen[at : at + len(s)]] == [c[:3] for c in path]
            assert [search.row_tags[k] for k in row[at : at + len(s)]] == tags
            at += len(s)
