"""Rounds over nested parts, split once, against a round of its own over each part."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.operators import bootstrap, split
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_nested_as_each_alone(spark):
    c = Q.Corpus(spark, SF, "en", 2000)
    s, cfg, bounds = Q.seed_state(c), bootstrap.Config(parts=1, threshold=2), [2000, 2803, 9001, 15017]
    known = bootstrap.lasting(c.gold(), s)
    for end, got in zip(bounds[1:], bootstrap.nested(s, c.placed, bounds, c.gold(), cfg, known), strict=True):
        want = bootstrap.grow(s, split.portion(c.placed, (F.lit(bounds[0]), F.lit(end).cast("long"))), c.gold(), cfg, None, known)
        for a, b in ((got.c3, want.c3), (got.stems, want.stems), (got.weights, want.weights)):
            assert a.count() == b.count() > 0 and a.exceptAll(b.select(a.columns)).count() == 0
