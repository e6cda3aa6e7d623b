"""Texts with very many matches: time grows with the matches, and results are those of brute force."""

import random
import time

from affixlm.llm import pii, secrets

from test_operators import PII, SECRETS, brute_base


def test_many_secrets_in_one_text(spark):
    rnd = random.Random(3)
    run = lambda: "".join(rnd.choice("abcdefghijklmnopqrstuvwxyzABCDEFGHIJ0123456789") for _ in range(32))
    took = []
    for n in (200, 5_000, 20_000):
        text = " ".join(f"token={run()} , {run()} ;" for _ in range(n))
        began = time.time()
        r = secrets.find(spark.createDataFrame([(1, text)], "doc_id long, text string")).collect()[0]
        took.append(time.time() - began)
        if n == 200:
            counts, spans = brute_base(text, SECRETS)
            assert [r.n_assign, r.n_access, r.n_hex] == counts and set(spans.split(",")) <= set(r.spans.split(","))
        assert r.n_assign == n and r.n_random >= 0.9 * n
    assert took[2] < 60


def test_many_addresses_in_one_token(spark):
    sizes = []
    for n in (1_000, 50_000):
        text = ",".join(f"u{i}@h{i}.example.com" for i in range(n))
        began = time.time()
        base = pii.base_spans(text)
        seen = list(pii.mentions(text, base))
        assert len(base) == len(seen) == n and time.time() - began < 20
        sizes.append(sum(len(p) for _, _, p, _, _ in seen) / n)
    assert sizes[1] < 1.1 * sizes[0] and seen[5][2] == "<email> ,"
    counts, _ = brute_base(",".join(f"u{i}@h{i}.example.com" for i in range(50)), PII)
    assert counts[0] == 50


def test_patterns_see_overlapping_spans():
    text = "call +4539148803436467 or 4539 1488 0343 6467 at id 12345678"
    base = pii.base_spans(text)
    seen = list(pii.mentions(text, base))
    assert [(text[s:e], p) for s, e, p, _, k in seen if k < 0] == [("12345678", "at id")]
    assert all(p for *_, p, _, _ in [(s, e, p, x, k) for s, e, p, x, k in seen if s > 5])
