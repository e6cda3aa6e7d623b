"""Sentence decoding inside Arrow batches: candidates from the (bounded) composition table, model lookups, beam or exact search. Pure Python; no Spark objects."""

from __future__ import annotations

import math
from collections.abc import Callable

PAD, UNKNOWN = "<s>", "<unk>"


class Lattice:
    """Candidate splits of a word, from {(side, surface): runs}."""

    def __init__(self, runs: dict[tuple[str, str], list[tuple[str, ...]]], vocabulary: set[str], min_stem: int = 1):
        self.runs, self.vocabulary, self.min_stem, self.known = runs, vocabulary, min_stem, {}
        self.most = max((len(s) for _, s in runs), default=0)
        self.heads, self.tails = ({s: found for (of, s), found in runs.items() if of == side} for side in ("p", "s"))
        self.lengths = [sorted({len(s) for s in found}) for found in (self.heads, self.tails)]

    def __call__(self, word: str) -> list[tuple]:
        """(prefixes, stem, suffixes, morphemes as read, known stem, morphemes as written), fewest morphemes first, then by text."""
        found = self.known.get(word)
        if found is None:
            n = len(word)
            heads = [(0, ())] + [(k, r) for k in self.lengths[0] if k <= n - self.min_stem for r in self.heads.get(word[:k], ())]
            tails = [(0, ())] + [(k, r) for k in self.lengths[1] if k <= n - self.min_stem for r in self.tails.get(word[n - k :], ())]
            found = []
            for a, p in heads:
                for b, s in tails:
                    if a + b <= n - self.min_stem or a + b == 0:
                        stem = word[a : n - b]
                        marks = [x + "#" for x in p], ["+" + x for x in s]
                        ok = stem in self.vocabulary
                        found.append((p, stem, s, (*marks[0], stem if ok else UNKNOWN, *marks[1]), ok, (*marks[0], stem, *marks[1])))
            if len(found) > 1:
                found.sort(key=lambda c: (len(c[3]), " ".join(c[5])))
            if len(self.known) > 500_000:
                self.known.clear()
            self.known[word] = found
        return found


class Trigrams:
    """The interpolated model as lookup tables of one language."""

    def __init__(self, rows, weights: tuple[float, float, float], fraction: float = 1e-9):
        self.c3, self.h2, self.c2, self.h1, self.c1, self.total = {}, {}, {}, {}, {}, 0
        for a, b, m, n in rows:
            self.c3[a, b, m] = n
            for table, key in ((self.h2, (a, b)), (self.c2, (b, m)), (self.h1, b), (self.c1, m)):
                table[key] = table.get(key, 0) + n
            self.total += n
        self.weights, self.fraction, self.seen = weights, math.log(fraction), {}

    @property
    def vocabulary(self) -> set[str]:
        return set(self.c1) - {UNKNOWN}

    def __call__(self, a: str, b: str, m: str) -> float:
        got = self.seen.get((a, b, m))
        if got is None:
            l1, l2, l3 = self.weights
            c1 = self.c1.get(m)
            p1 = c1 / self.total if c1 else 1 / max(self.total + len(self.c1), 1)
            h1, h2 = self.h1.get(b), self.h2.get((a, b))
            p2 = self.c2.get((b, m), 0) / h1 if h1 else None
            if h2:
                p = l3 * self.c3.get((a, b, m), 0) / h2 + (l2 * p2 + l1 * p1 if h1 else (l1 + l2) * p1)
            else:
                p = (l2 * p2 + l1 * p1) / (l1 + l2) if h1 and l1 + l2 > 0 else p1
            got = math.log(p) if p > 0 else -1e9
            if len(self.seen) > 2_000_000:
                self.seen.clear()
            self.seen[a, b, m] = got
        return got


def decode(words: list[str], lattice: Callable, score: Callable, fraction: float, beam: int | None = 10, recombine: bool = True) -> list[list[tuple[float, list[tuple]]]]:
    """All final hypotheses, best first, as (score, chosen candidates). beam=None keeps one hypothesis per last two morphemes and no cap."""
    live = [(0.0, 0, PAD, PAD, None)]
    for word in words:
        grown = []
        for cand in lattice(word):
            fixed = 0.0 if cand[4] else fraction
            for hyp in live:
                s, a, b = hyp[0] + fixed, hyp[2], hyp[3]
                for m in cand[3]:
                    s += score(a, b, m)
                    a, b = b, m
                grown.append((s, hyp[1] + len(cand[3]), a, b, (cand, hyp[4])))
        grown.sort(key=lambda h: (-round(h[0], 9), h[1]))
        if recombine or beam is None:
            kept, seen = [], set()
            for h in grown:
                if (h[2], h[3]) not in seen:
                    seen.add((h[2], h[3]))
                    kept.append(h)
            grown = kept
        live = grown if beam is None else grown[:beam]
    out = []
    for h in live:
        path, node = [], h[4]
        while node is not None:
            path.append(node[0])
            node = node[1]
        out.append((h[0], path[::-1]))
    return out


class Tagger:
    """Joint score: morpheme trigram, tag trigram and emission; a state holds the last two morphemes and tags. Of hypotheses with one state the best is kept, which loses nothing;
    a beam cuts at word ends only, and none does not cut."""

    def __init__(self, morphs: Trigrams, tags: Trigrams, emission: dict[tuple[str, str], float], options: dict[str, list[str]], open_tags: dict[str, float], weights=(1.0, 1.0, 1.0)):
        self.morphs, self.tags, self.emission, self.options, self.open, self.weights = morphs, tags, emission, options, open_tags, weights

    def choices(self, m: str) -> list[tuple[str, float]]:
        if m == UNKNOWN:
            return list(self.open.items())
        return [(t, self.emission[t, m]) for t in self.options.get(m, ())] or list(self.open.items())

    def decode(self, words: list[str], lattice: Callable, beam: int | None = 10) -> tuple[float, list[tuple], list[str]]:
        wm, wt, we = self.weights
        live = [(0.0, 0, PAD, PAD, PAD, PAD, None)]
        for word in words:
            grown = []
            for cand in lattice(word):
                states = [(h[0] + (0.0 if cand[4] else self.morphs.fraction), h[2], h[3], h[4], h[5], (), h) for h in live]
                for m in cand[3]:
                    best: dict[tuple, tuple] = {}
                    for s, a, b, x, y, own, h in states:
                        lm = wm * self.morphs(a, b, m)
                        for t, e in self.choices(m):
                            now = s + lm + wt * self.tags(x, y, t) + we * e
                            was = best.get((b, m, y, t))
                            if was is None or round(now, 9) > round(was[0], 9):
                                best[b, m, y, t] = (now, b, m, y, t, (*own, t), h)
                    states = list(best.values())
                grown += [(s, h[1] + len(cand[3]), a, b, x, y, (cand, own, h[6])) for s, a, b, x, y, own, h in states]
            grown.sort(key=lambda v: (-round(v[0], 9), v[1]))
            kept, seen = [], set()
            for h in grown:
                if h[2:6] not in seen:
                    seen.add(h[2:6])
                    kept.append(h)
            live = kept if beam is None else kept[:beam]
        path, tags, node = [], [], live[0][6]
        while node is not None:
            path.append(node[0])
            tags.append(list(node[1]))
            node = node[2]
        return live[0][0], path[::-1], tags[::-1]
