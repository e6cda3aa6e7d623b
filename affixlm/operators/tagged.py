"""The search of `kernel.Tagger` over many sentences at once: the words of one place in their sentences are taken together, as arrays, with the hypotheses that are live there.

Candidates are laid out with each of their tag sequences. What morphemes add is scored once for each pair of last morphemes and way to begin a word, what tags add is read from a dense table.
Order and ties are those of `Tagger.decode`: by score to nine places, fewer morphemes, candidate, rank of the hypothesis, tags in their order. No Spark objects."""

from __future__ import annotations

import itertools

import numpy as np

from .kernel import PAD, UNKNOWN, Lattice, Tagger
from .lockstep import CLASSES, TYPES, Ragged, Scorer, _spread

#: Ways laid out at once, tags that a dense table of four holds; microseconds of a place and, in `Tagger.decode`, of a word.
WAYS, TAGS, PLACE_COST, WORD_COST = 2_000_000, 40, 600, 100


class Tagged:
    """One language's joint search."""

    def __init__(self, lattice: Lattice, tagger: Tagger):
        self.lattice, self.tagger, t = lattice, tagger, tagger.morphs
        self.score = Scorer(t, {x + "#" if side == "p" else "+" + x for (side, _), found in lattice.runs.items() for run in found for x in run})
        self.names = list(self.score.number)
        own = {x for row in tagger.tags.c3 for x in row} | {x for _, x in itertools.chain(*map(self._choices, self.names))}
        self.tags = {x: i for i, x in enumerate([PAD, *sorted(own - {PAD})])}
        self.fits = len(self.tags) <= TAGS
        if self.fits:
            n, wt = len(self.tags), tagger.weights[1]
            three = np.array([wt * tagger.tags(x, y, z) for x in self.tags for y in self.tags for z in self.tags]).reshape(n, n, n)
            #: Score of tags y, z after x and w, of y alone where z is the first (a pad).
            self.gain = three[:, :, :, None] + three[None, :, :, :]
            self.gain[:, :, :, 0] = three
            self.gain = self.gain.ravel()
        self.clear()

    def _choices(self, m: str) -> list[tuple[float, str]]:
        return [(e, t) for t, e in self.tagger.choices(m)]

    def clear(self) -> None:
        self.lattice.known.clear()
        self.types: dict[str, int] = {}
        self.classes: dict[tuple, int] = {}
        self.class_of, self.first, self.candidates = np.zeros(0, np.int64), np.zeros(0, np.int64), []
        #: Of a class: rows (candidate, entry, first two tags, score of the rest, morphemes, place among the rows of one morpheme, group of equal ends, order of the last tags, last two morphemes, last two tags), entries (first two morphemes).
        self.rows, self.entries = Ragged((np.int64,) * 4 + (np.float64,) + (np.int64,) * 8), Ragged((np.int64, np.int64))
        self.single, self.groups, self.row_tags = np.zeros(0, np.int64), np.zeros(0, np.int64), []

    def _made(self, key: tuple) -> tuple[list, list, int, int]:
        """Rows, entries, rows of one morpheme and groups of a class."""
        (wm, wt, we), t, tag, n = self.tagger.weights, self.tagger, self.tags, len(self.tags)
        rows, entries, ends, single = [], {}, {}, 0
        for j, seq in enumerate(key):
            morphs = [self.names[m] for m in seq]
            fixed = (t.morphs.fraction if UNKNOWN in morphs else 0.0) + wm * sum(t.morphs(*morphs[i - 2 : i + 1]) for i in range(2, len(seq)))
            entry = entries.setdefault((seq[0], seq[1] if len(seq) > 1 else -1), len(entries))
            options = [list(enumerate(t.choices(m))) for m in morphs]
            for chosen in itertools.product(*options):
                tags = [x for _, (x, _) in chosen]
                rest = fixed + we * sum(e for _, (_, e) in chosen) + wt * sum(t.tags(*tags[i - 2 : i + 1]) for i in range(2, len(seq)))
                last = [tag[x] for x in tags[-2:]]
                if len(seq) == 1:
                    rows.append((j, entry, 0, tag[tags[0]] * n, rest, 1, single, -1, chosen[0][0], -1, seq[0], -1, last[0]))
                    single += 1
                else:
                    group = ends.setdefault((*seq[-2:], *last), len(ends))
                    rows.append((j, entry, 0, tag[tags[0]] * n + tag[tags[1]], rest, len(seq), -1, group, chosen[-2][0] * len(options[-1]) + chosen[-1][0], *seq[-2:], *last))
                self.row_tags.append(tags)
        return rows, list(entries), single, len(ends)

    def numbers(self, words: list[str]) -> np.ndarray:
        """Type numbers of distinct words; new ones are added."""
        if len(self.types) > TYPES or len(self.classes) > CLASSES:
            self.clear()
        no, found, sizes, made = self.score.number, [], [], []
        for w in words:
            if w not in self.types:
                self.types[w] = len(self.types)
                cands = self.lattice(w)
                key = tuple([tuple([no[m] for m in c[3]]) for c in cands])
                k = self.classes.get(key)
                if k is None:
                    k = self.classes[key] = len(self.classes)
                    made.append(self._made(key))
                found.append(k)
                sizes.append(len(cands))
                self.candidates += cands
        if found:
            self.class_of, size = np.append(self.class_of, found), np.array(sizes)
            self.first = np.append(self.first, len(self.candidates) - size.sum() + np.cumsum(size) - size)
        if made:
            rows, entries, single, groups = zip(*made, strict=True)
            self.rows.add(rows)
            self.entries.add(entries)
            self.single, self.groups = np.append(self.single, single), np.append(self.groups, groups)
        return np.array([self.types[w] for w in words], np.int64)

    def decode(self, words: list[str], type_of: np.ndarray, size: np.ndarray, beam: int | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(candidate number and row of tags of each word, score of each sentence), as `Lockstep.decode`."""
        types = self.numbers(words)[type_of]
        start = np.cumsum(size) - size
        chosen, row, score = np.zeros(len(types), np.int64), np.zeros(len(types), np.int64), np.zeros(len(size))
        order = np.argsort(-size, kind="stable")
        length = size[order]
        alone = int(np.argmin(np.append(length, 0) * PLACE_COST + np.append(0, np.cumsum(length)) * WORD_COST)) if self.fits else len(size)
        for i in order[:alone]:
            a = start[i]
            score[i], path, tags = self.tagger.decode([words[k] for k in type_of[a : a + size[i]]], self.lattice, beam)
            for at, (c, found) in enumerate(zip(path, tags, strict=True), a):
                k = types[at]
                j = next(j for j, x in enumerate(self.lattice(words[type_of[at]])) if x[0] == c[0] and x[2] == c[2])
                of = self.class_of[k]
                chosen[at] = self.first[k] + j
                row[at] = next(r for r in range(self.rows.start[of], self.rows.start[of] + self.rows.size[of]) if self.rows.columns[0][r] == j and self.row_tags[r] == found)
        if alone < len(size):
            self._part(order[alone:], types, start, size, beam, chosen, row, score)
        return chosen, row, score

    def _part(self, part: np.ndarray, types: np.ndarray, start: np.ndarray, size: np.ndarray, beam: int | None, chosen: np.ndarray, row_of: np.ndarray, score: np.ndarray) -> None:
        """Decodes the sentences of part, longest first, into chosen, row_of and score."""
        most = max(1, WAYS // max(1, 64 if beam is None else 6 * beam))
        for begin in range(0, len(part), most):
            self._together(part[begin : begin + most], types, start, size, beam, chosen, row_of, score)

    def _together(self, part: np.ndarray, types: np.ndarray, start: np.ndarray, size: np.ndarray, beam: int | None, chosen: np.ndarray, row_of: np.ndarray, score: np.ndarray) -> None:
        cand, entry, _, later, rest, morphs, single, group, last, end_a, end_b, end_x, end_y = self.rows.columns
        rows, entries, n = self.rows, self.entries, len(self.tags)
        length, count, wm = size[part], len(part), self.tagger.weights[0]
        pad = self.score.number[PAD]
        live = np.searchsorted(-length, -np.arange(1, length[0] + 2), "right")  # sentences of more than t words
        # Hypotheses by sentence, then rank.
        sent, held, value, pieces = np.arange(count), np.ones(count, np.int64), np.zeros(count), np.zeros(count, np.int64)
        a, b, x, y = np.full(count, pad), np.full(count, pad), np.zeros(count, np.int64), np.zeros(count, np.int64)
        past: list[tuple[np.ndarray, np.ndarray]] = []
        ended: list[np.ndarray] = []
        for t in range(int(length[0])):
            now = int(live[t])
            if now < len(held):
                held = held[:now]
                keep = slice(0, int(held.sum()))
                sent, value, pieces, a, b, x, y = (c[keep] for c in (sent, value, pieces, a, b, x, y))
            k = self.class_of[types[start[part[:now]] + t]]
            first = np.cumsum(held) - held
            rank = np.arange(len(sent)) - first[sent]
            # Different last morphemes, and different last morphemes with their tags, of each sentence.
            v = self.score.size
            pair, at, pair_no = np.unique((sent * v + a) * v + b, return_index=True, return_inverse=True)
            pairs = np.bincount(sent[at], minlength=now)
            pair_first = np.cumsum(pairs) - pairs
            state, head, slot = np.unique((sent * v + b) * n + y, return_index=True, return_inverse=True)
            slots = np.bincount(sent[head], minlength=now)
            lead = rank[head]  # rows of one sentence are by rank: the first is the least
            slot_first = np.cumsum(slots) - slots
            # What the morphemes add.
            word, local, gain_first = _spread(pairs * entries.size[k])
            e = local // pairs[word]
            p = at[pair_first[word] + local - e * pairs[word]]
            e += entries.start[k[word]]
            m1, m2 = (c[e] for c in entries.columns)
            lm = self.score(a[p], b[p], m1)
            two = np.flatnonzero(m2 >= 0)
            lm[two] += self.score(b[p[two]], m1[two], m2[two])
            lm *= wm
            # Ways: each hypothesis with each row.
            word, local, _ = _spread(held * rows.size[k])
            r = local // held[word]
            h = first[word] + local - r * held[word]
            r += rows.start[k[word]]
            found = value[h] + rest[r] + lm[gain_first[word] + entry[r] * pairs[word] + pair_no[h] - pair_first[word]] + self.gain[(x[h] * n + y[h]) * n * n + later[r]]
            one = single[r]
            ones = self.single[k] * slots
            into = ones + self.groups[k]
            base = np.cumsum(into) - into
            target = base[word] + np.where(one >= 0, one * slots[word] + slot[h] - slot_first[word], ones[word] + group[r])
            near = np.rint(found * 1e9)
            best = np.full(int(into.sum()), -np.inf)
            np.maximum.at(best, target, near)
            some = np.flatnonzero(near == best[target])
            turn = ((pieces[h[some]] + morphs[r[some]]) << 40) + ((r[some] - rows.start[k[word[some]]]) << 20) + rank[h[some]]
            soon = np.full(len(best), np.iinfo(np.int64).max)
            np.minimum.at(soon, target[some], turn)
            some = some[turn == soon[target[some]]]
            pick = np.empty(len(best), np.int64)
            pick[target[some]] = some
            # Ranks, and the cut to the beam.
            r, h, found, one = r[pick], h[pick], found[pick], one[pick] >= 0
            pieces = pieces[h] + morphs[r]
            turn = (pieces << 44) + (cand[r] << 34) + (np.where(one, lead[slot[h]], 0) << 20) + last[r]
            sent = np.repeat(np.arange(now), into)
            line = np.lexsort((turn, -best, sent))
            if beam is not None:
                line = line[np.arange(len(line)) - np.repeat(base, into) < beam]
                held = np.minimum(into, beam)
            else:
                held = into
            sent, r, h, one, pieces, value = sent[line], r[line], h[line], one[line], pieces[line], found[line]
            a, b, x, y = np.where(one, b[h], end_a[r]), end_b[r], np.where(one, y[h], end_x[r]), end_y[r]
            past.append((h, r))
            done = int(live[t + 1])
            ended.append((np.cumsum(held) - held)[done:])
            score[part[done:now]] = value[ended[-1]]
        # Back from the best.
        h = np.zeros(0, np.int64)
        for t in range(len(past) - 1, -1, -1):
            h = np.append(h, ended[t])
            back, r = past[t]
            where = start[part[: len(h)]] + t
            row_of[where] = r[h]
            chosen[where] = self.first[types[where]] + cand[r[h]]
            h = back[h]


__all__ = ["Tagged"]
