"""The search of `kernel.decode` over many sentences at once: words of one place in their sentences are taken together, as arrays.

What a word can follow is known from its class (its candidates as read) and the class of the word before it, so all hypotheses of a batch are laid out and scored first; then each place takes the best way
into each pair of last morphemes and cuts to the beam, by score to nine places, fewer morphemes, candidate and rank, as `kernel.decode` does. No Spark objects."""

from __future__ import annotations

import math

import numpy as np

from .kernel import PAD, UNKNOWN, Lattice, Trigrams, decode
from .packed import BITS, IDS, PAIR

#: Types and classes kept in a worker; words and ways laid out at once; microseconds of a place and, in `kernel.decode`, of a word.
TYPES, CLASSES, WORDS, WAYS, PLACE_COST, WORD_COST = 150_000, 80_000, 120_000, 3_000_000, 150, 9
#: Words of a long sentence that are laid out at once where trigrams are only named.
PIECE = 2_000
#: Keys of a table from which it is searched in the order of what is asked, where that is MANY keys or more.
LARGE, MANY = 50_000, 2_000


class Table:
    """Counts by integer key; 0 for a key without one."""

    def __init__(self, found: dict[int, int] | tuple[np.ndarray, np.ndarray], ready: bool = False):
        """ready: keys are sorted and differ."""
        if isinstance(found, dict):
            found = np.fromiter(found.keys(), np.int64, len(found)), np.fromiter(found.values(), np.float64, len(found))
        keys, counts = found
        if len(keys) and not ready:  # equal keys add up
            order = np.argsort(keys, kind="stable")
            keys, counts = keys[order], counts[order]
            new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
            keys, counts = keys[new], np.add.reduceat(counts, new)
        self.keys = np.append(keys, np.iinfo(np.int64).max)
        self.counts = np.append(counts, counts.dtype.type(0))

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        if len(self.keys) < LARGE or len(keys) < MANY:
            at = np.searchsorted(self.keys, keys)
            return np.where(self.keys[at] == keys, self.counts[at], 0.0)
        order, out = np.argsort(keys), np.empty(len(keys))  # in order, as a large table is far from the processor
        keys = keys[order]
        at = np.searchsorted(self.keys, keys)
        out[order] = np.where(self.keys[at] == keys, self.counts[at], 0.0)
        return out


class Counts:
    """`Trigrams` as sorted arrays, for models of many trigrams: numbers of a, b and m in names, and counts."""

    def __init__(self, names: list[str], a: np.ndarray, b: np.ndarray, m: np.ndarray, n: np.ndarray, weights: tuple[float, float, float], fraction: float = 1e-9):
        self.names = names + [x for x in (PAD, UNKNOWN) if x not in names]
        self.rows, self.weights, self.fraction, self.total, self.seen = (a, b, m, n), weights, math.log(fraction), int(n.sum()), {}
        self.number = {x: i for i, x in enumerate(self.names)}
        v, count = len(self.names), n.astype(np.float64)
        a, b, m = (x.astype(np.int64) for x in (a, b, m))
        self.c3, self.h2, self.c2 = Table(((a * v + b) * v + m, count)), Table((a * v + b, count)), Table((b * v + m, count))
        self.h1, self.c1, self.base = np.bincount(b, count, v), np.bincount(m, count, v), v
        self.types = int(np.count_nonzero(self.c1))

    @staticmethod
    def keyed(names: list[str], keys: np.ndarray, n: np.ndarray, weights: tuple[float, float, float], fraction: float = 1e-9) -> Counts:
        """From sorted keys of `packed`."""
        out, total = Counts.__new__(Counts), int(n.sum(dtype=np.int64))
        out.names = names + [x for x in (PAD, UNKNOWN) if x not in names]
        out.weights, out.fraction, out.total, out.seen, out.base = weights, math.log(fraction), total, {}, 1 << BITS
        out.number, v = {x: i for i, x in enumerate(out.names)}, len(out.names)
        kind = np.int32 if total < 1 << 31 else np.int64

        def over(pairs: np.ndarray, n: np.ndarray) -> Table:
            new = np.flatnonzero(np.append(True, pairs[1:] != pairs[:-1])) if len(pairs) else np.zeros(0, np.int64)
            return Table((pairs[new], np.add.reduceat(n, new, dtype=kind) if len(new) else n.astype(kind)), True)

        out.c3, out.h2 = Table((keys, n), True), over(keys >> BITS, n)
        out.h1, out.c1 = np.bincount(keys >> BITS & IDS, n, v), np.bincount(keys & IDS, n, v)
        pairs = keys & PAIR
        order = np.argsort(pairs)
        out.c2 = over(pairs[order], n[order])
        out.types = int(np.count_nonzero(out.c1))
        return out

    def extended(self, more: list[str]) -> Counts:
        """With names that were not counted."""
        if self.base < 1 << BITS:
            return Counts(self.names + more, *self.rows, self.weights)
        out = Counts.__new__(Counts)
        out.__dict__.update(self.__dict__)
        out.names = self.names + more
        out.number = {x: i for i, x in enumerate(out.names)}
        out.h1, out.c1 = (np.append(x, np.zeros(len(more))) for x in (self.h1, self.c1))
        return out

    @property
    def vocabulary(self) -> set[str]:
        return {self.names[i] for i in np.flatnonzero(self.c1).tolist()} - {UNKNOWN}

    def __call__(self, a: str, b: str, m: str) -> float:
        got = self.seen.get((a, b, m))
        if got is None:
            v, (l1, l2, l3) = self.base, self.weights
            x, y, z = (self.number.get(k, -1) for k in (a, b, m))
            at = lambda table, *key: float(table(np.array([sum(k * v**i for i, k in enumerate(reversed(key)))]))[0]) if min(key) >= 0 else 0.0
            c1 = self.c1[z] if z >= 0 else 0
            p1 = c1 / self.total if c1 else 1 / max(self.total + self.types, 1)
            h1, h2 = self.h1[y] if y >= 0 else 0, at(self.h2, x, y)
            low = l2 * at(self.c2, y, z) / h1 + l1 * p1 if h1 else (l1 + l2) * p1
            p = l3 * at(self.c3, x, y, z) / h2 + low if h2 else low / (l1 + l2) if h1 and l1 + l2 > 0 else p1
            got = math.log(p) if p > 0 else -1e9
            if len(self.seen) > 500_000:
                self.seen.clear()
            self.seen[a, b, m] = got
        return got


class Found(Counts):
    """The part of a model that some sentences need, from counts looked up elsewhere: `Counts` with all of its names, but only with those of their pairs and triples."""

    def __init__(self, names: list[str], number: dict[str, int], c3: Table, h2: Table, c2: Table, h1: np.ndarray, c1: np.ndarray, total: int, types: int, weights: tuple[float, float, float], fraction: float = 1e-9, base: int = 0):
        self.names, self.number, self.c3, self.h2, self.c2, self.h1, self.c1 = names, number, c3, h2, c2, h1, c1
        self.total, self.types, self.weights, self.fraction, self.seen, self.base = total, types, weights, math.log(fraction), {}, base or len(names)


class Asked:
    """In the place of a Scorer: keeps what is asked for, and gives no score."""

    def __init__(self, number: dict[str, int], base: int = 0):
        self.number, self.size, self.keys = number, base or len(number), []

    def h2(self, keys: np.ndarray) -> np.ndarray:
        return np.zeros(len(keys))

    def __call__(self, a: np.ndarray, b: np.ndarray, m: np.ndarray, h2: np.ndarray | None = None) -> np.ndarray:
        self.keys.append((a * self.size + b) * self.size + m)
        return np.zeros(len(a))


class Scorer:
    """`Trigrams` over arrays of morpheme numbers."""

    def __init__(self, t: Trigrams | Counts, more: set[str]):
        if isinstance(t, Counts):
            if missing := sorted(more - t.number.keys()):
                t = t.extended(missing)
            self.number, self.size, self.c3, self.h2, self.c2, self.h1, self.weights = t.number, t.base, t.c3, t.h2, t.c2, t.h1, t.weights
            self.p1 = np.where(t.c1 > 0, t.c1 / max(t.total, 1), 1 / max(t.total + t.types, 1))
            return
        names = [PAD, UNKNOWN, *sorted((set(t.c1) | set(t.h1) | more) - {PAD, UNKNOWN})]
        self.number = no = {m: i for i, m in enumerate(names)}
        self.size = v = len(names)
        self.c3 = Table({(no[a] * v + no[b]) * v + no[m]: n for (a, b, m), n in t.c3.items()})
        self.h2, self.c2 = (Table({no[a] * v + no[b]: n for (a, b), n in found.items()}) for found in (t.h2, t.c2))
        self.h1, c1 = (np.array([found.get(m, 0) for m in names], np.float64) for found in (t.h1, t.c1))
        self.p1 = np.where(c1 > 0, c1 / max(t.total, 1), 1 / max(t.total + len(t.c1), 1))
        self.weights = t.weights

    def __call__(self, a: np.ndarray, b: np.ndarray, m: np.ndarray, h2: np.ndarray | None = None) -> np.ndarray:
        """Log-probabilities; h2: counts of the pairs a, b where they are at hand."""
        l1, l2, l3 = self.weights
        ab = a * self.size + b
        h2, h1, p1 = self.h2(ab) if h2 is None else h2, self.h1[b], self.p1[m]
        seen = np.flatnonzero(h2)
        p2 = self.c2(b * self.size + m) / np.maximum(h1, 1)
        low = np.where(h1 > 0, l2 * p2 + l1 * p1, (l1 + l2) * p1)
        p = np.where(h1 > 0, low / (l1 + l2), p1) if l1 + l2 > 0 else p1.copy()
        p[seen] = l3 * self.c3(ab[seen] * self.size + m[seen]) / h2[seen] + low[seen]
        with np.errstate(divide="ignore"):
            return np.where(p > 0, np.log(p), -1e9)


class Ragged:
    """Rows of integers or floats that are added at the end: start and size of each, and columns of their items."""

    def __init__(self, kinds: tuple):
        self.size, self.start, self.columns = np.zeros(0, np.int64), np.zeros(0, np.int64), [np.zeros(0, k) for k in kinds]

    def add(self, rows: list[list[tuple]]) -> None:
        size = np.array([len(r) for r in rows], np.int64)
        self.start = np.append(self.start, len(self.columns[0]) + np.cumsum(size) - size)
        self.size = np.append(self.size, size)
        each = list(zip(*(x for r in rows for x in r), strict=True)) or [[]] * len(self.columns)
        self.columns = [np.append(c, np.array(e, c.dtype)) for c, e in zip(self.columns, each, strict=True)]


def _spread(size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of each item, place of each item in its row, first item of each row) of rows of these sizes."""
    start = np.cumsum(size) - size
    row = np.repeat(np.arange(len(size)), size)
    return row, np.arange(len(row)) - start[row], start


class Lockstep:
    """One language's search. Candidates of a type are in the order of `Lattice`."""

    def __init__(self, lattice: Lattice, t: Trigrams | Counts | None, score: Asked | None = None):
        self.lattice, self.t = lattice, t
        self.score = score or Scorer(t, {x + "#" if side == "p" else "+" + x for (side, _), found in lattice.runs.items() for run in found for x in run})
        self.clear()

    def clear(self) -> None:
        self.lattice.known.clear()
        self.types: dict[str, int] = {}
        self.classes: dict[tuple, int] = {}
        self.class_of = np.zeros(0, np.int64)
        self.candidates: list[tuple] = []
        self.first = np.zeros(0, np.int64)
        #: Of a class: candidates (first and second morpheme, score of the others, morphemes, group), groups by their last two morphemes (these, place of the last), last morphemes; the whole word's comes first.
        self.cands, self.groups, self.lasts = Ragged((np.int64, np.int64, np.float64, np.int64, np.int64)), Ragged((np.int64, np.int64, np.int64)), Ragged((np.int64,))
        self._extend([()])

    def _extend(self, keys: list[tuple]) -> None:
        """Classes of candidates as read; the empty one opens a sentence."""
        pad, unknown, cands, groups, lasts, inner = self.score.number[PAD], self.score.number[UNKNOWN], [], [], [], []
        fixed = self.t.fraction if self.t else 0.0
        for key in keys:
            ends: dict[tuple, int] = {}
            last = {seq[0]: 0 for seq in key if len(seq) == 1} or {pad: 0}
            rows = []
            for seq in key:
                if len(seq) > 1:
                    last.setdefault(seq[-1], len(last))
                    group = ends.setdefault(seq[-2:], len(ends))
                else:
                    group = -1
                for i in range(2, len(seq)):
                    inner.append((len(cands), len(rows), *seq[i - 2 : i + 1]))
                rows.append([seq[0], seq[1] if len(seq) > 1 else -1, fixed if unknown in seq else 0.0, len(seq), group])
            cands.append(rows)
            groups.append([(a, b, last[b]) for a, b in ends])
            lasts.append([(m,) for m in last])
        if inner:
            k, c, *abm = np.array(inner, np.int64).T
            for i, j, lp in zip(k.tolist(), c.tolist(), self.score(*abm).tolist(), strict=True):
                cands[i][j][2] += lp
        self.cands.add(cands)
        self.groups.add(groups)
        self.lasts.add(lasts)

    def numbers(self, words: list[str]) -> np.ndarray:
        """Type numbers of distinct words; new ones are added."""
        if len(self.types) > TYPES or len(self.classes) > CLASSES:
            self.clear()
        no, types, found, sizes, keys = self.score.number, self.types, [], [], []
        for w in words:
            if w not in types:
                types[w] = len(types)
                made = self.lattice(w)
                key = ((no[made[0][3][0]],),) if len(made) == 1 else tuple([tuple([no[m] for m in c[3]]) for c in made])
                k = self.classes.get(key)
                if k is None:
                    k = self.classes[key] = len(self.classes) + 1
                    keys.append(key)
                found.append(k)
                sizes.append(len(made))
                self.candidates += made
        if found:
            self.class_of = np.append(self.class_of, found)
            size = np.array(sizes)
            self.first = np.append(self.first, len(self.candidates) - size.sum() + np.cumsum(size) - size)
        if keys:
            self._extend(keys)
        return np.array([types[w] for w in words], np.int64)

    def decode(self, words: list[str], type_of: np.ndarray, size: np.ndarray, beam: int | None) -> tuple[np.ndarray, np.ndarray]:
        """(candidate number of each word, score of each sentence); words: the distinct ones, type_of: places in them of all words of all sentences, size: words of each sentence."""
        types = self.numbers(words)[type_of]
        start, chosen, score = np.cumsum(size) - size, np.zeros(len(types), np.int64), np.zeros(len(size))
        order = np.argsort(-size, kind="stable")
        length = size[order]
        alone = int(np.argmin(np.append(length, 0) * PLACE_COST + np.append(0, np.cumsum(length)) * WORD_COST))  # the longest ones, whose last places few others reach
        for i in order[:alone]:
            a = start[i]
            own = [words[k] for k in type_of[a : a + size[i]]]
            score[i], path = decode(own, self.lattice, self.t, self.t.fraction, beam)[0]
            chosen[a : a + size[i]] = [self.first[k] + next(j for j, c in enumerate(self.lattice(w)) if c[0] == got[0] and c[2] == got[2]) for k, w, got in zip(types[a : a + size[i]].tolist(), own, path, strict=True)]
        rest = np.sort(order[alone:])
        cut = np.flatnonzero(np.diff((np.cumsum(size[rest]) // WORDS))) + 1 if len(rest) else []
        for part in np.split(rest, cut) if len(rest) else ():
            self._part(part, types, start, size, beam, chosen, score)
        return chosen, score

    def _laid(self, part: np.ndarray, types: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple | None:
        """All hypotheses of the sentences of part; None if there are too many."""
        cands, groups, lasts = self.cands, self.groups, self.lasts
        part = part[np.argsort(-size[part], kind="stable")]
        length, count = size[part], len(part)
        # Words by place, then sentence, after one opening word for each sentence.
        live = np.append(count, np.searchsorted(-length, -np.arange(1, length[0] + 1), "right"))  # live[t]: sentences of at least t words
        place, who, base = _spread(live)
        at = start[part][who] + place - 1
        before = np.where(place > 0, base[place - 1] + who, 0)
        k = np.where(place > 0, self.class_of[types[np.maximum(at, 0)]], 0)
        kp = k[before]
        kp[:count] = 0
        # States: one for each last morpheme of the word before with the whole word, then the groups.
        lead = lasts.size[kp]
        states = lead + groups.size[k]
        own, local, first = _spread(states)
        whole = local < lead[own]
        ks, kps = k[own], kp[own]
        g = np.where(whole, 0, groups.start[ks] + local - lead[own])
        ga, gb, gl = (groups.columns if len(groups.columns[0]) else [np.zeros(1, np.int64)] * 3)
        last = lasts.columns[0]
        a = np.where(whole, last[lasts.start[kps] + np.where(whole, local, 0)], ga[g])
        b = np.where(whole, last[lasts.start[ks]], gb[g])
        slot = np.where(whole, 0, gl[g])
        # Ways: each state of the word before with each candidate, by the state they lead to.
        ways = states[before] * cands.size[k]
        ways[:count] = 0
        if ways.sum() > WAYS and count > 1:
            return None
        word, local, _ = _spread(ways)
        source = states[before[word]]
        cand = local // source
        src = first[before[word]] + local - cand * source
        c = cands.start[k[word]] + cand
        m1, m2, others, morphs, group = (x[c] for x in cands.columns)
        target = first[word] + np.where(group < 0, slot[src], lead[word] + group)
        return part, length, count, live, base, at, states, own, first, a, b, cand, src, m1, m2, others, morphs, target

    def _part(self, part: np.ndarray, types: np.ndarray, start: np.ndarray, size: np.ndarray, beam: int | None, chosen: np.ndarray, score: np.ndarray) -> None:
        """Decodes the sentences of part into chosen and score."""
        laid = self._laid(part, types, start, size)
        if laid is None:
            for half in (part[::2], part[1::2]):
                self._part(half, types, start, size, beam, chosen, score)
            return
        part, length, count, live, base, at, states, own, first, a, b, cand, src, m1, m2, others, morphs, target = laid
        gain = others + self.score(a[src], b[src], m1, self.score.h2(a * self.score.size + b)[src])
        two = np.flatnonzero(m2 >= 0)
        gain[two] += self.score(b[src[two]], m1[two], m2[two])
        sort = np.argsort(target, kind="stable")
        src, gain, cand, morphs, target = src[sort], gain[sort], cand[sort], morphs[sort], target[sort]
        into = np.bincount(target, minlength=len(own))
        begin = np.cumsum(into) - into
        # Places one after another.
        edge = np.append(first[base], len(own))
        value, pieces, rank, way = np.zeros(len(own)), np.zeros(len(own), np.int64), np.zeros(len(own), np.int64), np.zeros(len(own), np.int64)
        many = states[own] > 1
        for t in range(1, len(live)):
            n0, n1 = edge[t], edge[t + 1]
            w0, w1 = begin[n0], begin[n1 - 1] + into[n1 - 1]
            s = src[w0:w1]
            v = value[s] + gain[w0:w1]
            z = pieces[s] + morphs[w0:w1]
            turn = (cand[w0:w1] << 20) + rank[s]
            near = np.rint(v * 1e9)
            if w1 - w0 == n1 - n0:
                pick = np.arange(n1 - n0)
            else:
                heads, to = begin[n0:n1] - w0, target[w0:w1] - n0
                best = near == np.maximum.reduceat(near, heads)[to]
                few = np.where(best, z, 1 << 60)
                few = few == np.minimum.reduceat(few, heads)[to]
                soon = np.where(best & few, turn, 1 << 60)
                soon = np.flatnonzero((soon == np.minimum.reduceat(soon, heads)[to]) & best & few)
                pick = np.zeros(n1 - n0, np.int64)
                pick[to[soon]] = soon
            value[n0:n1], pieces[n0:n1], way[n0:n1] = v[pick], z[pick], pick + w0
            some = np.flatnonzero(many[n0:n1])
            if len(some):
                sent = own[n0 + some]
                p = pick[some]
                line = np.lexsort((turn[p], z[p], -near[p], sent))
                sent = sent[line]
                new = np.flatnonzero(np.append(True, sent[1:] != sent[:-1]))
                place_in = np.arange(len(sent)) - np.repeat(new, np.diff(np.append(new, len(sent))))
                rank[n0 + some[line]] = place_in
                if beam is not None:
                    value[n0 + some[line[place_in >= beam]]] = -np.inf
        # Back from the best last states.
        now = np.zeros(count, np.int64)
        for t in range(len(live) - 1, 0, -1):
            n = live[t]
            done = live[t + 1] if t + 1 < len(live) else 0
            if n > done:
                top = edge[t] + np.flatnonzero(rank[edge[t] : edge[t + 1]] == 0)
                now[done:n] = top[done:n]
                score[part[done:n]] = value[now[done:n]]
            w = way[now[:n]]
            where = at[base[t] : base[t] + n]
            chosen[where] = self.first[types[where]] + cand[w]
            now[:n] = src[w]


class Asking(Lockstep):
    """Names the trigrams that a search would score, as numbers of a, b and m in one: (a * size + b) * size + m; size: base, or that of number."""

    def __init__(self, lattice: Lattice, number: dict[str, int], base: int = 0):
        super().__init__(lattice, None, Asked(number, base))

    def clear(self) -> None:
        self.inner = Ragged((np.int64,))  # of a class: trigrams inside its candidates
        super().clear()

    def _extend(self, keys: list[tuple]) -> None:
        super()._extend(keys)
        v = self.score.size
        self.inner.add([[((seq[i - 2] * v + seq[i - 1]) * v + seq[i],) for seq in key for i in range(2, len(seq))] for key in keys])

    def asked(self, words: list[str], type_of: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The different trigrams of sentences as in `decode`. Long ones are laid out in pieces that begin two words early, as far as a trigram reaches back; their beginnings ask for a few more."""
        types = self.numbers(words)[type_of]
        used = np.unique(self.class_of[types])
        row, place, _ = _spread(self.inner.size[used])
        found = [np.unique(self.inner.columns[0][self.inner.start[used][row] + place])]
        _, place, _ = _spread(pieces := -(-size // PIECE))
        of = np.repeat(np.arange(len(size)), pieces)
        early = np.where(place > 0, 2, 0)
        start = (np.cumsum(size) - size)[of] + place * PIECE - early
        length = np.minimum(size[of] - place * PIECE, PIECE) + early
        self.score.keys = []
        parts = np.split(np.arange(len(of)), np.flatnonzero(np.diff(np.cumsum(length) // (WORDS // 4))) + 1)
        while parts:
            part = parts.pop()
            laid = self._laid(part, types, start, length)
            if laid is None:
                parts += [part[::2], part[1::2]]
                continue
            _, _, _, _, _, _, _, _, _, a, b, _, src, m1, m2, _, _, _ = laid
            self.score(a[src], b[src], m1)
            two = np.flatnonzero(m2 >= 0)
            self.score(b[src[two]], m1[two], m2[two])
            found.append(np.unique(np.concatenate(self.score.keys)))
            self.score.keys = []
        return np.unique(np.concatenate(found))


__all__ = ["Asking", "Counts", "Found", "Lockstep", "Scorer", "Table"]
