"""Question ordering inside one component, as array arithmetic.

A run keeps one list of candidate pairs sorted once by probability, the owner (lowest member) of every record, cluster
sizes and the barriers between clusters. A pair is open when its owners differ and no barrier stands between them; the
strongest open pair of two clusters comes first in the list, so contraction never rewrites anything: it relabels owners
and the window skips what has become inferable. Probabilities are whole millionths, so every order is exact.
"""

from __future__ import annotations

from copy import copy
from dataclasses import dataclass, field
from heapq import heapify, heappop, heappush, heapreplace

import numpy as np

PRIME = 2_147_483_647
DENSE_LIMIT = 6_000


def tie_hash(seed: int, u, v):
    """Portable hash of a pair, equal to ``functions.columns.pair_hash``."""
    h = (u % PRIME * 48_271 + v % PRIME * 69_621 + seed * 7_919) % PRIME
    h = (h * h + seed + 40_692) % PRIME
    return h * 16_807 % PRIME


def log2_ceil(n: int) -> int:
    return max(1, int(np.ceil(np.log2(max(2, n)))))


def as_count(value, n: int) -> int | None:
    """Parameters given as words: ``n``, ``2n``, ``log``; None is unlimited."""
    if value is None or isinstance(value, int):
        return value
    return {"n": n, "2n": 2 * n, "log": log2_ceil(n)}[value]


def every_two(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions i < j of all pairs of ``n``, in order."""
    at, later = np.arange(n, dtype=np.int32), np.arange(n - 1, -1, -1)
    i = np.repeat(at, later)
    return i, np.arange(1, len(i) + 1, dtype=np.int32) - np.repeat((np.cumsum(later) - later - at).astype(np.int32), later)


def rising(key: np.ndarray) -> np.ndarray:
    """Stable order of ``key``; the fast sort is stable where no two are equal."""
    order = np.argsort(key)
    found = key[order]
    return np.argsort(key, kind="stable") if (found[1:] == found[:-1]).any() else order


class Barriers:
    """Known differences between clusters: a bit matrix while small, neighbour sets beyond."""

    def __init__(self, n: int):
        self.bits = np.zeros((n, n), bool) if n <= DENSE_LIMIT else None
        self.sets: dict[int, set[int]] = {}

    def add(self, a: int, b: int) -> None:
        if self.bits is not None:
            self.bits[a, b] = self.bits[b, a] = True
        else:
            self.sets.setdefault(a, set()).add(b)
            self.sets.setdefault(b, set()).add(a)

    def add_all(self, a: np.ndarray, b: np.ndarray) -> None:
        if self.bits is not None:
            self.bits[a, b] = self.bits[b, a] = True
        else:
            for x, y in zip(a.tolist(), b.tolist(), strict=True):
                self.add(x, y)

    def between(self, a, b):
        if self.bits is not None:
            return self.bits[a, b]
        none: set[int] = set()
        return np.fromiter((y in self.sets.get(x, none) for x, y in zip(a.tolist(), b.tolist(), strict=True)), bool, len(a))

    def has(self, a: int, b: int) -> bool:
        return bool(self.bits[a, b]) if self.bits is not None else b in self.sets.get(a, ())

    def merge(self, keep: int, gone: int) -> None:
        if self.bits is not None:
            self.bits[keep] |= self.bits[gone]
            self.bits[:, keep] |= self.bits[:, gone]
        else:
            for x in self.sets.pop(gone, ()):
                self.sets[x].discard(gone)
                self.add(keep, x)


class Forest:
    """Clusters asked about in one batch: no answer may follow from the others, so the picked pairs are a forest over clusters whose trees
    keep the barriers of their members: rows of the bit matrix, bit sets beyond. Where only few ``clusters`` take part, these alone are
    taken from the matrix and have a ``number`` of their own."""

    def __init__(self, barriers: Barriers, n: int, clusters: np.ndarray):
        self.number, self.bits = np.arange(n), None  # between trees, by their tops
        if barriers.bits is not None and 4 * len(clusters) < n:
            n = len(clusters)
            self.number[clusters] = np.arange(n)
            self.bits = barriers.bits[np.ix_(clusters, clusters)]
        elif barriers.bits is not None:
            self.bits = barriers.bits.copy()
        self.barriers, self.top, self.tops = barriers, list(range(n)), np.arange(n)
        self.nodes: dict[int, list[int]] = {}
        self.inside: dict[int, int] = {}
        self.walls: dict[int, int] = {}

    def free(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Which pairs of clusters, by number, may be added; where there is no matrix, some of these may not."""
        x, y = self.tops[x], self.tops[y]
        return x != y if self.bits is None else (x != y) & ~self.bits[x, y]

    def _wall(self, x: int) -> int:
        if x not in self.walls:
            self.walls[x] = sum(1 << y for y in self.barriers.sets.get(x, ()))
        return self.walls[x]

    def add(self, x: int, y: int) -> bool:
        """Whether the clusters numbered ``x`` and ``y`` may be asked about beside the others; if so they are one tree from now on."""
        x, y = self.top[x], self.top[y]
        if x == y:
            return False
        if self.bits is not None:
            if self.bits[x, y]:
                return False
            new = (self.bits[y] > self.bits[x]).nonzero()[0]
            self.bits[x, new] = self.bits[new, x] = True
        else:
            inner = self.inside.get(y) or 1 << y
            if self._wall(x) & inner:
                return False
            self.walls[x] |= self._wall(y)
            self.inside[x] = (self.inside.get(x) or 1 << x) | inner
        moved = self.nodes.pop(y, [y])
        self.nodes[x] = self.nodes.get(x, [x]) + moved
        for z in moved:
            self.top[z] = x
        self.tops[moved] = x
        return True


class Gains:
    """What every record expects of every cluster with processed members: the sum of its probabilities to these and its strongest pair."""

    def __init__(self, run: "Run", processed: np.ndarray):
        n, self.run, self.none = run.n, run, len(run.a)
        self.edge = np.full((n, n), self.none, np.int32)
        self.edge[run.a, run.b] = self.edge[run.b, run.a] = np.arange(self.none)
        self.p = np.append(run.p, 0)
        self.total, self.best = np.zeros((n, n), np.int64), np.full((n, n), self.none, np.int32)
        self.held = np.zeros(n, bool)
        for v in np.flatnonzero(processed).tolist():
            self.process(v)

    def process(self, v: int) -> int:
        c = int(self.run.owner[v])
        self.total[c] += self.p[self.edge[v]]
        np.minimum(self.best[c], self.edge[v], out=self.best[c])
        self.held[c] = True
        return c

    def merge(self, keep: int, gone: int) -> None:
        if keep != gone and self.held[gone]:
            self.total[keep] += self.total[gone]
            np.minimum(self.best[keep], self.best[gone], out=self.best[keep])
            self.held[keep], self.held[gone] = True, False

    def of(self, clusters: np.ndarray, records: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(gain, edge) of the best of ``clusters`` for each of ``records``, -1 and no edge where none is open."""
        own = self.run.owner[records]
        edge = self.best[np.ix_(clusters, records)]
        ok = (edge < self.none) & (clusters[:, None] != own) & ~self.run.barriers.bits[np.ix_(clusters, own)]
        total = np.where(ok, self.total[np.ix_(clusters, records)], -1)
        gain = total.max(0, initial=-1)
        return gain, np.where(ok & (total == gain), edge, self.none).min(0, initial=self.none)

    def choices(self, node: int) -> list[tuple[int, int, int]]:
        """As ``Run.choices``, the best gain first."""
        clusters, own = np.flatnonzero(self.held), int(self.run.owner[node])
        edge = self.best[clusters, node]
        ok = (edge < self.none) & (clusters != own) & ~self.run.barriers.bits[own, clusters]
        clusters, edge = clusters[ok], edge[ok]
        total = self.total[clusters, node]
        at = np.lexsort((edge, -total))
        return list(zip(clusters[at].tolist(), edge[at].tolist(), total[at].tolist(), strict=True))

    def in_turn(self, records: np.ndarray, shut: np.ndarray, floor: int, processed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(gain, edge) of each record's best question above ``floor``; records without one, or ``shut``, are processed in their turn, so that
        those after them see them."""
        gain, edge = self.of(np.flatnonzero(self.held), records)
        k = 0
        while k < len(records):
            none = shut[k:] | (gain[k:] <= floor)
            j = int(none.argmax())
            if not none[j]:
                break
            k += j
            processed[records[k]] = True
            gain[k] = -1
            c = self.process(int(records[k]))
            k += 1
            g, e = self.of(np.array([c]), records[k:])
            edge[k:] = np.where(g > gain[k:], e, np.where(g == gain[k:], np.minimum(e, edge[k:]), edge[k:]))
            gain[k:] = np.maximum(g, gain[k:])
        return gain, edge


@dataclass
class Stop:
    """When a run ends early: after so many questions or yes-answers, at full recall, or when the best benefit falls below a floor."""

    max_questions: int | None = None
    max_positive: int | None = None
    at_recall: bool = False
    min_benefit: int | None = None


@dataclass
class Run:
    u: np.ndarray
    v: np.ndarray
    ppm: np.ndarray
    entity_u: np.ndarray
    entity_v: np.ndarray
    seed: int | None = None
    ask: str = "lowest_id"
    infer_negative: bool = True
    scale: int | None = None  # records of the whole run that this component is part of, what ``n`` and ``log`` mean
    stop: Stop = field(default_factory=Stop)

    def __post_init__(self):
        ids = self.ids = np.unique(np.concatenate([self.u, self.v]))
        n = self.n = len(ids)
        a, b = np.searchsorted(ids, self.u), np.searchsorted(ids, self.v)
        self.entity = np.zeros(n, np.int64)
        self.entity[a], self.entity[b] = self.entity_u, self.entity_v
        tie = tie_hash(self.seed, self.u, self.v) if self.seed is not None else np.zeros(len(a), np.int64)
        self._begin(a, b, self.ppm, np.lexsort((self.v, self.u, tie, -self.ppm)))
        self.goal = self._reachable()

    @classmethod
    def complete(cls, ids: np.ndarray, entity: np.ndarray, ppm, seed: int | None = None, stop: Stop | None = None, step: int = 1 << 14) -> "Run":
        """A run over all pairs of the records ``ids`` (rising), made here: ``ppm(match, u, v)`` gives their probabilities."""
        run = cls.__new__(cls)
        run.seed, run.ask, run.infer_negative, run.scale, run.stop = seed, "lowest_id", True, None, stop or Stop()
        run.ids, run.entity, run.n = ids, entity, len(ids)
        a, b = every_two(run.n)
        p, key = np.empty(len(a), np.int64), np.empty(len(a), np.int64)
        for at in range(0, len(a), step):  # parts that stay near the processor
            s = slice(at, at + step)
            i, j = a[s], b[s]
            u, v = ids[i], ids[j]
            p[s] = ppm(entity[i] == entity[j], u, v)
            key[s] = (1_000_000 - p[s] << 31) + (tie_hash(seed, u, v) if seed is not None else 0)
        run._begin(a, b, p, rising(key))
        sizes = np.unique(entity, return_counts=True)[1]
        run.goal = int((sizes * (sizes - 1) // 2).sum())
        return run

    def _begin(self, a: np.ndarray, b: np.ndarray, p: np.ndarray, order: np.ndarray) -> None:
        self.scale = self.scale or self.n
        self.a, self.b, self.p = a[order], b[order], p[order].astype(np.int64)
        self._neighbours = self._spot = None
        self._start()

    def again(self) -> "Run":
        """The same run before its first question; the pairs are shared."""
        run = copy(self)
        run._start()
        return run

    def _start(self) -> None:
        n = self.n
        self.live = np.arange(len(self.a))
        self.near, self.far, self.seen = self.live[:0], 0, -1
        self.owner, self.size = np.arange(n), np.ones(n, np.int64)
        self.members = [[i] for i in range(n)]
        self.barriers = Barriers(n)
        self._done: list = []  # questions in order: lists of rows, and columns of no-answers in a row
        self._last: list[tuple] = []
        self.asked = 0
        self.positives = self.found = self.contracted = self.deleted = 0
        self.round = 0

    def _reachable(self) -> int:
        """Matching pairs that yes-answers on candidate pairs can reveal."""
        parent = np.arange(self.n)
        match = self.entity[self.a] == self.entity[self.b]
        a, b = self.a[match], self.b[match]
        while True:  # hook to the smaller root, then flatten
            new = parent.copy()
            np.minimum.at(new, parent[a], parent[b])
            np.minimum.at(new, parent[b], parent[a])
            new = new[new]
            if (new == parent).all():
                break
            parent = new
        sizes = np.bincount(parent, minlength=self.n)
        return int((sizes * (sizes - 1) // 2).sum())

    # --- state -----------------------------------------------------------------------------------------------------

    @property
    def rows(self) -> list[tuple]:
        """(step, round, phase, u, v, label, benefit, gain, key_hi, key_lo) of every question."""
        out = []
        for part in [*self._done, self._last]:
            if isinstance(part, list):
                out += part
                continue
            step, turn, phase, i, j, benefit, key = part
            i, j = self.ids[i], self.ids[j]
            columns = np.minimum(i, j).tolist(), np.maximum(i, j).tolist(), benefit.tolist(), key.tolist()
            out += [(step + k, turn, phase, u, v, False, g, 0, h, 0) for k, (u, v, g, h) in enumerate(zip(*columns, strict=True))]
        return out

    def column(self, at: int) -> np.ndarray:
        """One column of ``rows``, of those that no-answers in a row share: round, phase, label or gain."""
        shared = {1: lambda part: part[1], 2: lambda part: part[2], 5: lambda part: False, 7: lambda part: 0}[at]
        parts = [np.array([x[at] for x in part]) if isinstance(part, list) else np.full(len(part[3]), shared(part)) for part in [*self._done, self._last] if isinstance(part, tuple) or part]
        return np.concatenate(parts) if parts else np.zeros(0, np.int64)

    def finished(self) -> bool:
        s = self.stop
        return bool(s.max_questions is not None and self.asked >= s.max_questions or s.max_positive is not None and self.positives >= s.max_positive or s.at_recall and self.found >= self.goal)

    def answer(self, x: int, y: int, edge: int, benefit: int, phase: str, key: tuple[int, int]) -> bool:
        """Ask about clusters ``x`` and ``y`` (their strongest pair is ``edge``), record and apply the answer."""
        yes = bool(self.entity[x] == self.entity[y])
        i, j = (self.a[edge], self.b[edge]) if self.ask == "best_pair" else (x, y)
        gain = int(self.size[x] * self.size[y]) if yes else 0
        lo, hi = sorted((int(self.ids[i]), int(self.ids[j])))
        self.asked += 1
        self._last.append((self.asked, self.round, phase, lo, hi, yes, int(benefit), gain, *map(int, key)))
        if yes:
            self.positives += 1
            self.found += gain
            keep, gone = min(x, y), max(x, y)
            self.owner[self.members[gone]] = keep
            self.members[keep] += self.members[gone]
            self.members[gone] = []
            self.size[keep] += self.size[gone]
            if self.infer_negative:
                self.barriers.merge(keep, gone)
            self.contracted += 1
        elif self.infer_negative:
            self.barriers.add(x, y)
            self.deleted += 1
        else:
            self.live = self.live[self.live != edge]
        return yes

    def deny(self, x: np.ndarray, y: np.ndarray, edges: np.ndarray, benefit: np.ndarray, phase: str, key: np.ndarray) -> None:
        """As ``answer`` for questions in a row between different two clusters each, the answers to all of which are no; negative
        answers must count as known."""
        if not len(edges):
            return
        if self._last:
            self._done.append(self._last)
            self._last = []
        i, j = (self.a[edges], self.b[edges]) if self.ask == "best_pair" else (x, y)
        self._done.append((self.asked + 1, self.round, phase, i, j, benefit, key))
        self.asked += len(edges)
        self.barriers.add_all(x, y)
        self.deleted += len(edges)

    def before_yes(self, x: np.ndarray, y: np.ndarray, edges: np.ndarray, benefit: np.ndarray, key: np.ndarray, phase: str = "edge") -> bool:
        """Ask the given questions, answered by no, as far as the run does not end before; whether it goes on."""
        end, s = len(edges), self.stop
        if self.finished():
            return False
        if s.min_benefit is not None and (low := benefit < s.min_benefit).any():
            end = int(low.argmax())
        if s.max_questions is not None:
            end = min(end, s.max_questions - self.asked)
        self.deny(x[:end], y[:end], edges[:end], benefit[:end], phase, key[:end])
        return end == len(edges)

    def compact(self) -> None:
        """Leave only open pairs in the list, and of those between the same two clusters the strongest: the others are never asked."""
        live = self.live
        x, y = self.owner[self.a[live]], self.owner[self.b[live]]
        ok = (x != y) & ~self.barriers.between(x, y)
        live, code = live[ok], (np.minimum(x, y) * self.n + np.maximum(x, y))[ok]
        if self.infer_negative and self.n <= 3_000:
            spot = np.empty(self.n * self.n, np.int32)
            spot[code[::-1]] = live[::-1]  # the first of a code is written last
            live = live[spot[code] == live]
        elif self.infer_negative:
            live = live[np.sort(np.unique(code, return_index=True)[1])]
        self.live, self.near, self.far, self.seen = live, live[:0], 0, -1

    def first_of(self, code: np.ndarray) -> np.ndarray:
        """Where each pair of clusters stands first in ``code``, rising."""
        if self.n > 3_000:
            return np.sort(np.unique(code, return_index=True)[1])
        if self._spot is None:
            self._spot = np.empty(self.n * self.n, np.int32)
        at = np.arange(len(code), dtype=np.int32)
        self._spot[code[::-1]] = at[::-1]  # the first of a code is written last
        return np.flatnonzero(self._spot[code] == at)

    def open_edges(self, most: int | None) -> np.ndarray:
        """The first ``most`` open pairs by probability, one per pair of clusters."""
        if self.asked % 128 == 127 or most is None:
            self.compact()
        if not len(self.live):
            return self.live
        found, at, step = [], 0, len(self.live) if most is None else max(64, 3 * most)
        seen = np.zeros(0, np.int64)
        while at < len(self.live):
            part = self.live[at : at + step]
            x, y = self.owner[self.a[part]], self.owner[self.b[part]]
            ok = (x != y) & ~self.barriers.between(x, y)
            if not found and not len(seen):
                dead = int(ok.argmax()) if ok.any() else len(part)
                if dead and at == 0:
                    self.live = self.live[dead:]
                    continue
            part, x, y = part[ok], x[ok], y[ok]
            code = np.minimum(x, y) * self.n + np.maximum(x, y)
            first = self.first_of(code)
            part, code = part[first], code[first]
            if len(seen):
                new = ~np.isin(code, seen)
                part, code = part[new], code[new]
            found.append(part)
            seen = np.concatenate([seen, code])
            if most is not None and len(seen) >= most:
                break
            at += step
        out = np.concatenate(found) if found else self.live[:0]
        return out if most is None else out[:most]

    def front(self, least: int) -> np.ndarray:
        """The first open pairs by probability, one per pair of clusters: ``least`` of them, if there are as many, and some more.

        What has closed leaves the front of the list; the rest is not looked at before it is needed."""
        if not self.infer_negative:
            return self.open_edges(None)
        if self.seen == self.asked and (len(self.near) >= least or self.far >= len(self.live)):
            return self.near
        near, parts, have = self.near, [], 0
        if self.seen == self.asked:  # none of them has closed
            near, parts, have = near[:0], [near], len(near)
        self.seen = self.asked
        while True:
            x, y = self.owner[self.a[near]], self.owner[self.b[near]]
            ok = (x != y) & ~self.barriers.between(x, y)
            parts.append(near[ok])
            have += len(parts[-1])
            if have >= least or self.far >= len(self.live):
                near = np.concatenate(parts)
                x, y = self.owner[self.a[near]], self.owner[self.b[near]]
                near = near[self.first_of(np.minimum(x, y) * self.n + np.maximum(x, y))]
                if len(near) >= least or self.far >= len(self.live):
                    self.near = near
                    return near
                parts, have = [near], len(near)
            near = self.live[self.far : self.far + max(2048, 2 * least)]
            self.far += len(near)

    # --- edge ordering -----------------------------------------------------------------------------------------------

    def by_probability(self) -> None:
        """The strongest open pair, again and again: what is closed never opens, so one pass over the sorted pairs asks them all.

        Until a yes every answer is known to be no, so questions are asked in parts that end there."""
        if self.infer_negative:
            return self.by_parts()
        live, step = self.live, 8192
        for at in range(0, len(live), step):
            part = live[at : at + step]
            x, y = self.owner[self.a[part]], self.owner[self.b[part]]
            for e in part[(x != y) & ~self.barriers.between(x, y)].tolist():
                x, y = int(self.owner[self.a[e]]), int(self.owner[self.b[e]])
                if x == y or self.barriers.has(x, y):
                    continue
                benefit = int(self.size[x] * self.size[y] * self.p[e])
                if self.finished() or self.stop.min_benefit is not None and benefit < self.stop.min_benefit:
                    return
                self.answer(x, y, e, benefit, "edge", (int(self.p[e]), 0))

    def by_parts(self) -> None:
        at, step = 0, 64
        while at < len(self.live) and not self.finished():
            part, merged = self.live[at : at + step], False
            at += step
            while len(part):
                x, y = self.owner[self.a[part]], self.owner[self.b[part]]
                ok = (x != y) & ~self.barriers.between(x, y)
                part, x, y = part[ok], x[ok], y[ok]
                first = self.first_of(np.minimum(x, y) * self.n + np.maximum(x, y))
                part, x, y = part[first], x[first], y[first]
                match = self.entity[x] == self.entity[y]
                i = int(match.argmax()) if match.any() else len(part)
                p = self.p[part[: i + 1]]
                benefit = self.size[x[: i + 1]] * self.size[y[: i + 1]] * p
                if not self.before_yes(x[:i], y[:i], part[:i], benefit[:i], p[:i]):
                    return
                if i == len(part):
                    break
                if self.finished() or self.stop.min_benefit is not None and benefit[i] < self.stop.min_benefit:
                    return
                self.answer(int(x[i]), int(y[i]), int(part[i]), int(benefit[i]), "edge", (int(p[i]), 0))
                part, merged = part[i + 1 :], True
            step = max(64, step // 2) if merged else min(8192, 2 * step)

    def later(self, edges: np.ndarray):
        """Open pairs after the window ``edges``, one per pair of clusters, as long as no clusters merge."""
        code = lambda x, y: (np.minimum(x, y) * self.n + np.maximum(x, y)).tolist()
        seen = set(code(self.owner[self.a[edges]], self.owner[self.b[edges]]))
        for at in range(int(np.searchsorted(self.live, edges[-1], side="right")), len(self.live), 4096):
            part = self.live[at : at + 4096]
            x, y = self.owner[self.a[part]], self.owner[self.b[part]]
            ok = (x != y) & ~self.barriers.between(x, y)
            part, x, y = part[ok], x[ok], y[ok]
            benefit = (self.size[x] * self.size[y] * self.p[part]).tolist()
            for e, c, g, i, j in zip(part.tolist(), code(x, y), benefit, x.tolist(), y.tolist(), strict=True):
                if c not in seen:
                    seen.add(c)
                    yield -g, e, i, j

    def by_benefit(self, edges: np.ndarray) -> list[tuple[int, int, int, int]]:
        """Heap of (less, edge, its two clusters), the largest benefit first; valid until clusters merge."""
        x, y = self.owner[self.a[edges]], self.owner[self.b[edges]]
        heap = list(zip((-self.size[x] * self.size[y] * self.p[edges]).tolist(), edges.tolist(), x.tolist(), y.tolist(), strict=True))
        heapify(heap)
        return heap

    def by_edges(self, window) -> None:
        """Among the first ``window`` open pairs ask the one of the largest size x size x probability.

        A no only takes its pair out of the window, so the window, a heap where it has no end, lasts until the next yes."""
        w = as_count(window, self.scale)
        if w == 1:
            return self.by_probability()
        if w is not None and self.infer_negative:
            return self.by_window(w)
        while not self.finished():
            edges = self.open_edges(w)
            if not len(edges):
                return
            x, y = self.owner[self.a[edges]], self.owner[self.b[edges]]
            benefit = self.size[x] * self.size[y] * self.p[edges]
            i = int(benefit.argmax())  # the first of equal ones, as the heap has it
            best = int(benefit[i])
            if self.stop.min_benefit is not None and best < self.stop.min_benefit:
                return
            if self.answer(int(x[i]), int(y[i]), int(edges[i]), best, "edge", (best, 0)) or not self.infer_negative:
                continue
            heap = self.by_benefit(np.delete(edges, i))
            following = self.later(edges) if w is not None else iter(())
            if (new := next(following, None)) is not None:
                heappush(heap, new)
            while heap:
                less, e, x, y = heappop(heap)
                if self.finished() or self.stop.min_benefit is not None and -less < self.stop.min_benefit:
                    return
                if self.answer(x, y, e, -less, "edge", (-less, 0)) or not self.infer_negative:
                    break
                if (new := next(following, None)) is not None:
                    heappush(heap, new)

    def by_window(self, w: int) -> None:
        """Until a yes every answer is known to be no and the next pair enters the window, so questions are asked in parts that end there."""
        ahead = 64
        while not self.finished():
            edges = self.front(w + ahead)
            if not len(edges):
                return
            x, y = self.owner[self.a[edges]], self.owner[self.b[edges]]
            benefit, n = self.size[x] * self.size[y] * self.p[edges], len(edges)
            match, left, end, no, yes = self.entity[x] == self.entity[y], benefit.copy(), min(w, n), [], -1
            for _ in range(16):  # most yes-answers come soon
                i = int(left[:end].argmax())  # the first of equal ones
                if left[i] < 0:
                    break
                if match[i]:
                    yes = i
                    break
                no.append(i)
                left[i] = -1
                end = min(end + 1, n)
            if yes < 0:
                keys = np.arange(n) - benefit * n if int(benefit.max()) < (1 << 62) // n else np.arange(n) - benefit.astype(object) * n
                heap, match = keys[:end][left[:end] >= 0].tolist(), match.tolist()
                heapify(heap)
                for k in keys[end:].tolist():
                    if match[i := heap[0] % n]:
                        yes = i
                        break
                    no.append(i)
                    heapreplace(heap, k)
                else:
                    drain = sorted(heap) if self.far >= len(self.live) else heap[:1]  # what is left of a window that nothing enters any more
                    for k in drain:
                        if match[i := k % n]:
                            yes = i
                            break
                        no.append(i)
            i = np.array(no, np.int64)
            if not self.before_yes(x[i], y[i], edges[i], benefit[i], benefit[i]):
                return
            if yes < 0:
                ahead = min(8192, 2 * ahead)
                continue
            ahead, best = max(64, min(ahead, len(no))), int(benefit[yes])
            if self.finished() or self.stop.min_benefit is not None and best < self.stop.min_benefit:
                return
            self.answer(int(x[yes]), int(y[yes]), int(edges[yes]), best, "edge", (best, 0))

    # --- node ordering -----------------------------------------------------------------------------------------------

    def neighbours(self):
        if self._neighbours is None:
            ends = np.concatenate([self.a, self.b])
            order = np.argsort(ends, kind="stable")
            other, edge = np.concatenate([self.b, self.a])[order], np.concatenate([np.arange(len(self.a))] * 2)[order]
            self._neighbours = np.searchsorted(ends[order], np.arange(self.n + 1)), other, edge
        return self._neighbours

    def node_order(self) -> tuple[np.ndarray, np.ndarray]:
        """Records by expected cluster size, and that size (sum of probabilities, in millionths)."""
        size = np.bincount(self.a, self.p, self.n).astype(np.int64) + np.bincount(self.b, self.p, self.n).astype(np.int64)
        tie = tie_hash(self.seed, self.ids, self.ids) if self.seed is not None else np.zeros(self.n, np.int64)
        return np.lexsort((self.ids, tie, -size)), size

    def choices(self, node: int, processed: np.ndarray):
        """Processed clusters with a candidate pair to ``node``: (cluster, strongest pair, sum of probabilities)."""
        start, other, edge = self.neighbours()
        o, e = other[start[node] : start[node + 1]], edge[start[node] : start[node + 1]]
        inside = processed[o]
        o, e = o[inside], e[inside]
        if not len(o):
            return []
        clusters, at = np.unique(self.owner[o], return_inverse=True)
        best = np.full(len(clusters), len(self.a))
        np.minimum.at(best, at, e)
        total = np.bincount(at, self.p[e]).astype(np.int64)
        own = int(self.owner[node])
        return [(int(c), int(b), int(s)) for c, b, s in zip(clusters, best, total, strict=True) if c != own and not self.barriers.has(own, int(c))]

    def by_sizes(self) -> None:
        """Records by expected size; each is asked against processed clusters, most probable first, until a yes.

        With all pairs given nothing stays open; where candidate pairs are missing, what does is asked by probability."""
        order, size = self.node_order()
        processed = np.zeros(self.n, bool)
        for v in order.tolist():
            for c, edge, _ in sorted(self.choices(v, processed), key=lambda x: x[1]):
                if self.finished():
                    return
                own = int(self.owner[v])
                if self.answer(own, c, edge, self.size[own] * self.size[c] * self.p[edge], "node", (size[v], 0)):
                    break
            processed[v] = True
        self.by_edges(1)

    def gains(self, processed: np.ndarray) -> Gains | None:
        """A table of what records expect, where it fits a task."""
        return Gains(self, processed) if self.n <= 3_000 and self.barriers.bits is not None else None

    def by_nodes_then_edges(self, window, tau, theta, guard: str = "before") -> None:
        """Among the ``window`` largest expected records take the one with the best gain against processed clusters, ask
        its most gainful questions within the limits, and leave the rest to the edge order."""
        w, most = as_count(window, self.scale), as_count(tau, self.scale)
        least = None if theta is None else int(round(theta * 1_000_000))
        order, size = self.node_order()
        processed, waiting = np.zeros(self.n, bool), np.ones(self.n, bool)
        gain, place = np.full(self.n, -1, np.int64), np.empty(self.n, np.int64)
        place[order] = np.arange(self.n)
        sums: dict[int, np.ndarray] = {}
        table = self.gains(processed)
        start, other, edge = (None,) * 3 if table else self.neighbours()

        def take(v: int, old: int) -> None:
            processed[v] = True
            waiting[place[v]] = False
            now = int(self.owner[v])
            if table:
                table.merge(now, max(v, old))
                total = table.total[table.process(v)]
            else:
                total = sums.pop(old, None)
                total = np.zeros(self.n, np.int64) if total is None else total
                s = slice(start[v], start[v + 1])
                np.add.at(total, other[s], self.p[edge[s]])
                sums[now] = total
            np.maximum(gain, np.where(total > 0, total, -1), out=gain)

        if self.n:
            take(int(order[0]), int(order[0]))
        for _ in range(self.n - 1):
            if w == 1:
                spot = int(waiting.argmax())
            else:
                spots = np.flatnonzero(waiting)
                spots = spots if w is None or w >= len(spots) else spots[:w]
                spot = int(spots[gain[order[spots]].argmax()])
            v, old, before = int(order[spot]), int(order[spot]), None
            for tried, (c, e, s) in enumerate(table.choices(v) if table else sorted(self.choices(v, processed), key=lambda x: (-x[2], x[1]))):
                judged = s if guard == "before" else before
                if most is not None and tried >= most or least is not None and judged is not None and judged <= least:
                    break
                if self.finished():
                    return
                before = s
                if self.answer(int(self.owner[v]), c, e, s, "node", (size[v] if w == 1 else max(0, gain[v]), size[v])):
                    old = c
                    break
            take(v, old)
        self.by_edges(window)

    # --- fixed orders and batches ------------------------------------------------------------------------------------

    def replay(self, pairs: list[tuple[int, int]], infer: bool = True) -> None:
        """Ask pairs in a given order; with ``infer`` those already known are skipped."""
        spot = {int(x): i for i, x in enumerate(self.ids)}
        edge_of = {(int(x), int(y)): i for i, (x, y) in enumerate(zip(self.ids[self.a], self.ids[self.b], strict=True))}
        for s, t in pairs:
            x, y = int(self.owner[spot[s]]), int(self.owner[spot[t]])
            edge = edge_of[min(s, t), max(s, t)]
            if self.finished():
                return
            if infer:
                if x != y and not self.barriers.has(x, y):
                    self.answer(x, y, edge, self.size[x] * self.size[y] * self.p[edge], "replay", (0, 0))
            else:
                yes = bool(self.entity[x] == self.entity[y])
                self.asked += 1
                self._last.append((self.asked, 0, "replay", min(s, t), max(s, t), yes, 0, int(yes), 0, 0))

    def in_probability_order(self):
        """Open pairs from the strongest on, in parts."""
        at, most = 0, 1024
        while at < len(edges := self.front(most)):
            yield edges[at:most]
            at, most = most, 2 * most

    def benefit_keys(self, edges: np.ndarray) -> list[int]:
        """Numbers that sort as (less benefit, edge); their remainders are the edges."""
        benefit, n = self.size[self.owner[self.a[edges]]] * self.size[self.owner[self.b[edges]]] * self.p[edges], len(self.a)
        if not len(edges) or int(benefit.max()) < (1 << 62) // n:
            return (edges - benefit * n).tolist()
        return [e - x * n for e, x in zip(edges.tolist(), benefit.tolist(), strict=True)]

    def in_window_order(self, w: int | None):
        """Open pairs, in parts, as a window of ``w`` moving down the probabilities would give them, were all answers no: the best benefit
        inside the window, then the next pair enters."""
        w = len(self.live) if w is None else w
        edges_of = lambda keys: (np.array(keys) % len(self.a)).astype(np.int64)
        heap, at, step = self.benefit_keys(self.front(w)[:w]), w, 256
        heapify(heap)
        while len(edges := self.front(at + step)) > at:
            yield edges_of([heapreplace(heap, k) for k in self.benefit_keys(edges[at : at + step])])
            at, step = at + step, min(2 * step, 8192)
        yield from np.split(edges_of(sorted(heap)), range(1024, len(heap), 1024))  # nothing enters any more

    def independent(self, parts, most: int) -> list[int]:
        """Pairs, in the order of the given parts, none of whose answers can follow from answers to the others."""
        if isinstance(parts, list):
            clusters = np.unique(self.owner[np.concatenate([x[part] for part in parts for x in (self.a, self.b)])])
        else:
            clusters = np.flatnonzero(self.owner == np.arange(self.n))
        forest, out = Forest(self.barriers, self.n, clusters), []
        for part in parts:
            x, y = forest.number[self.owner[self.a[part]]], forest.number[self.owner[self.b[part]]]
            ok = forest.free(x, y)
            for e, i, j in zip(part[ok].tolist(), x[ok].tolist(), y[ok].tolist(), strict=True):
                if forest.add(i, j):
                    out.append(e)
                    if len(out) >= most:
                        return out
        return out

    def batch_size(self, batch) -> int:
        return max(1, int(self.scale / np.log2(max(2, self.scale)))) if batch == "n/log" else int(batch)

    def by_batches(self, strategy: str, window, batch="n/log", tau="log", theta=0.3) -> None:
        """Rounds of up to ``batch`` independent questions answered together, in the order of ``strategy``."""
        size, w = self.batch_size(batch), as_count(window, self.scale)
        processed = np.zeros(self.n, bool)
        order, _ = self.node_order()
        waiting = order.tolist()
        if strategy == "hybrid" and waiting:
            processed[waiting.pop(0)] = True
        tries: dict[int, int] = {}
        gains = self.gains(processed) if strategy == "hybrid" else None
        most, least = as_count(tau, self.scale), None if theta is None else int(round(theta * 1_000_000))
        while not self.finished():
            self.round += 1
            picked: list[tuple[int, int]] = []
            if strategy == "hybrid":
                picked, waiting = self._node_batch(waiting, processed, tries, w, most, least, size, gains)
            if not picked:
                plain = strategy == "likelihood_first" or w == 1
                picked = [(e, -1) for e in self.independent(self.in_probability_order() if plain else self.in_window_order(w), size)]
                if not picked:
                    return
            e = np.array([e for e, _ in picked], np.int64)
            x, y, phase = self.owner[self.a[e]], self.owner[self.b[e]], "edge" if picked[0][1] < 0 else "node"
            match, benefit, key = self.entity[x] == self.entity[y], self.size[x] * self.size[y] * self.p[e], np.full(len(e), -self.round)
            start = 0
            for i in [*np.flatnonzero(match).tolist(), len(e)]:
                if self.infer_negative:
                    s = slice(start, i)
                    self.deny(self.owner[x[s]], self.owner[y[s]], e[s], benefit[s], phase, key[s])
                else:
                    for j in range(start, i):
                        self.answer(int(self.owner[x[j]]), int(self.owner[y[j]]), int(e[j]), int(benefit[j]), phase, (-self.round, 0))
                if i < len(e):
                    c, d = int(self.owner[x[i]]), int(self.owner[y[i]])
                    self.answer(c, d, int(e[i]), int(benefit[i]), phase, (-self.round, 0))
                    if gains and waiting:
                        gains.merge(min(c, d), max(c, d))
                start = i + 1
            if phase == "node":
                for (_, v), yes in zip(picked, match.tolist(), strict=True):
                    tries[v] = -1 if yes else tries.get(v, 0) + 1

    def _node_batch(self, waiting, processed, tries, w, most, least, size, gains):
        """At most one question for each of the next unprocessed records, those of the best gain among ``w`` first; records that are through
        join the processed ones."""
        look = len(waiting) if w is None else max(w, size)
        near, floor = waiting[:look], -1 if least is None else max(-1, least)
        shut = [tries.get(v, 0) < 0 or most is not None and tries.get(v, 0) >= most for v in near]
        if gains:
            gain, edge = gains.in_turn(np.array(near, np.int64), np.array(shut, bool), floor, processed)
            found = [(e, v, s) for v, s, e in zip(near, gain.tolist(), edge.tolist(), strict=True) if not processed[v]]
        else:
            found = []
            for v, closed in zip(near, shut, strict=True):
                c, e, s = (-1, -1, -1) if closed else min(self.choices(v, processed), key=lambda x: (-x[2], x[1]), default=(-1, -1, -1))
                if s > floor:
                    found.append((e, v, s))
                else:
                    processed[v] = True
        left = [v for _, v, _ in found] + waiting[look:]
        if w != 1:
            found.sort(key=lambda x: -x[2])
        keep = set(self.independent([np.array([e for e, *_ in found], np.int64)], size))
        return [(e, v) for e, v, _ in found if e in keep], left


STRATEGIES = ("likelihood_first", "benefit_edge", "size_ordered", "hybrid", "batched")


def play(run: Run, strategy: str, window="n", tau="log", theta: float | None = 0.3, guard: str = "before", batch="n/log", inner: str = "benefit_edge") -> Run:
    if strategy == "likelihood_first":
        run.by_edges(1)
    elif strategy == "benefit_edge":
        run.by_edges(window)
    elif strategy == "size_ordered":
        run.by_sizes()
    elif strategy == "hybrid":
        run.by_nodes_then_edges(window, tau, theta, guard)
    elif strategy == "batched":
        run.by_batches(inner, window, batch, tau, theta)
    else:
        raise ValueError(strategy)
    return run
