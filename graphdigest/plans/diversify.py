"""Choosing digests: greedy disjoint pairs, the anytime lists, the swap heuristic. These work on one row a digest and
one number a pair; the vertices behind the numbers stay in DataFrames."""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import combinations


@dataclass
class Scores:
    """Informativeness by digest, distance by pair."""

    info: dict[int, float] = field(default_factory=dict)
    diff: dict[tuple[int, int], float] = field(default_factory=dict)
    alpha: float = 0.5

    def distance(self, a: int, b: int) -> float:
        return 0.0 if a == b else self.diff[min(a, b), max(a, b)]

    def pair(self, a: int, b: int) -> float:
        return (1 - self.alpha) * (self.info[a] + self.info[b]) + self.alpha * self.distance(a, b)

    def quality(self, members: Iterable[int]) -> float:
        s = sorted(members)
        spread = sum(self.distance(a, b) for a, b in combinations(s, 2)) / (len(s) - 1) if len(s) > 1 else 0.0
        return (1 - self.alpha) * sum(self.info[a] for a in s) + self.alpha * spread


def _disjoint(pairs: Iterable[tuple[float, int, int]], rounds: int) -> list[int]:
    """Ends of the best pairs that share none, best first; only as many pairs are ordered as that takes."""
    return _greedy([(-round(f, 12), a, b) for f, a, b in pairs], rounds)


def _greedy(heap: list[tuple[float, int, int]], rounds: int) -> list[int]:
    chosen: dict[int, None] = {}
    heapq.heapify(heap)
    while heap and len(chosen) < 2 * rounds:
        _, a, b = heapq.heappop(heap)
        if a not in chosen and b not in chosen:
            chosen[a] = chosen[b] = None
    return list(chosen)


def _filled(scores: Scores, chosen: list[int], k: int, pool: Iterable[int]) -> list[int]:
    """Single digests added while fewer than k are chosen, each the one that makes the quality largest. The sums of
    distances to the chosen are kept, so that a digest is looked at once a place."""
    rest = set(pool) - set(chosen)
    if len(chosen) >= k or not rest:
        return chosen
    if not chosen:
        first = min(rest, key=lambda p: (-round(scores.quality([p]), 12), p))
        chosen = [first]
        rest.remove(first)
    far = {p: sum(scores.distance(p, c) for c in chosen) for p in rest} if len(chosen) < k else {}
    while len(chosen) < k and rest:
        gain = lambda p: (1 - scores.alpha) * scores.info[p] + scores.alpha * far[p] / len(chosen)  # noqa: B023, E731
        best = min(rest, key=lambda p: (-round(gain(p), 12), p))
        chosen = [*chosen, best]
        rest.remove(best)
        if len(chosen) < k:
            for p in rest:
                far[p] += scores.distance(p, best)
    return chosen


def pick_diverse(scores: Scores, k: int) -> list[int]:
    """k div 2 rounds of the best pair of digests not chosen yet; for odd k (or too few), single digests."""
    pool = sorted(scores.info)
    pairs = [(scores.pair(a, b), a, b) for a, b in combinations(pool, 2)]
    return _filled(scores, _disjoint(pairs, k // 2), k, pool)


def best_subset(scores: Scores, k: int) -> tuple[list[int], float]:
    """The optimum by trying every subset; for small pools."""
    pool = sorted(scores.info)
    best = max(combinations(pool, min(k, len(pool))), key=lambda s: scores.quality(s))
    return list(best), scores.quality(best)


@dataclass
class Ranked:
    """The anytime state: for each digest its l_p best pairs, and the best set so far."""

    k: int
    l_p: int
    scores: Scores
    keep_best: bool = True
    lists: dict[int, list[tuple[float, int]]] = field(default_factory=dict)
    best: list[int] = field(default_factory=list)
    quality: float = 0.0
    peak_rows: int = 0

    def add(self, new: int) -> list[int]:
        """Take in a digest whose informativeness and distances are in ``scores``; the set chosen now."""
        mine = []
        for old, rows in self.lists.items():  # rows: value (negative, so that the best is least) and partner
            f = -round(self.scores.pair(old, new), 12)
            mine.append((f, old))
            if len(rows) < self.l_p or (f, new) < rows[-1]:
                bisect.insort(rows, (f, new))
                del rows[self.l_p :]
        mine.sort()
        self.lists[new] = mine[: self.l_p]
        self.peak_rows = max(self.peak_rows, sum(map(len, self.lists.values())))
        heap = [(f, a, b) if a < b else (f, b, a) for a, rows in self.lists.items() for f, b in rows]
        now = _filled(self.scores, _greedy(heap, self.k // 2), self.k, self.lists)
        q = self.scores.quality(now)
        if not self.keep_best or len(now) > len(self.best) or q > self.quality:
            self.best, self.quality = now, q
        return self.best


@dataclass
class Swapping:
    """The swap heuristic: fill up to k, then exchange a member for a new digest if that improves the quality most."""

    k: int
    scores: Scores
    best: list[int] = field(default_factory=list)
    quality: float = 0.0
    far: dict[int, float] = field(default_factory=dict)  # sum of a member's distances to the others

    def add(self, new: int) -> list[int]:
        s = self.scores
        to = {p: s.distance(p, new) for p in self.best}
        total = sum(to.values())
        if len(self.best) < self.k:
            self._replace(None, new, to, total)
        else:
            gain = {p: (1 - s.alpha) * (s.info[new] - s.info[p]) + s.alpha * (total - to[p] - self.far[p]) / max(1, self.k - 1) for p in sorted(self.best)}
            out = max(gain, key=gain.get)
            if gain[out] > 1e-12:
                self._replace(out, new, to, total - to[out])
        return self.best

    def _replace(self, out: int | None, new: int, to: dict[int, float], total: float) -> None:
        if out is not None:
            del self.far[out]
        self.best = [p for p in self.best if p != out] + [new]
        for p in self.far:
            self.far[p] += to[p] - (self.scores.distance(p, out) if out is not None else 0.0)
        self.far[new] = total
        self.quality = self.scores.quality(self.best)
