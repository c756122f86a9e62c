"""The closest-pair objective under insertion: packings at several radii, maintained point by point."""

from __future__ import annotations

import math

import numpy as np


class RemoteEdge:
    """k points with a closest pair of at least (0.5 - eps) of the best, after every insertion.

    There are J radii, base * (1 + eps)^e with distinct exponents modulo J. Each keeps a packing (kept and fresh points,
    fewer than k, at least a radius apart, which covers all that was seen) and a solution of k points (kept and dropped
    ones) from its last overflow. On overflow the exponent rises by the least multiple of J that brings the radius above
    the packing's closest pair, and the packing is thinned. Run with eps / 5 for the stated bound.

    Only the packings' and solutions' points are held, at most 2k a radius, whatever came; a log of overflows, for answers
    about earlier steps, is kept on request. Points of one location count once: of the first k the caller sees to that,
    later ones fall to the packings. The caller gives the heaviest first. Exponents are integers and the greatest
    start-up one is 0, so the greatest radius equals the start-up closest pair exactly.
    """

    def __init__(self, k: int, eps: float, log: bool = False):
        if k < 2 or not 0 < eps < 1:
            raise ValueError("k must be 2 at least and eps lie in (0, 1)")
        self.k, self.eps = k, eps
        self.count = math.ceil(math.log(1 + 1 / eps) / math.log(1 + eps) - 1e-12)
        self.points: dict[int, np.ndarray] = {}
        self.seen, self.log, self.matrix = 0, log, None
        self.exponent: list[int] = []
        self.kept: list[list[int]] = []
        self.fresh: list[list[int]] = []
        self.dropped: list[list[int]] = []
        self.measure: list[float] = []
        self.base = 0.0
        self.deletions = self.updates = 0
        self.history: list[tuple[int, int, tuple[int, ...], float]] = []

    def radius(self, i: int) -> float:
        return self.base * (1 + self.eps) ** self.exponent[i]

    def _near(self, p: np.ndarray, others: list[int]) -> float:
        if not others:
            return math.inf
        return float(np.sqrt(((np.stack([self.points[o] for o in others]) - p) ** 2).sum(axis=1)).min())

    def _closest(self, members: list[int]) -> tuple[float, int, int]:
        x = np.stack([self.points[m] for m in members])
        d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2))
        d[np.tril_indices(len(members))] = math.inf
        at = int(d.argmin())
        i, j = divmod(at, len(members))
        return float(d[i, j]), i, j

    def insert(self, p: np.ndarray) -> bool:
        """Takes in a point; True if a solution changed."""
        number = self.seen
        self.points[number] = np.asarray(p, float)
        if number < self.k:
            if self._near(self.points[number], list(range(number))) == 0:
                del self.points[number]
                raise ValueError("a location was given twice")
            self.seen += 1
            if number + 1 < self.k:
                return False
            self.base = self._closest(list(range(self.k)))[0]
            self.exponent = [i - self.count + 1 for i in range(self.count)]
            self.kept, self.fresh, self.dropped = ([[] for _ in range(self.count)] for _ in range(3))
            self.measure = [0.0] * self.count
            whole = self.points
            for q in range(self.k):  # one by one, as if they came now
                self.points, self.matrix = {n: whole[n] for n in range(q + 1)}, None
                self._spread(q)
            self.matrix = None
            return True
        self.seen += 1
        changed = self._spread(number)
        if changed or not any(number in fresh for fresh in self.fresh):
            held = {m for group in (*self.kept, *self.fresh, *self.dropped) for m in group} if changed else self.points.keys() - {number}
            for gone in self.points.keys() - held:
                del self.points[gone]
        if changed or number in self.points:
            self.matrix = None
        return changed

    def _spread(self, number: int) -> bool:
        changed = False
        # one look at all points that are held: the radii share most of them
        if self.matrix is None or len(self.matrix) + 1 != len(self.points):
            self.numbers = [n for n in self.points if n != number]
            self.matrix = np.array([self.points[n] for n in self.numbers]).reshape(len(self.numbers), -1) if self.numbers else np.zeros((0, len(self.points[number])))
        far = dict(zip(self.numbers, np.sqrt(((self.matrix - self.points[number]) ** 2).sum(axis=1)).tolist(), strict=True))
        for i in range(self.count):
            self.updates += 1
            r = self.radius(i)
            if any(far[q] < r for q in self.kept[i]) or any(far[q] < r for q in self.fresh[i]):
                continue
            self.fresh[i].append(number)
            if len(self.kept[i]) + len(self.fresh[i]) == self.k:
                self._overflow(i)
                changed = True
        return changed

    def open_to(self, x: np.ndarray) -> np.ndarray:
        """Which of these points would change anything if they came next: those that some radius's packing does not cover."""
        if not self.measure:
            return np.ones(len(x), bool)
        held = sorted({m for group in (*self.kept, *self.fresh) for m in group})
        place = {m: c for c, m in enumerate(held)}
        far = np.sqrt(((x[:, None] - np.stack([self.points[m] for m in held])[None]) ** 2).sum(axis=2))
        out, members = np.zeros(len(x), bool), {}
        for i in range(self.count):
            # packings of the same points: the least radius decides
            own = tuple(sorted(place[m] for m in (*self.kept[i], *self.fresh[i])))
            members[own] = min(self.radius(i), members.get(own, math.inf))
        for own, r in members.items():
            out |= far[:, own].min(axis=1) >= r
        return out

    def _overflow(self, i: int) -> None:
        members = self.kept[i] + self.fresh[i]
        pair = self._closest(members)[0]
        while self.radius(i) <= pair:
            self.exponent[i] += self.count
        self.kept[i], self.fresh[i], self.dropped[i] = list(members), [], []
        self.measure[i] = pair
        self._thin(i)
        if self.log:
            self.history.append((self.seen, i, tuple(members), pair))

    def _thin(self, i: int) -> None:
        """Leaves a set of survivors at least a radius apart that covers what is dropped."""
        r, safe = self.radius(i), []

        def drop(q: int) -> None:
            self.kept[i].remove(q)
            self.dropped[i].append(q)
            self.deletions += 1

        while len(self.kept[i]) > 1:
            pair, a, b = self._closest(self.kept[i])
            if pair >= r:
                return
            p, q = self.kept[i][a], self.kept[i][b]
            if q in safe:
                p, q = q, p
            if p in safe:  # never both: survivors are a radius apart
                drop(q)
                continue
            covered = [s for s in (p, q) if self._near(self.points[s], safe) < r]
            for s in covered:
                drop(s)
            open_ = [s for s in (p, q) if s not in covered]
            if open_:
                safe.append(open_[0])
                for s in open_[1:]:
                    drop(s)

    def solution(self, select: str = "measured") -> tuple[list[int], float]:
        """Numbers of the k points of the best radius, and their closest pair. select: "measured" (greatest closest
        pair) or "radius" (greatest radius)."""
        if not self.measure:
            return [], 0.0
        i = max(range(self.count), key=lambda j: (self.measure[j] if select == "measured" else self.radius(j), -j))
        return self.kept[i] + self.dropped[i], self.measure[i]

    def solutions(self) -> list[tuple[list[int], float]]:
        return [(self.kept[i] + self.dropped[i], self.measure[i]) for i in range(self.count)] if self.measure else []

    def at_step(self, t: int) -> tuple[list[int], float]:
        """The best solution after the t-th point, from the log of overflows."""
        last = {i: (list(members), pair) for step, i, members, pair in self.history if step <= t}
        return max(last.values(), key=lambda f: f[1], default=([], 0.0))


class DoublingCenters:
    """The doubling baseline: at most k centres, merged within twice a radius that doubles when there are too many."""

    def __init__(self, k: int):
        self.k, self.r, self.centres = k, 0.0, []

    def insert(self, p: np.ndarray) -> None:
        p = np.asarray(p, float)
        if any(np.linalg.norm(p - c) <= 2 * self.r for c in self.centres):
            return
        self.centres.append(p)
        while len(self.centres) > self.k:
            gaps = [np.linalg.norm(a - b) for i, a in enumerate(self.centres) for b in self.centres[:i]]
            self.r = max(2 * self.r, min(gaps) / 2)
            left = []
            for c in self.centres:
                if all(np.linalg.norm(c - q) > 2 * self.r for q in left):
                    left.append(c)
            self.centres = left

    def cover_bound(self) -> float:
        return 4 * self.r
