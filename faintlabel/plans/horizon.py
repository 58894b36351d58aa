"""The fully supervised horizon baseline: class-wise micro-clusters kept at time stamps in logarithmic frames.

Additive statistics, absorption within a boundary, frames and the choice of a
horizon on the newest labelled rows are known from published work on stream
classification; the reference only names the method.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from faintlabel.functions.portable import py_uniform


def frame_of(tick: int, base: int = 2) -> int:
    f = 0
    while tick and tick % base == 0:
        tick //= base
        f += 1
    return f


def retained(ticks: list[int], base: int = 2, level: int = 1) -> list[int]:
    """Of the ticks so far those that are kept: the newest base^level + 1 of each frame."""
    by: dict[int, list[int]] = {}
    for t in sorted(ticks, reverse=True):
        got = by.setdefault(frame_of(t, base), [])
        if len(got) < base**level + 1:
            got.append(t)
    return sorted(t for g in by.values() for t in g)


def ticks_per_buffer(buffer: int, speed: int) -> int:
    """Time units that a buffer of rows takes at a speed of rows a unit."""
    return max(1, buffer // speed)


@dataclass
class Summary:
    """One micro-cluster: rows of one class as count, sum and sum of squares; `ids` names all clusters merged into it."""

    y: int
    ids: frozenset
    n: float
    s1: np.ndarray
    s2: float
    last: int

    @property
    def mu(self) -> np.ndarray:
        return self.s1 / self.n

    def radius(self) -> float:
        return float(np.sqrt(max(self.s2 / self.n - float(self.mu @ self.mu), 0.0)))


@dataclass
class Horizon:
    """At most per_class micro-clusters a class; a row further than `factor` radii from the nearest one starts its own."""

    per_class: int = 5
    neighbours: int = 1
    base: int = 2
    factor: float = 2.0
    newest: int = 100
    seed: str = "hzn"
    parts: list[Summary] = field(default_factory=list)
    kept: dict[int, list[tuple[frozenset, float, np.ndarray]]] = field(default_factory=dict)
    recent: tuple[np.ndarray, np.ndarray] | None = None
    tick: int = 0
    born: int = 0

    def learn(self, x: np.ndarray, y: np.ndarray, pos: np.ndarray) -> None:
        self.tick += 1
        for c in np.unique(y):
            rows = x[y == c]
            if any(p.y == c for p in self.parts):
                self._absorb(rows, int(c))
            else:
                self._start(rows, int(c), pos[y == c])
        self.recent = (x[-self.newest :], y[-self.newest :])
        self.kept[self.tick] = [(p.ids, p.n, p.s1.copy()) for p in self.parts]
        for t in set(self.kept) - set(retained(list(self.kept), self.base)):
            del self.kept[t]

    def _new(self, rows: np.ndarray, c: int) -> None:
        self.parts.append(Summary(c, frozenset([self.born]), float(len(rows)), rows.sum(0), float((rows**2).sum()), self.tick))
        self.born += 1

    def _start(self, rows: np.ndarray, c: int, pos: np.ndarray) -> None:
        k = min(self.per_class, len(rows))
        order = np.argsort([py_uniform(self.seed, p) for p in pos], kind="stable")
        mu = rows[order[:k]].copy()
        for _ in range(5):
            at = _d2(rows, mu).argmin(1)
            for g in np.unique(at):
                mu[g] = rows[at == g].mean(0)
        for g in np.unique(at):
            self._new(rows[at == g], c)

    def _boundaries(self, own: list[Summary]) -> np.ndarray:
        """Of a single row the boundary is its distance to the nearest other cluster of its class."""
        mu = np.stack([p.mu for p in own])
        d = np.sqrt(_d2(mu, mu))
        np.fill_diagonal(d, np.inf)
        near = d.min(1) if len(own) > 1 else np.full(1, np.inf)
        return np.array([self.factor * p.radius() if p.n > 1 else near[i] for i, p in enumerate(own)])

    def _absorb(self, rows: np.ndarray, c: int) -> None:
        own = [p for p in self.parts if p.y == c]
        d = np.sqrt(_d2(rows, np.stack([p.mu for p in own])))
        near = d.argmin(1)
        inside = d[np.arange(len(rows)), near] <= self._boundaries(own)[near]
        for k in np.unique(near[inside]):
            part, p = rows[inside & (near == k)], own[k]
            p.n, p.s1, p.s2, p.last = p.n + len(part), p.s1 + part.sum(0), p.s2 + float((part**2).sum()), self.tick
        for row in rows[~inside]:
            self._new(row[None], c)
            if sum(p.y == c for p in self.parts) > self.per_class:
                self._shrink(c)

    def _shrink(self, c: int) -> None:
        """One cluster of the class fewer: the one unused for longest goes if it is older than all kept ticks, else the closest two are merged."""
        own = [p for p in self.parts if p.y == c]
        old = min(own, key=lambda p: (p.last, min(p.ids)))
        if self.kept and old.last < min(self.kept):
            self.parts.remove(old)
            return
        mu = np.stack([p.mu for p in own])
        d = _d2(mu, mu)
        d[~np.triu(np.ones_like(d, bool), 1)] = np.inf
        i, j = np.unravel_index(int(d.argmin()), d.shape)
        a, b = own[i], own[j]
        a.ids, a.n, a.s1, a.s2, a.last = a.ids | b.ids, a.n + b.n, a.s1 + b.s1, a.s2 + b.s2, max(a.last, b.last)
        self.parts.remove(b)

    def since(self, tick: int) -> tuple[np.ndarray, np.ndarray]:
        """Classes and centres of what came after `tick`: each cluster now less those of its parts then."""
        then = self.kept.get(tick, [])
        y, mu = [], []
        for p in self.parts:
            n, s1 = p.n, p.s1
            for ids, old_n, old_s in then:
                if ids <= p.ids:
                    n, s1 = n - old_n, s1 - old_s
            if n > 0.5:
                y.append(p.y)
                mu.append(s1 / n)
        return np.array(y, int), np.array(mu)

    def classify(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
        """Classes by the nearest clusters of the horizon that does best on the newest labelled rows; scores, their classes, and the horizon."""
        best, use = -1.0, 0
        rx, ry = self.recent
        for t in [0, *(t for t in self.kept if t < self.tick)]:
            y, mu = self.since(t)
            if len(y):
                got = float((nearest(rx, y, mu, self.neighbours)[0] == ry).mean())
                if got > best:
                    best, use = got, t
        return *nearest(x, *self.since(use), self.neighbours), self.tick - use

    def numbers(self) -> int:
        """Numbers held: the clusters now and in all kept snapshots."""
        return sum(len(s[2]) + 2 for s in [*(v for k in self.kept.values() for v in k), *((p.ids, p.n, p.s1) for p in self.parts)])


def _d2(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a**2).sum(1)[:, None] - 2 * a @ b.T + (b**2).sum(1)[None], 0)


def nearest(x: np.ndarray, y: np.ndarray, mu: np.ndarray, k: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Class by the k nearest centres (the smaller class on ties), a score for each class from its nearest centre, and the classes."""
    d = _d2(x, mu)
    classes = np.unique(y)
    close = 1 / (np.stack([np.sqrt(d[:, y == c].min(1)) for c in classes], 1) + 1e-9)
    if k == 1:
        guess = y[d.argmin(1)]
    else:
        near = y[np.argsort(d, 1, kind="stable")[:, :k]]
        guess = np.array([np.bincount(r).argmax() for r in near])
    return guess, close / close.sum(1, keepdims=True), classes


def run_horizon(chunks, s):
    """Prequential run with all labels of the training rows; yields as plans.engine.run_stream does."""
    from .engine import roles

    h = Horizon(max(2, s.clusters // 10), seed=f"hzn{s.seed}")
    for k, x, y, _, pos, _ in chunks:
        train, test = roles(pos, s.protocol)
        if h.tick and k >= s.warmup:
            yield k, pos[test], y[test], lambda x=x[test]: h.classify(x)[:3]
        h.learn(x[train], y[train], pos[train])
