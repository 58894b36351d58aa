"""The method on one chunk and one ensemble, in numpy; no Spark here.

Batch and streaming plans call the same functions inside grouped tasks. All
randomness comes from md5 of (seed, position), so results do not depend on
partitioning.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import partial

import numpy as np

from faintlabel.functions.portable import py_uniform


@dataclass(frozen=True)
class Settings:
    clusters: int = 50
    members: int = 6
    percent: float = 10.0
    size: int = 1000
    history: int = 3
    sigma: float = 0.25
    alpha: float = 0.99
    epsilon: float = 1e-12
    impurity: str = "compound"
    quota: str = "proportional"
    kernel: str = "distance"
    vote: str = "sum"
    protocol: str = "single"
    propagate: bool = True
    refine: bool = True
    clamp: bool = True
    by_prediction: bool = True
    spread: str = "rounds"
    keep_share: float = 0.7
    warmup: int = 3
    most_rounds: int = 50
    most_sweeps: int = 20
    seed: str = "0"
    penalised: bool = True
    unlabelled_is_class: bool = True
    sweep: str = "sequential"
    blocks: int = 4
    split: str = "clusters"
    coding: str = "auto"
    labels: str = "hard"


def effective_k(k: int, classes: int) -> int:
    """More clusters than classes, however few were asked for."""
    return max(k, classes + 1)


def k_advice(classes: int) -> tuple[int, int]:
    """Clusters from twice to five times the classes."""
    return 2 * classes, 5 * classes


def l_advice(members: int) -> int:
    """At most ten models: a larger ensemble leaves injection less room to help."""
    return min(members, 10)


@dataclass
class Model:
    """Summaries of one chunk: n, labelled n, class (0 none), centre, and how often each was nearest and right."""

    built: int
    n: np.ndarray
    n_lab: np.ndarray
    y: np.ndarray
    mu: np.ndarray
    seen: np.ndarray = field(default_factory=lambda: np.zeros(0, int))
    hit: np.ndarray = field(default_factory=lambda: np.zeros(0, int))
    known: frozenset = frozenset()
    target: int = 0
    soft: np.ndarray | None = None  # a column a class id, rows that sum to 1; None where only y counts

    def take(self, ix) -> Model:
        return replace(self, soft=None if self.soft is None else self.soft[ix], **{k: getattr(self, k)[ix] for k in ("n", "n_lab", "y", "mu", "seen", "hit")})


def quotas(counts: dict[int, int], k: int, quota: str = "proportional") -> dict[int, int]:
    """Seeds per class: largest remainders of the labelled shares (or equal ones), at least one each."""
    if not counts:
        return {}
    k = max(k, len(counts))
    total = sum(counts.values())
    share = {c: (k * v / total if quota == "proportional" else k / len(counts)) for c, v in counts.items()}
    got = {c: max(1, int(s + 1e-9)) for c, s in share.items()}
    order = sorted(share, key=lambda c: (-(share[c] - int(share[c] + 1e-9)), c))
    i = 0
    while sum(got.values()) < k:
        got[order[i % len(order)]] += 1
        i += 1
    while sum(got.values()) > k:
        c = max((c for c in got if got[c] > 1), key=lambda c: (got[c] - share[c], c))
        got[c] -= 1
    return got


def farthest_first(x: np.ndarray, k: int, first: int) -> list[int]:
    """Row indexes: the first seed, then always the row farthest from all chosen (lowest index on ties)."""
    chosen = [first]
    near = ((x - x[first]) ** 2).sum(1)
    while len(chosen) < min(k, len(x)):
        i = int(near.argmax())
        chosen.append(i)
        near = np.minimum(near, ((x - x[i]) ** 2).sum(1))
    return chosen


def seed_rows(x: np.ndarray, y_obs: np.ndarray, pos: np.ndarray, s: Settings, k: int) -> np.ndarray:
    labelled = np.flatnonzero(y_obs > 0)
    classes, counts = np.unique(y_obs[labelled], return_counts=True)
    rank = np.array([py_uniform(s.seed, "seed", p) for p in pos])
    picked: list[int] = []
    for c, kc in sorted(quotas(dict(zip(classes.tolist(), counts.tolist(), strict=True)), k, s.quota).items()):
        own = np.flatnonzero(y_obs == c)
        if len(own) <= kc:
            picked += own.tolist()
        else:
            picked += own[farthest_first(x[own], kc, int(rank[own].argmin()))].tolist()
    if len(picked) < k:
        free = np.setdiff1d(np.flatnonzero(y_obs == 0), picked)
        picked += free[np.argsort(rank[free], kind="stable")][: k - len(picked)].tolist()
    return np.array(sorted(set(picked)), int)


def _entropy(counts: np.ndarray) -> np.ndarray:
    n = counts.sum(-1, keepdims=True)
    p = counts / np.maximum(n, 1)
    return -(p * np.log(np.where(p > 0, p, 1.0))).sum(-1)


def _spread(counts: np.ndarray, kind: str) -> np.ndarray:
    """What multiplies a row's dissimilarity count: entropy, or 1 for the Gini form."""
    return np.ones(counts.shape[:-1]) if kind == "gini" else _entropy(counts)


class Assignment:
    """Rows in clusters and what the penalty needs of them: counts by class, sizes, and a factor of each cluster, now and with one row of a class less."""

    def __init__(self, at: np.ndarray, yc: np.ndarray, weight: np.ndarray, k: int, kind: str):
        self.at, self.yc, self.weight, self.kind = at, yc, weight, kind
        self.counts = np.zeros((k, len(weight)))
        self.count_again()

    def count_again(self) -> None:
        self.counts[:] = 0
        np.add.at(self.counts, (self.at, self.yc), self.weight[self.yc])
        self.size, self.spread = self.counts.sum(1), _spread(self.counts, self.kind)
        self.less = _spread(self.counts[:, None, :] - np.diag(self.weight), self.kind)

    def costs(self, rows: np.ndarray, dist: np.ndarray) -> np.ndarray:
        """Penalised distances of rows, each as if only itself were taken out of its cluster."""
        a, c, each = self.at[rows], self.yc[rows], np.arange(len(rows))
        factor = np.repeat(self.spread[None, :], len(rows), 0)
        factor[each, a] = self.less[a, c]
        if self.kind != "entropy":
            factor *= (self.size[:, None] - self.counts).T[c]  # of its own cluster too: a row is as many of the size as of its class
            factor[self.weight[c] == 0] = 0
        return dist[rows] * (1 + factor)

    def visit(self, rows: np.ndarray, dist: np.ndarray) -> int:
        """Moves rows one after the other to their cheapest clusters; how many moved.

        Until one moves, all see the same counts, so they are looked at together
        up to the first that does.
        """
        moved, start, many = 0, 0, 32
        while start < len(rows):
            part = rows[start : start + many]
            to = self.costs(part, dist).argmin(1)
            away = np.flatnonzero(to != self.at[part])
            if not len(away):
                start, many = start + len(part), min(2 * many, 256)
                continue
            j = int(away[0])
            i, b = part[j], int(to[j])
            c, w = self.yc[i], self.weight[self.yc[i]]
            self._add(self.at[i], c, -w)
            self._add(b, c, w)
            self.at[i] = b
            moved, start, many = moved + 1, start + j + 1, max(8, min(many, 4 * j))
        return moved

    def _add(self, g: int, c: int, w: float) -> None:
        self.counts[g, c] += w
        self.size[g] += w
        self.spread[g] = _spread(self.counts[g], self.kind)
        self.less[g] = _spread(self.counts[g] - np.diag(self.weight), self.kind)

    def visit_blocks(self, rows: np.ndarray, dist: np.ndarray, blocks: int) -> int:
        """Blocks of rows each go on from the same counts, as tasks would; the counts are joined at the end."""
        old = self.at.copy()
        parts = []
        for part in np.array_split(rows, min(blocks, max(1, len(rows)))):
            own = Assignment(old.copy(), self.yc, self.weight, len(self.size), self.kind)
            own.visit(part, dist)
            parts.append((part, own.at[part]))
        for part, to in parts:
            self.at[part] = to
        self.count_again()
        return int((self.at != old).sum())

    def visit_at_once(self, dist: np.ndarray) -> int:
        """All rows move by the counts before the sweep."""
        if self.kind == "entropy":
            factor = np.broadcast_to(self.spread, dist.shape)
        else:
            factor = self.spread[None, :] * (self.size[None, :] - self.counts.T[self.yc]) * (self.weight[self.yc] > 0)[:, None]
        new = np.round(dist * (1 + factor), 9).argmin(1)
        moved = int((new != self.at).sum())
        self.at[:] = new
        self.count_again()
        return moved


def penalised_distance(per: np.ndarray, counts: np.ndarray, kind: str) -> float:
    """The objective: each cluster's dispersion times one and its impurity."""
    n = counts.sum(1)
    mixed = n**2 - (counts**2).sum(1)
    impurity = {"compound": mixed * _entropy(counts), "entropy": _entropy(counts) * np.ones(len(n)), "gini": mixed}[kind]
    return float((per * (1 + impurity)).sum())


def cluster_chunk(x: np.ndarray, y_obs: np.ndarray, pos: np.ndarray, s: Settings) -> tuple[np.ndarray, list[tuple[int, int, int, float, float]]]:
    """Cluster of each row, and the trace (round, sweeps, moved, objective, dispersion)."""
    if s.split == "classes":
        return classwise_clusters(x, y_obs, pos, s)
    n = len(x)
    codes, yc = np.unique(y_obs, return_inverse=True)
    k = min(n, effective_k(s.clusters, int((codes > 0).sum())))
    mu = x[seed_rows(x, y_obs, pos, s, k)].copy()
    k = len(mu)
    order = np.argsort([py_uniform(s.seed, "visit", p) for p in pos], kind="stable")
    weight = np.ones(len(codes))
    if not s.unlabelled_is_class:
        weight[codes == 0] = 0.0
    at = _d2(x, mu).argmin(1)
    trace = []
    for em in range(1, s.most_rounds + 1):
        dist = _d2(x, mu)
        before, sweeps = at.copy(), 0
        if s.penalised:
            rows = Assignment(at, yc, weight, k, s.impurity)
            for sweeps in range(1, s.most_sweeps + 1):
                moved = rows.visit(order, dist) if s.sweep == "sequential" else rows.visit_blocks(order, dist, s.blocks) if s.sweep == "block" else rows.visit_at_once(dist)
                if not moved:
                    break
        else:
            at = dist.argmin(1)
        for g in np.unique(at):
            mu[g] = x[at == g].mean(0)
        changed = int((at != before).sum())
        counts = np.zeros((k, len(codes)))
        np.add.at(counts, (at, yc), 1)
        per = np.bincount(at, ((x - mu[at]) ** 2).sum(1), k)
        trace.append((em, sweeps, changed, penalised_distance(per, counts, s.impurity), float(per.sum())))
        if not changed:
            break
    return at, trace


def classwise_clusters(x: np.ndarray, y_obs: np.ndarray, pos: np.ndarray, s: Settings):
    """Plain clusters of each class and of the unlabelled rows by themselves: pure at once, but blind to each other."""
    codes, counts = np.unique(y_obs, return_counts=True)
    share = quotas(dict(zip(codes.tolist(), counts.tolist(), strict=True)), s.clusters)
    at, trace, done = np.zeros(len(x), int), [], 0
    for c in codes:
        own = np.flatnonzero(y_obs == c)
        part, t = cluster_chunk(x[own], np.zeros(len(own), int), pos[own], replace(s, split="clusters", penalised=False, clusters=share[int(c)]))
        at[own] = part + done
        done += int(part.max()) + 1
        trace += t
    return at, trace


def summarise(x: np.ndarray, y_obs: np.ndarray, at: np.ndarray, guess: np.ndarray | None, chunk: int, s: Settings) -> Model:
    """Pure groups of each cluster (unlabelled rows cut further by their predicted class) as summaries."""
    part = np.where(y_obs == 0, guess, 0) if guess is not None else np.zeros(len(x), int)
    key, group = np.unique(np.stack([at, y_obs, part], 1), axis=0, return_inverse=True)
    group = group.ravel()
    n = np.bincount(group, minlength=len(key))
    mu = np.stack([np.bincount(group, x[:, j], len(key)) for j in range(x.shape[1])], 1) / n[:, None]
    y = key[:, 1]
    z = np.zeros(len(key), int)
    return Model(chunk, n, np.where(y > 0, n, 0), y, mu, z, z.copy(), frozenset(y[y > 0].tolist()), s.clusters)


def _log_kernel(d2: np.ndarray, s: Settings) -> np.ndarray:
    return -(d2 if s.kernel == "squared" else np.sqrt(np.maximum(d2, 0))) / (2 * s.sigma**2)


def _d2(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a**2).sum(1)[:, None] - 2 * a @ b.T + (b**2).sum(1)[None], 0)


def affinity(n: np.ndarray, mu: np.ndarray, s: Settings) -> np.ndarray:
    """Symmetrically normalised affinities; sums are taken in logs, so far summaries do not underflow together."""
    log_w = np.log(np.maximum(n, 1))[None, :] + _log_kernel(_d2(mu, mu), s)
    np.fill_diagonal(log_w, -np.inf)
    top = log_w.max(1)
    top = np.where(np.isfinite(top), top, 0)
    log_d = top + np.log(np.exp(log_w - top[:, None]).sum(1) + 1e-300)
    return np.exp(np.minimum(log_w - 0.5 * (log_d[:, None] + log_d[None, :]), 700))


def spread(w: np.ndarray, start: np.ndarray, alpha: float, method: str = "closed", most: int = 200) -> np.ndarray:
    """Limit of Y = alpha W Y + (1 - alpha) Y0, or the rounds up to the first without a change of label."""
    if method == "closed":
        return np.linalg.solve(np.eye(len(w)) - alpha * w, (1 - alpha) * start)
    y, last = start.copy(), None
    for r in range(most):
        y = alpha * w @ y + (1 - alpha) * start
        label = np.where(y.max(1) > 0, y.argmax(1), -1)
        if r >= 1 and last is not None and (label == last).all() and (label >= 0).all():
            break
        last = label
    return y


def propagate(m: Model, past: list[Model], s: Settings) -> Model:
    """Gives every summary a class, helped by labelled summaries of the last chunks; those without any are left out."""
    if not s.propagate:
        return m.take(m.y > 0)
    extra = [p.take(p.n_lab > 0) for p in past[-s.history :]] if s.history else []
    n, y, mu = (np.concatenate([getattr(m, k), *(getattr(e, k) for e in extra)]) for k in ("n", "y", "mu"))
    classes = np.unique(y[y > 0])
    if not len(classes):
        return m.take(m.y > 0)
    start = (y[:, None] == classes[None, :]).astype(float)
    signed = len(classes) == 2 and coding(2, s.coding) == "binary"
    if signed:  # one number from -1 to 1 instead of one a class
        start = start[:, 1:] - start[:, :1]
    try:
        score = spread(affinity(n, mu, s), start, s.alpha, s.spread)
    except np.linalg.LinAlgError:
        score = spread(affinity(n, mu, s), start, s.alpha, "rounds")
    score = np.nan_to_num(score)[: len(m.n)]
    if signed:
        score = np.concatenate([np.maximum(-score, 0), np.maximum(score, 0)], 1)
    label = np.where(score.max(1) > 0, classes[score.argmax(1)], 0)
    if s.clamp:
        label = np.where(m.y > 0, m.y, label)
        score = np.where((m.y > 0)[:, None], (m.y[:, None] == classes[None, :]).astype(float), score)
    soft = None
    if s.labels == "soft":
        soft = np.zeros((len(m.n), int(classes.max()) + 1))
        soft[:, classes] = score / np.maximum(score.sum(1, keepdims=True), 1e-300)
    m = replace(m, y=label, soft=soft)
    return m.take(label > 0)


def coding(classes: int, kind: str = "auto") -> str:
    """How labels are spread: one signed number for two classes, else one a class."""
    return ("binary" if classes == 2 else "vector") if kind == "auto" else kind


def model_scores(x: np.ndarray, m: Model, classes: np.ndarray, s: Settings) -> np.ndarray:
    """Kernel-weighted mean of the summaries' classes for each row."""
    if not len(m.n):
        return np.zeros((len(x), len(classes)))
    log_w = np.log(np.maximum(m.n, 1e-300))[None, :] + _log_kernel(_d2(x, m.mu), s)
    # Rows far from every summary would underflow: their weights are taken relative to the largest.
    top = log_w.max(1, keepdims=True)
    w = np.exp(np.where(top < -600, log_w - top, log_w))
    if m.soft is None:
        own = (m.y[:, None] == classes[None, :]).astype(float)
    else:
        own = np.concatenate([m.soft, np.zeros((len(m.n), max(0, int(classes.max()) + 1 - m.soft.shape[1])))], 1)[:, classes]
    return w @ own / (w.sum(1, keepdims=True) + s.epsilon)


def vote(x: np.ndarray, models: list[Model], s: Settings) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Predicted class, its score matrix and the classes of its columns."""
    classes = np.unique(np.concatenate([m.y for m in models if len(m.y)] or [np.zeros(0, int)]))
    classes = classes[classes > 0]
    if not len(classes):
        return np.zeros(len(x), int), np.zeros((len(x), 1)), np.zeros(1, int)
    each = [model_scores(x, m, classes, s) for m in models]
    if s.vote == "majority":
        each = [(e == e.max(1, keepdims=True)).astype(float) * (np.arange(e.shape[1])[None] == e.argmax(1)[:, None]) for e in each]
    total = sum(each)
    return classes[total.argmax(1)], total / len(each), classes


def merge_closest(m: Model) -> Model:
    """Merges the closest two summaries of one class, if there are two of any."""
    d = _d2(m.mu, m.mu)
    d[(m.y[:, None] != m.y[None, :]) | ~np.triu(np.ones_like(d, bool), 1)] = np.inf
    if not len(d) or not np.isfinite(d.min()):
        return m
    i, j = np.unravel_index(int(d.argmin()), d.shape)
    a, b = (i, j) if m.n[i] >= m.n[j] else (j, i)
    n = m.n[i] + m.n[j]
    out = replace(m, n=m.n.copy(), n_lab=m.n_lab.copy(), mu=m.mu.copy())
    out.mu[a] = (m.n[i] * m.mu[i] + m.n[j] * m.mu[j]) / n
    out.n[a], out.n_lab[a] = n, m.n_lab[i] + m.n_lab[j]
    if m.soft is not None:
        out.soft = m.soft.copy()
        out.soft[a] = (m.n[i] * m.soft[i] + m.n[j] * m.soft[j]) / n
    return out.take(np.arange(len(m.n)) != b)


def refine(models: list[Model], new: Model) -> tuple[list[Model], set[int]]:
    """Gives each member the new model's labelled summaries of classes that no member knows."""
    seen = set().union(*(m.known for m in models)) if models else set()
    fresh = set(new.known) - seen
    if not fresh or not models:
        return models, fresh
    add = [k for k in range(len(new.n)) if new.n_lab[k] > 0 and new.y[k] in fresh]
    out = []
    for m in models:
        for k in add:
            if len(m.n) >= m.target:
                smaller = merge_closest(m)
                m = replace(m, target=m.target + 1) if len(smaller.n) == len(m.n) else smaller
            one = {f: np.concatenate([getattr(m, f), getattr(new, f)[k : k + 1]]) for f in ("n", "n_lab", "y", "mu")}
            zero = np.zeros(1, int)
            if m.soft is not None and new.soft is not None:
                wide = max(m.soft.shape[1], new.soft.shape[1])
                one["soft"] = np.concatenate([np.pad(q, ((0, 0), (0, wide - q.shape[1]))) for q in (m.soft, new.soft[k : k + 1])])
            m = replace(m, **one, seen=np.concatenate([m.seen, zero]), hit=np.concatenate([m.hit, zero]))
        out.append(replace(m, known=m.known | fresh))
    return out, fresh


def delete_poor(m: Model, x: np.ndarray, y: np.ndarray, share: float) -> Model:
    """Counts for each summary the labelled rows it is nearest to and those of its class; drops those under `share`."""
    if not len(m.n) or not len(x):
        return m
    near = _d2(x, m.mu).argmin(1)
    m = replace(m, seen=m.seen + np.bincount(near, minlength=len(m.n)), hit=m.hit + np.bincount(near, m.y[near] == y, len(m.n)).astype(int))
    rate = np.where(m.seen > 0, m.hit / np.maximum(m.seen, 1), 1.0)
    keep = rate >= share
    if not keep.any():
        keep[rate.argmax()] = True
    return m.take(keep)


def accuracy(m: Model, x: np.ndarray, y: np.ndarray, s: Settings) -> float:
    return float((vote(x, [m], s)[0] == y).mean()) if len(x) else 0.0


@dataclass
class State:
    models: list[Model] = field(default_factory=list)
    past: list[Model] = field(default_factory=list)
    chunk: int = 0


def learn(state: State, x: np.ndarray, y_obs: np.ndarray, pos: np.ndarray, at: np.ndarray, s: Settings) -> State:
    """Trains on a labelled chunk, then refines, deletes and keeps the best members."""
    guess = vote(x, state.models, s)[0] if s.by_prediction and state.models else None
    raw = summarise(x, y_obs, at, guess, state.chunk, s)
    new = propagate(raw, state.past, s)
    lab = y_obs > 0
    models, _ = refine(state.models, new) if s.refine else (state.models, set())
    models = [delete_poor(m, x[lab], y_obs[lab], s.keep_share) for m in [*models, new]] if s.refine else [*models, new]
    if len(models) > s.members:
        score = [(accuracy(m, x[lab], y_obs[lab], s), m.built, i) for i, m in enumerate(models)]
        worst = min(score)[2]
        models = [m for i, m in enumerate(models) if i != worst]
    return State(models, [*state.past, raw][-max(1, s.history) :], state.chunk + 1)


def roles(pos: np.ndarray, protocol: str) -> tuple[np.ndarray, np.ndarray]:
    """Rows to learn from and rows to test on. Two streams: even positions train, odd ones are tested. One: all rows are tested, then learnt."""
    train = pos % 2 == 0 if protocol == "two" else np.ones(len(pos), bool)
    return train, ~train if protocol == "two" else train


def step(state: State, x, y_obs, pos, at, s: Settings) -> State:
    """Learns from the training rows of a chunk; `at` are their clusters, if made ahead."""
    if not (y_obs > 0).any():
        return replace(state, chunk=state.chunk + 1)
    return learn(state, x, y_obs, pos, cluster_chunk(x, y_obs, pos, s)[0] if at is None else at, s)


def run_stream(chunks, s: Settings):
    """Prequential run over (number, x, y, y_obs, pos, clusters of the training rows or None); yields (number, pos, y, a call that classifies those rows)."""
    state = State()
    for k, x, y, y_obs, pos, at in chunks:
        train, test = roles(pos, s.protocol)
        if state.models and k >= s.warmup:
            yield k, pos[test], y[test], partial(vote, x[test], state.models, s)
        state = step(state, x[train], y_obs[train], pos[train], at, s)


def audit(chunks, s: Settings):
    """Errors on the next test rows before and after new classes are injected into the members.

    Yields (number, evolved class, its share, mean error of a member before and
    after, error of the ensemble before and after, the largest ratio of the
    members' errors that lets injection pay, whether it was kept to).
    """
    state, held = State(), None
    for k, x, y, y_obs, pos, at in chunks:
        train, test = roles(pos, s.protocol)
        if held is not None:
            before, after, fresh = held
            known = y[test]
            e = [[float((vote(x[test], [m], s)[0] != known).mean()) for m in group] for group in (before, after)]
            whole = [float((vote(x[test], group, s)[0] != known).mean()) for group in (before, after)]
            for c in sorted(fresh):
                share = float((known == c).mean())
                bound = 1 / (1 + share**2 * (len(before) - 1))
                single = [float(np.mean(v)) for v in e]
                yield k, c, share, *single, *whole, bound, bool(single[1] <= bound * single[0])
        held = None
        old = state.models
        if (y_obs[train] > 0).any():
            xs, ys, ps = x[train], y_obs[train], pos[train]
            cl = cluster_chunk(xs, ys, ps, s)[0] if at is None else at
            if len(old) >= 2 and k >= s.warmup:
                guess = vote(xs, old, s)[0] if s.by_prediction else None
                new = propagate(summarise(xs, ys, cl, guess, state.chunk, s), state.past, s)
                after, fresh = refine(old, new)
                held = (old, after, fresh) if fresh else None
            state = learn(state, xs, ys, ps, cl, s)
        else:
            state = replace(state, chunk=state.chunk + 1)
