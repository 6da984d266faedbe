"""The selectors over one graph in memory.

A graph's size depends on the number of dimensions, never on the rows of the data, so a run of a selector is one task;
`select` deals runs (graphs, methods, budgets) out to the cluster. Costs, benefits and spaces are whole numbers of any
size; ties go by score, then benefit, then less space, then the smaller list of keys.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations

import numpy as np

NEVER = np.iinfo(np.int64).max // 4


@dataclass
class Graph:
    keys: list[str]
    view: np.ndarray  # of each structure, the row of its view
    is_view: np.ndarray
    space: np.ndarray
    cost: np.ndarray  # structures x queries
    default: np.ndarray
    freq: np.ndarray
    own: dict[int, list[int]] = field(init=False)

    def __post_init__(self) -> None:
        self.own = {int(v): [] for v in np.flatnonzero(self.is_view)}
        for s in np.flatnonzero(~self.is_view):
            self.own[int(self.view[s])].append(int(s))
        if sum(int(d) * int(f) for d, f in zip(self.default, self.freq, strict=True)) > np.iinfo(np.int64).max:
            self.freq = self.freq.astype(object)  # weighted sums in Python's whole numbers: they don't fit 64 bits

    def tau(self, best: np.ndarray) -> int:
        return int((best * self.freq).sum())

    def best(self, chosen: list[int] | set[int]) -> np.ndarray:
        """Cheapest cost of each query; an index counts only with its view."""
        have = set(chosen)
        rows = [s for s in have if self.is_view[s] or int(self.view[s]) in have]
        return np.minimum(self.default, self.cost[rows].min(axis=0)) if rows else self.default.copy()

    def gain(self, best: np.ndarray, rows: np.ndarray | list[int]) -> np.ndarray:
        """Benefit of each structure alone."""
        return (np.maximum(best - self.cost[rows], 0) * self.freq).sum(axis=-1)


def load(structures: list[tuple], queries: list[tuple], edges: list[tuple]) -> Graph:
    """structures (key, view_mask, is_view, space), queries (id, default, freq), edges (key, query id, cost)."""
    structures = sorted(structures, key=lambda s: s[0])
    queries = sorted(queries)
    place, at = {s[0]: k for k, s in enumerate(structures)}, {q[0]: k for k, q in enumerate(queries)}
    views = {s[1]: place[s[0]] for s in structures if s[2]}
    cost = np.full((len(structures), len(queries)), NEVER, dtype=np.int64)
    for key, q, c in edges:
        cost[place[key], at[q]] = c
    return Graph(
        [s[0] for s in structures], np.array([views[s[1]] for s in structures]), np.array([bool(s[2]) for s in structures]), np.array([int(s[3]) for s in structures], dtype=np.int64), cost,
        np.array([q[1] for q in queries], dtype=np.int64), np.array([q[2] for q in queries], dtype=np.int64),
    )


@dataclass
class Run:
    """A selection as it grew: one entry of log for each stage."""

    g: Graph
    chosen: list[int] = field(default_factory=list)
    log: list[dict] = field(default_factory=list)
    evaluated: int = 0

    def __post_init__(self) -> None:
        self.now = self.g.best(self.chosen)

    @property
    def used(self) -> int:
        return int(self.g.space[self.chosen].sum()) if self.chosen else 0

    def add(self, rows: tuple[int, ...], benefit: int) -> None:
        self.chosen += [s for s in rows if s not in self.chosen]
        self.now = self.g.best(self.chosen)
        space = int(self.g.space[list(rows)].sum())
        self.log.append({"keys": sorted(self.g.keys[s] for s in rows), "benefit": int(benefit), "space": space, "tau": self.g.tau(self.now), "evaluated": self.evaluated})
        self.evaluated = 0


class Pick:
    """The best candidate set so far."""

    def __init__(self, g: Graph, score: str, most: int | None, priority: dict[str, int] | None = None):
        self.g, self.score, self.most, self.order, self.rows, self.benefit = g, score, most, None, None, 0
        self.priority = priority or {}

    def rank(self, benefit: int, space: int) -> float:
        return benefit / space if self.score == "per_space" else float(benefit)

    def offer(self, rows: tuple[int, ...], benefit: int) -> None:
        space = int(self.g.space[list(rows)].sum())
        if self.most is not None and space > self.most:
            return
        keys = sorted(self.g.keys[s] for s in rows)
        order = (self.rank(int(benefit), space), int(benefit), -space)
        ahead = self.order is None or order > self.order[0] or (order == self.order[0] and ([self.priority.get(k, 0) for k in keys], keys) < self.order[1])
        if ahead:
            self.order, self.rows, self.benefit = (order, ([self.priority.get(k, 0) for k in keys], keys)), rows, int(benefit)


def _done(run: Run, space: int, pick: Pick, stop: str) -> bool:
    return pick.rows is None or (stop == "benefit" and pick.benefit <= 0)


def r_greedy(
    g: Graph, space: int, r: int, score: str = "per_space", budget: str = "overshoot", seed: tuple[str, ...] = (), stop: str = "benefit",
    allowed: set[int] | None = None, priority: dict[str, int] | None = None, lazy: bool = True,
) -> Run:
    """Each stage takes the best of: an unpicked view with up to r - 1 of its indexes, or one index of a picked view."""
    run = Run(g, [g.keys.index(k) for k in seed])
    ceiling: dict[int, float] = {}  # of each view: no set of it scores better, since benefits never grow
    while run.used < space:
        left = space - run.used if budget == "strict" else None
        pick = Pick(g, score, left, priority)
        picked = [v for v in g.own if v in run.chosen]
        loose = [s for v in picked for s in g.own[v] if s not in run.chosen and (allowed is None or s in allowed)]
        if loose:
            run.evaluated += len(loose)
            for s, b in zip(loose, g.gain(run.now, loose), strict=True):
                pick.offer((s,), b)
        open_views = [v for v in g.own if v not in run.chosen and (allowed is None or v in allowed)]
        for v in sorted(open_views, key=lambda v: -ceiling.get(v, np.inf)):
            if lazy and left is None and pick.order is not None and ceiling.get(v, np.inf) < pick.order[0][0]:
                continue
            top = 0.0
            own = [s for s in g.own[v] if allowed is None or s in allowed]
            base = np.minimum(run.now, g.cost[v])
            first = int(((run.now - base) * g.freq).sum())
            run.evaluated += 1
            pick.offer((v,), first)
            top = max(top, pick.rank(first, int(g.space[v])))
            for size in range(1, min(r, len(own) + 1)):
                for sets in _blocks(own, size):
                    cheapest = np.minimum(base, g.cost[sets].min(axis=1))
                    benefits = ((run.now - cheapest) * g.freq).sum(axis=1)
                    run.evaluated += len(sets)
                    spaces = g.space[v] + g.space[sets].sum(axis=1)
                    ranks = benefits.astype(float) / spaces if score == "per_space" else benefits.astype(float)
                    top = max(top, float(ranks.max()))
                    fit = ranks if left is None else np.where(spaces <= left, ranks, -1.0)
                    for k in np.flatnonzero(fit == fit.max()).tolist() if fit.max() >= 0 else []:
                        pick.offer((v, *sets[k].tolist()), benefits[k])
            ceiling[v] = top
        if _done(run, space, pick, stop):
            break
        run.add(pick.rows, pick.benefit)
    return run


def _blocks(rows: list[int], size: int, most: int = 4096):
    """Arrays of all combinations, a bounded number at a time."""
    part = []
    for c in combinations(rows, size):
        part.append(c)
        if len(part) == most:
            yield np.array(part)
            part = []
    if part:
        yield np.array(part)


def inner_greedy(g: Graph, space: int, grow: str = "peak", score: str = "per_space", budget: str = "overshoot", seed: tuple[str, ...] = (), stop: str = "benefit", priority: dict[str, int] | None = None) -> Run:
    """Each unpicked view grows by its best next index; the best set so grown competes with single indexes of picked views."""
    run = Run(g, [g.keys.index(k) for k in seed])
    while run.used < space:
        left = space - run.used if budget == "strict" else None
        pick = Pick(g, score, left, priority)
        for v in g.own:
            if v in run.chosen:
                rest = [s for s in g.own[v] if s not in run.chosen]
                run.evaluated += len(rest)
                for s, b in zip(rest, g.gain(run.now, rest) if rest else [], strict=True):
                    pick.offer((s,), b)
                continue
            best = np.minimum(run.now, g.cost[v])
            rows, rest = [v], list(g.own[v])
            run.evaluated += 1
            peak = Pick(g, score, left, priority)
            peak.offer((v,), ((run.now - best) * g.freq).sum())
            while rest and int(g.space[rows].sum()) < space:
                gains = g.gain(best, rest)
                run.evaluated += len(rest)
                k = max(range(len(rest)), key=lambda k: (float(gains[k]) / g.space[rest[k]], gains[k], -g.space[rest[k]], [-self_order(g, priority, rest[k])], _inverse(g.keys[rest[k]])))
                s = rest.pop(k)
                rows.append(s)
                best = np.minimum(best, g.cost[s])
                whole = int(((run.now - best) * g.freq).sum())
                before = peak.order
                peak.offer(tuple(rows), whole)
                if grow == "peak" and peak.order is before:
                    break
            if grow == "fill":  # the set as it is when it is full
                full = Pick(g, score, left, priority)
                full.offer(tuple(rows), int(((run.now - best) * g.freq).sum()))
                peak = full if full.rows else peak
            if peak.rows:
                pick.offer(peak.rows, peak.benefit)
        if _done(run, space, pick, stop):
            break
        run.add(pick.rows, pick.benefit)
    return run


def self_order(g: Graph, priority: dict[str, int] | None, s: int) -> int:
    return (priority or {}).get(g.keys[s], 0)


def _inverse(key: str) -> tuple[int, ...]:
    """Sorts backwards as the key sorts forwards."""
    return tuple(-ord(c) for c in key) + (1,)


def two_step(g: Graph, space: int, view_share: float = 0.5, score: str = "per_space", seed: tuple[str, ...] = (), stop: str = "benefit", budget: str = "strict") -> Run:
    """First views within their share of the space, then indexes of those views within the rest."""
    first = r_greedy(g, int(space * view_share), 1, score, budget, seed, stop, set(g.own))
    indexes = {s for v in g.own if v in first.chosen for s in g.own[v]}
    second = r_greedy(g, first.used + space - int(space * view_share), 1, score, budget, tuple(g.keys[s] for s in first.chosen), stop, indexes)
    second.log = first.log + second.log
    return second


def exhaustive(g: Graph, space: int, most: int = 5_000_000) -> Run:
    """Best closed set within the space, by branch and bound: a branch can't beat everything that is left for it, nor a
    filling of its space with the rest's single gains per space."""
    order = [s for v in sorted(g.own, key=lambda v: -int(g.gain(g.default, [v, *g.own[v]]).sum())) for s in (v, *g.own[v])]
    n = len(order)
    tails = [np.minimum.reduce(g.cost[order[k:]], axis=0) if k < n else np.full(len(g.default), NEVER) for k in range(n + 1)]
    top: tuple[int, tuple[int, ...]] = (g.tau(g.default), ())
    seen = 0
    stack: list[tuple[int, np.ndarray, int, tuple[int, ...]]] = [(0, g.default, 0, ())]
    while stack:
        k, best, used, rows = stack.pop()
        seen += 1
        if seen > most:
            raise ValueError(f"more than {most} sets")
        value = g.tau(best)
        if value < top[0]:
            top = (value, rows)
        if k == n or used >= space or g.tau(np.minimum(best, tails[k])) >= top[0]:
            continue
        gains = g.gain(best, order[k:])
        sizes = g.space[order[k:]]
        dense = np.argsort(-gains.astype(float) / sizes, kind="stable")
        room = np.clip(space - used - np.concatenate(([0], np.cumsum(sizes[dense])[:-1])), 0, sizes[dense])
        if value - float((gains[dense] * (room / sizes[dense])).sum()) >= top[0]:
            continue
        s = order[k]
        if g.is_view[s]:
            stack.append((k + 1 + len(g.own[s]), best, used, rows))  # without the view go its indexes
        else:
            stack.append((k + 1, best, used, rows))
        if used + int(g.space[s]) <= space:
            stack.append((k + 1, np.minimum(best, g.cost[s]), used + int(g.space[s]), (*rows, s)))
    run = Run(g)
    run.evaluated = seen
    if top[1]:
        run.add(top[1], g.tau(g.default) - top[0])  # the log has the number of sets seen
    return run


def upper_bound(g: Graph, space: int) -> int:
    """No closed set within the space has more benefit: all structures for free, or the best score of any view's sets
    times the space (gains within a view are subadditive)."""
    free = g.tau(g.default) - g.tau(np.minimum(g.default, g.cost.min(axis=0)))
    rate = 0.0
    for v, own in g.own.items():
        base = np.minimum(g.default, g.cost[v])
        total, size = float(((g.default - base) * g.freq).sum()), float(g.space[v])
        rate = max(rate, total / size)
        for gain, s in sorted(((float(x), s) for x, s in zip(g.gain(base, own) if own else [], own, strict=True)), reverse=True):
            total, size = total + gain, size + float(g.space[s])
            rate = max(rate, total / size)
    return int(min(free, np.ceil(rate * space)))


def select(g: Graph, method: str, space: int, **kw) -> Run:
    """A method by name."""
    if method.endswith("_greedy") and method[0].isdigit():
        return r_greedy(g, space, int(method.split("_")[0]), **kw)
    if method == "index_as_view":
        return r_greedy(g, space, 1, **kw)
    if method == "bundle_greedy":
        widest = max((len(x) for x in g.own.values()), default=0)
        sets = sum(2 ** len(x) for x in g.own.values())
        if sets > 1_000_000:
            raise ValueError(f"{sets} sets of a view with its indexes; the method is for small graphs")
        return r_greedy(g, space, widest + 1, **kw)
    if method == "view_greedy":
        return r_greedy(g, space, 1, allowed=set(g.own), **kw)
    if method == "two_step_sweep":
        shares = kw.pop("shares", [k / 10 for k in range(1, 10)])
        return min((two_step(g, space, x, **kw) for x in shares), key=lambda run: g.tau(run.now))
    if method in ("inner_greedy", "two_step", "exhaustive"):
        return {"inner_greedy": inner_greedy, "two_step": two_step, "exhaustive": exhaustive}[method](g, space, **kw)
    if method == "all_structures":
        run = Run(g)
        run.add(tuple(range(len(g.keys))), g.tau(g.default) - g.tau(g.best(range(len(g.keys)))))
        return run
    if method == "nothing":
        return Run(g)
    raise ValueError(f"no such method: {method}")
