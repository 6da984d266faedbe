"""Properties that hold for every graph or selection; each check returns rows that break it, or a boolean."""

from __future__ import annotations

from . import kernel, lattice, objective
from .bounds import r_greedy_finite

computability_is_monotone = lattice.monotone_violations
is_closed = objective.is_closed


def closed(g: kernel.Graph, chosen: list[int]) -> bool:
    return all(g.is_view[s] or int(g.view[s]) in chosen for s in chosen)


def benefits_shrink(g: kernel.Graph, small: list[int], large: list[int], rows: list[int]) -> bool:
    """What a closed set adds never grows as the selection does."""
    gain = lambda m: g.tau(g.best(m)) - g.tau(g.best([*m, *rows]))
    return gain(large) <= gain(small)


def subadditive_within_view(g: kernel.Graph, view: int) -> bool:
    """A view's indexes together earn no more than the sum of what each earns beside the view."""
    base = g.best([view])
    together = g.tau(base) - g.tau(g.best([view, *g.own[view]]))
    return together <= int(g.gain(base, g.own[view]).sum()) if g.own[view] else True


def stage_gain(g: kernel.Graph, run: kernel.Run, r: int, best: int, k: int) -> bool:
    """Each stage of r-greedy (unit spaces) earns for each structure at least the share that the proof asks for of what
    the optimum of k structures still has ahead."""
    have = 0
    share = (r - 1) / r * (k / (k - 1)) if k > 1 else 1.0
    for x in run.log:
        if x["benefit"] / x["space"] < share * (best - have) / k - 1e-6:
            return False
        have += x["benefit"]
    return True


def guaranteed(r: int, k: int) -> float:
    return r_greedy_finite(r, k)
