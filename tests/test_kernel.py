"""Selectors on given graphs: the worked instances, the bounds and the theorem's properties."""

import pytest

from slicecube import bounds, fixtures, invariants, kernel


def earned(g, run):
    return g.tau(g.default) - g.tau(run.now)


def priority(g):
    return {k: -int(k.lstrip("VI").split(",")[0]) for k in g.keys}


@pytest.mark.parametrize(("tied", "expected"), [(True, (82, 194, 226, 250)), (False, (82, 195, 226, 250))])
def test_seven_unit_instance(tied, expected):
    g = fixtures.loaded(fixtures.seven_unit_rows(tied))
    assert tuple(earned(g, kernel.r_greedy(g, 7, r, priority=priority(g))) for r in (1, 2, 3, 4)) == expected
    inner = kernel.inner_greedy(g, 7, priority=priority(g))
    assert (earned(g, inner), inner.used) == (330, 9)
    assert [earned(g, kernel.exhaustive(g, s)) for s in (7, 9)] == [300, 400]


def test_single_steps_on_the_small_part():
    g = fixtures.loaded(fixtures.small_unit_rows())
    run = kernel.r_greedy(g, 7, 1)
    assert earned(g, run) == 46
    assert [x["keys"][0] for x in run.log] == ["V5", "I5,1", "I5,2", "I5,3", "I5,4", "V3", "V4"]


def test_hidden_index_is_missed_by_single_steps():
    g = fixtures.loaded(fixtures.hidden_index_rows(1000, 10))
    assert earned(g, kernel.r_greedy(g, 10, 1)) == 10
    assert earned(g, kernel.r_greedy(g, 10, 2)) == earned(g, kernel.exhaustive(g, 10)) == 1008


@pytest.mark.parametrize("r", [2, 3])
def test_tight_instance_meets_the_finite_bound(r):
    k = 20
    g = fixtures.loaded(fixtures.tight_rows(r, k))
    hidden = g.keys.index("H")
    best = g.tau(g.default) - g.tau(g.best([hidden, *g.own[hidden]]))
    ratio = earned(g, kernel.r_greedy(g, k, r)) / best
    assert bounds.r_greedy_finite(r, k) <= ratio <= bounds.r_greedy_finite(r, k) + 1e-4


@pytest.mark.parametrize("seed", range(25))
def test_guarantees_on_random_graphs(seed):
    g = fixtures.loaded(fixtures.random_rows(seed, unit=True))
    for space in (2, 4):
        for r in (1, 2, 3):
            run = kernel.r_greedy(g, space, r)
            best = earned(g, kernel.exhaustive(g, max(space, run.used)))
            assert invariants.closed(g, run.chosen)
            assert run.used <= space + r - 1
            assert earned(g, run) >= bounds.r_greedy(r) * best - 1e-6
            assert earned(g, run) <= best <= kernel.upper_bound(g, max(space, run.used))
        run = kernel.inner_greedy(g, space)
        assert run.used <= 2 * space
        assert earned(g, run) >= bounds.inner() * earned(g, kernel.exhaustive(g, max(space, run.used))) - 1e-6


@pytest.mark.parametrize("seed", range(10))
def test_metamorphic(seed):
    g = fixtures.loaded(fixtures.random_rows(seed, unit=False))
    total = int(g.space.sum())
    values = [earned(g, kernel.exhaustive(g, s)) for s in range(1, total + 1, 2)]
    assert values == sorted(values)
    assert [x["keys"] for x in kernel.r_greedy(g, total // 2, 2, lazy=True).log] == [x["keys"] for x in kernel.r_greedy(g, total // 2, 2, lazy=False).log]
    large = kernel.Graph(g.keys, g.view, g.is_view, g.space * 7, g.cost, g.default, g.freq)
    assert [x["keys"] for x in kernel.r_greedy(large, 7 * (total // 2), 2).log] == [x["keys"] for x in kernel.r_greedy(g, total // 2, 2).log]
    assert kernel.r_greedy(g, total // 2, 1, budget="strict").used <= total // 2
    for v in g.own:
        assert invariants.subadditive_within_view(g, v)
        assert invariants.benefits_shrink(g, [], list(g.own)[:1], [v])


def test_curve_values():
    assert [round(bounds.r_greedy(r), 2) for r in (1, 2, 3, 4)] == [0.0, 0.39, 0.49, 0.53]
    assert round(bounds.inner(), 3) == 0.467
    assert bounds.view_only() == 0.63


def test_two_step_is_the_sweeps_worst_case():
    g = fixtures.loaded(fixtures.seven_unit_rows())
    sweep = kernel.select(g, "two_step_sweep", 7)
    assert g.tau(sweep.now) <= g.tau(kernel.two_step(g, 7, 0.5).now)
    with pytest.raises(ValueError, match="no such method"):
        kernel.select(g, "guess", 7)


@pytest.mark.parametrize("method", ["1_greedy", "2_greedy", "inner_greedy", "two_step", "view_greedy", "exhaustive"])
def test_weighted_costs_past_64_bits(method):
    """Frequencies a power of two larger change no choice, and every weighted cost by exactly that factor."""
    for seed in range(10):
        structures, queries, edges = fixtures.random_rows(seed)
        small, large = (kernel.load(structures, [(q, cost, f * times) for q, cost, f in queries], edges) for times in (1, 2**60))
        a, b = kernel.select(small, method, 4), kernel.select(large, method, 4)
        assert large.tau(large.default) > 2**64
        assert a.chosen == b.chosen
        assert large.tau(b.now) == 2**60 * small.tau(a.now)
        assert [x["benefit"] for x in b.log] == [2**60 * x["benefit"] for x in a.log]
        assert kernel.upper_bound(large, 4) >= earned(large, b)
