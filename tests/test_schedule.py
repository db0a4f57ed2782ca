"""Cost, grouping and policies on small inputs, against exhaustive search."""

import random

from lockgraph.plans import schedule as S


def test_round_cost_bounds_and_optimum():
    rng = random.Random(0)
    blocks = [S.BlockCost(i, rng.randrange(1, 9), rng.randrange(1, 9), rng.randrange(1, 4)) for i in range(5)]
    cost, order = S.optimal_order(blocks, 8)
    assert max(sum(b.io for b in blocks), sum(b.cpu for b in blocks)) <= cost <= S.round_cost(blocks)
    assert S.feasible(order, 8) and S.optimal_order(blocks, 0) is None and S.round_cost([]) == 0


def test_group_takes_what_shares_most():
    weights = {(0, 1): 1, (0, 2): 5, (2, 3): 4, (1, 3): 9}
    sizes = dict.fromkeys(range(4), 1.0)
    assert S.grow_group(weights, set(sizes), sizes, 2, 0) == [0, 2]
    assert S.grow_group(weights, set(sizes), sizes, 3, 0) == [0, 2, 3]
    for policy in ("shared", "rand", "static"):
        groups = S.make_groups(weights, sizes, 2, policy)
        assert sorted(b for g in groups for b in g) == [0, 1, 2, 3]
    assert len(S.make_groups(weights, sizes, 2, "static")) == 4


def test_policies_run_every_block_once_and_overlap():
    blocks = [S.BlockCost(i, 2.0, 3.0, 1.0) for i in range(8)]
    weights = {(i, i + 1): 1 for i in range(7)}
    for policy in ("cpu", "io"):
        done = S.simulate(blocks, weights, 4, 2, policy)
        assert sorted(b for g in done.groups for b in g) == list(range(8))
        assert done.makespan < sum(b.io + b.cpu for b in blocks)
    assert done.makespan >= sum(b.cpu for b in blocks)


def test_prefetch_sweep_follows_from_areas_and_groups():
    chain = [S.BlockCost(i, 2.0, 2.0, 1.0) for i in range(12)]
    weights = {(i, i + 1): 1 for i in range(11)}
    sweep = dict(S.sweep_prefetch(chain, weights, 8))
    # No area, no overlap: each round loads and computes in turn, in groups as large as the budget.
    groups = S.make_groups(weights, dict.fromkeys(range(12), 1.0), 8)
    assert sweep[0.0] == S.quotient_rounds(weights, groups) * 48
    # All of it for the area: blocks run alone, overlapped, for the rounds that twelve in a row take.
    alone = [[i] for i in range(12)]
    assert sweep[1.0] == S.quotient_rounds(weights, alone) * S.round_cost(chain)
    assert S.quotient_rounds(weights, alone) > S.quotient_rounds(weights, groups)
    # Between them groups overlap and are still large; no end was told to be worse.
    assert min(sweep, key=sweep.get) not in (0.0, 1.0)
    # Where blocks share nothing, grouping saves no round and nothing is lost by the largest area.
    apart = dict(S.sweep_prefetch(chain, {}, 8))
    assert apart[1.0] == min(apart.values()) and apart[0.0] == max(apart.values())


def test_area_cost_is_the_round_cost_once_all_fits():
    rng = random.Random(4)
    blocks = {i: S.BlockCost(i, rng.randrange(1, 9), rng.randrange(1, 9), rng.randrange(1, 4)) for i in range(6)}
    alone = [[i] for i in blocks]
    assert S.area_cost(alone, blocks, 4) == S.round_cost(list(blocks.values()))
    assert S.area_cost(alone, blocks, 0) == sum(b.io + b.cpu for b in blocks.values())
    assert S.area_cost([], blocks, 1) == 0


def test_profiler_and_adaptation():
    rng = random.Random(1)
    rows = [[rng.random() * 10, rng.random()] for _ in range(200)]
    bound, memory = [3 * a > 12 for a, _ in rows], [5 * a + 2 for a, _ in rows]
    profiler = S.Profiler().fit(rows[:150], bound[:150], memory[:150])
    kinds, sizes = profiler.predict(rows[150:])
    assert sum(k == b for k, b in zip(kinds, bound[150:])) >= 0.95 * 50
    assert all(abs(s - m) < 1e-6 for s, m in zip(sizes, memory[150:]))
    adaptive = S.AdaptiveScheduler()
    assert adaptive.observe(1.0, 5.0) == "cpu" and adaptive.observe(50.0, 1.0) == "io"


def test_money_and_break_even():
    assert S.money_cost(10, 3600, 0.5) == 5 and S.amortisation(100, 1, 11) == 10
    assert S.amortisation(1, 5, 5) == float("inf") and S.is_scalable(10, 2, 5, 1.0)
