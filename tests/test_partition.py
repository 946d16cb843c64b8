import random
from itertools import combinations

import pytest

from coaccess.operators import partition, stats
from tests.fixtures import EXAMPLES, MODEL, PATTERNS, frames, map_of


def groups_of(found):
    return sorted(g for g in found.values() if len(g) > 1)


@pytest.mark.parametrize(
    "rho, singleton, pages, single, greedy, groups, gains, optimum",
    [
        (0.5, 54, 75, 78, 51.5, [[2, 3]], [2.5], 51.5), (1, 72, 90, 84, 65, [[1, 5], [2, 3]], [6, 1], 65), (1.5, 90, 105, 90, 77.5, [[1, 5], [2, 3]], [9.5, 3], 77.5),
        (2, 108, 120, 96, 90, [[1, 5], [2, 3]], [13, 5], 90), (3, 144, 150, 108, 111, [[1, 5], [2, 3, 6]], [20, 9, 4], 108), (10, 396, 360, 192, 192, [[1, 2, 3, 4, 5, 6]], [69, 37, 32, 34, 32], 192),
    ],
)
def test_worked_example_costs_and_merges(rho, singleton, pages, single, greedy, groups, gains, optimum):
    ids = list(MODEL)
    cost = lambda g: partition.cost_of(g, PATTERNS, rho)
    assert cost([[i] for i in ids]) == singleton and cost([[1, 2], [3, 4], [5, 6]]) == pages and cost([ids]) == single
    found, log = partition.merge_patterns(PATTERNS, rho)
    assert groups_of(found) == groups and sorted((x[3] for x in log), reverse=True) == sorted(gains, reverse=True)
    assert cost(list(found.values())) == greedy == singleton - sum(x[3] for x in log)
    assert partition.optimal_small(PATTERNS, rho)[0] == optimum <= greedy
    assert cost(partition.hill_climb_small(PATTERNS, rho)) == greedy


def test_rounds_local_and_components_agree(spark):
    cells, *_ = frames(spark)
    for rho in (1.5, 3.0, 10.0):
        local, log = partition.greedy_local(cells, rho)
        rounds, log2 = partition.greedy_rounds(cells, rho)
        want = sorted(map(tuple, local.collect()))
        assert log == log2 and sorted(map(tuple, rounds.collect())) == want == sorted(map(tuple, partition.greedy_by_component(cells, rho).collect()))
        assert partition.check_map(local).count() == 0


def test_affinity_and_gain_equal_recomputed_cost(spark):
    cells, *_ = frames(spark)
    found = {(r["p_i"], r["p_j"]): r["n"] for r in partition.affinity(cells).collect()}
    assert found[2, 3] == 7 and found[1, 5] == 4 and found[2, 6] == 4
    assert all(n <= min(found[i, i], found[j, j]) for (i, j), n in found.items())
    sizes = partition.group_sizes(partition.affinity(cells), None)
    gains = {(r["p_i"], r["p_j"]): r["gain"] for r in partition.merge_gains(partition.affinity(cells), sizes, 2.0).collect()}
    base = partition.cost_of([[i] for i in MODEL], PATTERNS, 2.0)
    for i, j in combinations(MODEL, 2):
        if (i, j) in gains:
            merged = [[k] for k in MODEL if k not in (i, j)] + [[i, j]]
            assert gains[i, j] == base - partition.cost_of(merged, PATTERNS, 2.0)
    assert partition.total_cost(cells, map_of(spark, [[1, 5], [2, 3]]), 2.0).first()["cost"] == 90


def test_degenerate_inputs(spark):
    assert partition.merge_patterns([], 10) == ({}, [])
    assert groups_of(partition.merge_patterns([([1, 2], 5)], 0.001)[0]) == [[1, 2]]  # equal occurrence always merges
    assert groups_of(partition.merge_patterns([([1], 5), ([2], 5)], 1e9)[0]) == []  # never together: never merged
    assert [x[1:3] for x in partition.merge_patterns([([1, 2], 1), ([3, 4], 1)], 10)[1]] == [(1, 2), (3, 4)]  # ties: smaller ids
    empty = spark.createDataFrame([], "ex_id long, idx long, val double")
    assert partition.greedy_local(empty, 10)[0].count() == 0
    assert partition.build_index_map(empty, 0)[0].count() == 0
    with pytest.raises(ValueError, match="k"):
        partition.build_index_map(empty, -1)


def test_greedy_never_costs_more_than_singletons():
    rng = random.Random(4)
    for _ in range(20):
        found = sorted((sorted(rng.sample(range(7), rng.randint(1, 4))), rng.randint(1, 5)) for _ in range(12))
        ids = sorted({i for p, _ in found for i in p})
        groups, log = partition.merge_patterns(found, 3.0)
        cost = partition.cost_of(list(groups.values()), found, 3.0)
        assert cost <= partition.cost_of([[i] for i in ids], found, 3.0) and all(x[3] > 0 for x in log)
        assert cost >= partition.optimal_small(found, 3.0)[0] - 1e-9


def test_statistics(spark):
    cells, labels, *_ = frames(spark)
    exact = {r["idx"]: r["n"] for r in stats.index_frequency(cells).collect()}
    assert exact == {i: sum(i in f for _, _, f, _ in EXAMPLES) for i in MODEL}
    assert {r["idx"]: r["n"] for r in stats.top_k_sketch(cells, 6).collect()} == exact
    assert [r["idx"] for r in stats.top_k_exact(cells, 2).collect()] == [2, 3]
    half = cells.where("ex_id <= 6"), cells.where("ex_id > 6")
    merged = stats.cms_merge(*[stats.cms_build(h, width=8) for h in half])
    got = {r["idx"]: r["n"] for r in stats.cms_estimate(merged, cells, width=8).collect()}
    assert all(got[i] >= exact[i] for i in exact)
    assert stats.reservoir_sample(labels, 5).count() == 5 and stats.reservoir_sample(labels, 50).count() == 12
    assert stats.reservoir_sample_streaming(labels.repartition(3), 5).distinct().count() == 5
    assert stats.sample_fraction(labels, 0.1).count() == 2
    with pytest.raises(ValueError, match="fraction"):
        stats.sample_fraction(labels, 0)
    assert stats.prune(cells, stats.top_k_exact(cells, 2)).select("idx").distinct().count() == 2
