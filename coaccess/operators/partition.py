"""Which model entries share a key: costs, affinities, greedy merging, and the schemes it is compared with.

An index map has rows ``idx, key`` for the members of groups of two or more; every other index is its own key.
A group's key is its smallest member. Gains follow from the access cost t_seek + size * t_unit; only their ratio
rho matters, so t_unit is 1 throughout.
"""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.functions.losses import access_cost, merge_gain
from coaccess.operators.graph import components
from coaccess.operators.stats import prune, reservoir_sample, top_k_exact, top_k_sketch
from coaccess.schemas import INDEX_MAP
from coaccess.session import cut

Log = list[tuple[int, int, int, float]]


def keyed(cells: DataFrame, index_map: DataFrame | None) -> DataFrame:
    """``cells`` with their key; the map has at most K rows and is broadcast."""
    if index_map is None:
        return cells.withColumn("key", F.col("idx"))
    if "idx" not in index_map.columns:
        raise ValueError(f"index_map: expected columns idx, key; found {index_map.columns}")
    return cells.join(F.broadcast(index_map), "idx", "left").withColumn("key", F.coalesce("key", "idx"))


def affinity(cells: DataFrame, index_map: DataFrame | None = None) -> DataFrame:
    """``p_i <= p_j, n``: examples in which both groups occur; the diagonal is a group's frequency."""
    rows = keyed(cells.where("val != 0"), index_map).groupBy("ex_id").agg(F.array_sort(F.collect_set("key")).alias("ks"))
    left = rows.select("ks", F.posexplode("ks").alias("i", "p_i"))
    return left.select("p_i", F.explode(F.slice("ks", F.col("i") + 1, F.size("ks"))).alias("p_j")).groupBy("p_i", "p_j").agg(F.count(F.lit(1)).alias("n"))


def group_sizes(affinities: DataFrame, index_map: DataFrame | None) -> DataFrame:
    own = affinities.where("p_i = p_j").select(F.col("p_i").alias("key"))
    if index_map is None:
        return own.withColumn("size", F.lit(1))
    return own.join(F.broadcast(index_map.groupBy("key").agg(F.count(F.lit(1)).alias("size"))), "key", "left").select("key", F.coalesce("size", F.lit(1)).alias("size"))


def merge_gains(affinities: DataFrame, sizes: DataFrame, rho: float) -> DataFrame:
    """``p_i < p_j, gain`` for every pair that occurs together."""
    node = affinities.where("p_i = p_j").select(F.col("p_i").alias("key"), "n").join(sizes, "key")
    side = lambda x: node.select(F.col("key").alias(f"p_{x}"), F.col("n").alias(f"n_{x}"), F.col("size").alias(f"s_{x}"))
    pairs = affinities.where("p_i < p_j").join(side("i"), "p_i").join(side("j"), "p_j")
    return pairs.select("p_i", "p_j", merge_gain(F.col("n_i"), F.col("n_j"), F.col("n"), F.col("s_i"), F.col("s_j"), F.lit(float(rho))).alias("gain"))


def best_merge(gains: DataFrame) -> DataFrame:
    return gains.orderBy(F.desc("gain"), "p_i", "p_j").limit(1)


def factor_key(side: str, entity="id"):
    """Composite key of a row ('L') or column ('R') factor: all its entries always occur together, so they are one group."""
    return (F.col(entity) if isinstance(entity, str) else entity) * 2 + (0 if side == "L" else 1)


def factor_groups(ids: DataFrame, side: str, rank: int) -> DataFrame:
    """The same as an index map ``idx, key``: entry k of a factor has the index key * rank + k."""
    key = factor_key(side)
    entries = ids.select("id").distinct().select(key.alias("key"), F.explode(F.sequence(F.lit(0), F.lit(rank - 1))).alias("k"))
    return entries.select((F.col("key") * rank + F.col("k")).alias("idx"), (F.col("key") * rank).alias("key"))


def total_cost(cells: DataFrame, index_map: DataFrame | None, rho: float, key=None, sizes: DataFrame | None = None) -> DataFrame:
    """One row ``requests, cost``: frequency of each group times its access cost, over all examples."""
    rows = cells.where("val != 0")
    rows = rows.withColumn("key", key) if key is not None else keyed(rows, index_map)
    used = rows.select("ex_id", "key").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    if sizes is None:
        sizes = rows.select("key", "idx").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("size"))
    return used.join(sizes, "key").agg(F.sum("n").alias("requests"), F.sum(F.col("n") * access_cost(F.col("size"), rho)).alias("cost"))


def greedy_rounds(cells: DataFrame, rho: float, max_rounds: int = 1_000) -> tuple[DataFrame, Log]:
    """Bottom-up merging with all affinities recomputed from the data in each round; one small job a round."""
    spark, log = cells.sparkSession, []
    cells = cut(cells)
    groups: dict[int, list[int]] = {}
    while len(log) < max_rounds:
        index_map = map_frame(spark, groups)
        found = cut(affinity(cells, index_map))
        best = best_merge(merge_gains(found, group_sizes(found, index_map), rho)).first()
        if best is None or best["gain"] <= 0:
            break
        i, j = best["p_i"], best["p_j"]
        groups[i] = sorted(groups.pop(i, [i]) + groups.pop(j, [j]))
        log.append((len(log) + 1, i, j, float(best["gain"])))
    return map_frame(spark, groups), log


def map_frame(spark: SparkSession, groups: dict[int, list[int]]) -> DataFrame:
    return spark.createDataFrame([(m, min(g)) for g in groups.values() if len(g) > 1 for m in g], INDEX_MAP)


def patterns(cells: DataFrame) -> DataFrame:
    """``pattern, m``: distinct sets of kept indices and how many examples have each; what the local search needs."""
    sets = cells.where("val != 0").groupBy("ex_id").agg(F.array_sort(F.collect_set("idx")).alias("pattern"))
    return sets.groupBy("pattern").agg(F.count(F.lit(1)).alias("m"))


def merge_patterns(found: list[tuple[list[int], int]], rho: float, max_rounds: int = 1_000_000) -> tuple[dict[int, list[int]], Log]:
    """The same merges from occurrence sets: after a merge only the merged group's row is counted again."""
    ids = sorted({i for p, _ in found for i in p})
    at = {i: k for k, i in enumerate(ids)}
    occurs = np.zeros((len(found), len(ids)), bool)
    weight = np.array([m for _, m in found], float)
    for row, (p, _) in enumerate(found):
        occurs[row, [at[i] for i in p]] = True
    both = np.zeros((len(ids), len(ids)))
    for first in range(0, len(found), 8192):  # in blocks: only the bits of all patterns are held at once
        block = occurs[first : first + 8192].astype(float)
        both += (block * weight[first : first + 8192, None]).T @ block
    size, alive = np.ones(len(ids)), np.ones(len(ids), bool)
    groups, log = {i: [i] for i in ids}, []
    upper = np.triu(np.ones(both.shape, bool), 1)
    while len(log) < max_rounds and len(ids) > 1:
        n = np.diag(both)
        gain = merge_gain(n[:, None], n[None, :], both, size[:, None], size[None, :], rho)
        gain = np.where(upper & (both > 0) & alive[:, None] & alive[None, :], gain, -np.inf)
        k = int(np.argmax(gain))  # the first of equal gains is the pair of smallest ids
        i, j = divmod(k, len(ids))
        if gain[i, j] <= 0:
            break
        log.append((len(log) + 1, ids[i], ids[j], float(gain[i, j])))
        groups[ids[i]] = sorted(groups[ids[i]] + groups.pop(ids[j]))
        occurs[:, i] |= occurs[:, j]
        size[i] += size[j]
        alive[j] = False
        both[i, :] = both[:, i] = (occurs[:, i] * weight) @ occurs
    return groups, log


def greedy_local(cells: DataFrame, rho: float, max_rounds: int = 1_000_000, max_patterns: int = 200_000) -> tuple[DataFrame, Log]:
    """Greedy map of a pruned sample. The driver gets its distinct patterns, ``max_patterns`` at most; more is an error."""
    rows = [(r["pattern"], r["m"]) for r in patterns(cells).limit(max_patterns + 1).collect()]
    if len(rows) > max_patterns:
        raise ValueError(f"cells: more than {max_patterns} distinct patterns; take a smaller sample or K, or greedy_rounds")
    groups, log = merge_patterns(sorted(rows), rho, max_rounds)
    return map_frame(cells.sparkSession, groups), log


def greedy_by_component(cells: DataFrame, rho: float) -> DataFrame:
    """The same map, component by component of the co-occurrence graph, in parallel tasks."""
    import pandas as pd

    pairs = affinity(cells).where("p_i < p_j").select(F.col("p_i").alias("a"), F.col("p_j").alias("b"))
    reach = components(pairs, cells.select(F.col("idx").alias("id")))
    rows = patterns(cells).withColumn("id", F.col("pattern")[0]).join(reach, "id").select("component", "pattern", "m")

    def solve(group: pd.DataFrame) -> pd.DataFrame:
        groups, _ = merge_patterns(sorted((list(map(int, p)), int(m)) for p, m in zip(group["pattern"], group["m"], strict=True)), rho)
        return pd.DataFrame([(m, min(g)) for g in groups.values() if len(g) > 1 for m in g], columns=["idx", "key"])

    return rows.groupBy("component").applyInPandas(solve, INDEX_MAP)


def cost_of(groups: list[list[int]], found: list[tuple[list[int], int]], rho: float) -> float:
    """Total cost of a partitioning on patterns."""
    return sum(m * access_cost(len(g), rho) for g in groups for p, m in found if set(g) & set(p))


def hill_climb_small(found: list[tuple[list[int], int]], rho: float) -> list[list[int]]:
    """Baseline with the cost of every possible column group computed ahead (2^d of them, so d <= 16)."""
    ids = sorted({i for p, _ in found for i in p})
    if len(ids) > 16:
        raise ValueError(f"cells: at most 16 indices for precomputed group costs, not {len(ids)}")
    masks = [(sum(1 << ids.index(i) for i in p), m) for p, m in found]
    cost = np.zeros(1 << len(ids))
    for g in range(1, 1 << len(ids)):
        cost[g] = sum(m for p, m in masks if p & g) * access_cost(g.bit_count(), rho)
    groups = [1 << k for k in range(len(ids))]
    while True:
        gains = [(cost[a] + cost[b] - cost[a | b], -i, -j) for (i, a), (j, b) in combinations(enumerate(groups), 2)]
        if not gains or max(gains)[0] <= 0:
            return sorted([ids[k] for k in range(len(ids)) if g >> k & 1] for g in groups)
        _, i, j = max(gains)
        groups[-i] |= groups[-j]
        del groups[-j]


def optimal_small(found: list[tuple[list[int], int]], rho: float) -> tuple[float, list[list[int]]]:
    """Least cost over all set partitions (d <= 9)."""
    ids = sorted({i for p, _ in found for i in p})
    if len(ids) > 9:
        raise ValueError(f"cells: at most 9 indices for an exhaustive search, not {len(ids)}")

    def splits(rest: list[int]):
        if not rest:
            yield []
            return
        head, *tail = rest
        for groups in splits(tail):
            yield [[head], *groups]
            for k in range(len(groups)):
                yield [*groups[:k], [head, *groups[k]], *groups[k + 1 :]]

    return min(((cost_of(g, found, rho), sorted(map(sorted, g))) for g in splits(ids)), default=(0.0, []))


def singleton_map(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], INDEX_MAP)


def range_key(width: int):
    """Pages of ``width`` neighbouring indices."""
    return F.floor(F.col("idx") / F.lit(width)).cast("long")


def hash_key(n_keys: int):
    return F.pmod(F.xxhash64("idx"), F.lit(n_keys))


def single_key():
    return F.lit(0).cast("long")


def check_map(index_map: DataFrame) -> DataFrame:
    """Rows that break the rules of a map (an index twice, a key that is not its group's least member); empty if valid."""
    twice = index_map.groupBy("idx").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("idx", F.lit("index in two groups").alias("what"))
    least = index_map.groupBy("key").agg(F.min("idx").alias("idx"), F.count(F.lit(1)).alias("c")).where("idx != key or c < 2")
    return twice.unionByName(least.select("idx", F.lit("key is not the least of two or more").alias("what")))


def build_index_map(
    cells: DataFrame, k: int = 100, fraction: float = 0.01, rho: float = 10.0, method: str = "sketch", seed: int = 42, least: int = 1_000, most: int = 100_000
) -> tuple[DataFrame, Log]:
    """Sample, keep the sample's ``k`` most frequent indices, merge greedily.

    The sample is ``fraction`` of the examples, but ``least`` at least and ``most`` at most: the search's cost depends on the
    number of examples drawn, which therefore has an absolute bound.
    """
    if k < 0:
        raise ValueError(f"k: zero or more, not {k}")
    if not 0 < fraction <= 1:
        raise ValueError(f"fraction: in (0, 1], not {fraction}")
    if k == 0:
        return singleton_map(cells.sparkSession), []
    ids = cells.select("ex_id").distinct()
    n = ids.count()
    size = min(max(math.ceil(fraction * n), least), most)
    sample = cells if size >= n else cut(cells.join(reservoir_sample(ids, size, seed), "ex_id", "left_semi"))
    top = {"exact": top_k_exact, "sketch": lambda c, n: top_k_sketch(c, n, max(10_000, 10 * n))}.get(method)
    if top is None:
        raise ValueError(f"method: 'sketch' or 'exact', not {method!r}")
    return greedy_local(prune(sample, top(sample, k)), rho)
