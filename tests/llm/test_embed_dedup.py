import numpy as np
import pytest

from coaccess.llm.embed_dedup import near_duplicates
from coaccess.llm.components import components


def brute(rows, threshold=0.95):
    def cosine(a, b):
        return float(np.dot(a, b) / (np.linalg.norm(a) * np.linalg.norm(b)))

    good = {i: np.array(v, float) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    root = {i: i for i, _ in rows}
    links = dict.fromkeys(root, 0)

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in good:
        for j in good:
            if i != j and len(good[i]) == len(good[j]) and cosine(good[i], good[j]) >= threshold:
                links[i] += 1
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: (links[i], find(i), find(i) == i) for i in root}


def collect(spark, rows, **options):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    out, recall = near_duplicates(df, **options)
    return {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in out.collect()}, recall


def test_equals_brute_force_with_dense_group_and_odd_vectors(spark):
    rng = np.random.default_rng(1)
    rows = [v for v in rng.standard_normal((150, 16))]
    base = rng.standard_normal(16)
    rows += [base + 0.03 * rng.standard_normal(16) for _ in range(40)]  # saturates lists of ten
    rows += [rows[3] + 0.05 * rng.standard_normal(16) for _ in range(3)]
    rows += [rows[5]] * 4
    listed = [(i, [float(np.float32(x)) for x in v]) for i, v in enumerate(rows)]
    n = len(listed)
    listed += [(n, None), (n + 1, [0.0] * 16), (n + 2, [float("nan")] + [1.0] * 15), (n + 3, [float("inf")] * 16), (n + 4, [None] + [1.0] * 15), (n + 5, [1.0] * 3), (n + 6, [])]
    got, recall = collect(spark, listed)
    assert got == brute(listed) and recall[-1] == 1.0


def test_tight_groups_inside_a_group_are_joined_beyond_full_lists(spark):
    rng = np.random.default_rng(5)
    base, off = rng.standard_normal(16), np.linalg.qr(rng.standard_normal((16, 3)))[0].T
    rows = list(rng.standard_normal((700, 16)))
    # three groups of 60 distinct vectors, within a hair of each other, whose centres are linked
    rows += [base + 0.13 * np.linalg.norm(base) * o + 0.002 * rng.standard_normal(16) for o in off for _ in range(60)]
    listed = [(i, [float(np.float32(x)) for x in v]) for i, v in enumerate(rows)]
    want = brute(listed)
    assert want[700][0] == 179
    got, recall = collect(spark, listed, queries=2)
    assert got == want and recall[-1] == 1.0


def test_empty_table(spark):
    assert collect(spark, [])[0] == {}


def test_components_of_paths_stars_and_loops(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 9)] + [(7, 7), (300, 200), (200, 300)]
    got = {r["id"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(41)} | {100 + i: 100 for i in range(9)} | {200: 200, 300: 200}
