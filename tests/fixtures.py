"""The worked example: twelve examples in three partitions over six indices (see FIXTURES.md)."""

EXAMPLES = [
    (1, 1, {1: 1, 2: 1, 3: 1}, 1), (2, 1, {2: 1, 3: 4, 6: 2}, -1), (3, 1, {2: 1, 3: 1, 5: 1}, 1), (4, 1, {1: 1, 4: 1}, -1),
    (5, 2, {1: 1, 2: 1, 5: 1, 6: 1}, 1), (6, 2, {1: 1, 2: 1, 3: 1, 5: 1}, -1), (7, 2, {1: 1, 4: 1, 5: 1}, 1), (8, 2, {1: 1, 5: 1, 6: 1}, -1),
    (9, 3, {2: 1, 3: 1, 6: 1}, 1), (10, 3, {2: 1, 3: 1, 6: 1}, -1), (11, 3, {2: 1, 3: 1, 4: 1}, 1), (12, 3, {4: 1, 6: 1}, -1),
]
MODEL = {1: 1.9, 2: 1.2, 3: 1.0, 4: 0.5, 5: 0.7, 6: -0.5}
PATTERNS = sorted((sorted(f), 1) for _, _, f, _ in EXAMPLES)


def frames(spark):
    """cells, labels, model, and the plan in which each partition is one batch of one wave."""
    cells = spark.createDataFrame([(e, i, float(v)) for e, _, f, _ in EXAMPLES for i, v in f.items()], "ex_id long, idx long, val double")
    labels = spark.createDataFrame([(e, float(y)) for e, _, _, y in EXAMPLES], "ex_id long, label double")
    model = spark.createDataFrame([(i, w) for i, w in MODEL.items()], "idx long, w double")
    plan = spark.createDataFrame([(e, e - 1, p - 1, p - 1, 0) for e, p, _, _ in EXAMPLES], "ex_id long, rn long, batch long, worker int, wave long")
    return cells, labels, model, plan


def map_of(spark, groups):
    return spark.createDataFrame([(i, min(g)) for g in groups if len(g) > 1 for i in g], "idx long, key long")
