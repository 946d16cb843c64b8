"""Losses and gradient coefficients of the tasks, as columns and as DuckDB text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

TASKS = ("svm", "lr", "ls")


def loss(task: str, dot: Column, y: Column) -> Column:
    if task == "svm":
        return F.greatest(F.lit(0.0), 1.0 - y * dot)
    if task == "lr":  # ln(1 + exp(-m)) without overflow
        m = y * dot
        return F.greatest(F.lit(0.0), -m) + F.log1p(F.exp(-F.abs(m)))
    if task == "ls":
        return 0.5 * (dot - y) * (dot - y)
    raise ValueError(f"task: one of {TASKS}, not {task!r}")


def coefficient(task: str, dot: Column, y: Column) -> Column:
    """What multiplies the features in the gradient of one example."""
    if task == "svm":
        return F.when(y * dot < 1.0, -y).otherwise(F.lit(0.0))
    if task == "lr":
        m = y * dot
        return -y * F.when(m > 0, F.exp(-m) / (1.0 + F.exp(-m))).otherwise(1.0 / (1.0 + F.exp(m)))
    if task == "ls":
        return dot - y
    raise ValueError(f"task: one of {TASKS}, not {task!r}")


def duck_loss(task: str, dot: str = "dot", y: str = "label") -> str:
    return {"svm": f"greatest(0.0, 1.0 - {y}*{dot})", "lr": f"ln(1 + exp(-{y}*{dot}))", "ls": f"0.5*({dot}-{y})*({dot}-{y})"}[task]


def duck_coefficient(task: str, dot: str = "dot", y: str = "label") -> str:
    return {"svm": f"CASE WHEN {y}*{dot} < 1.0 THEN -{y} ELSE 0.0 END", "lr": f"(-{y}/(1+exp({y}*{dot})))", "ls": f"({dot}-{y})"}[task]


def step_size(kind: str = "constant", alpha: float = 1 / 1024, c: float = 1.0, beta: float = 0.5) -> Callable[[int], float]:
    """Step number -> step length: constant, alpha/(1 + c k), or alpha * beta^k."""
    rules = {"constant": lambda k: alpha, "inverse": lambda k: alpha / (1 + c * k), "geometric": lambda k: alpha * beta**k}
    if kind not in rules:
        raise ValueError(f"kind: one of {sorted(rules)}, not {kind!r}")
    return rules[kind]


def access_cost(size: Column | float, t_seek: float, t_unit: float = 1.0):
    """Time to fetch one key with ``size`` members."""
    return t_seek + size * t_unit


def merge_gain(n_i, n_j, both, s_i, s_j, t_seek: float, t_unit: float = 1.0):
    """Cost saved by putting two groups under one key: seeks saved minus payload dragged along."""
    return both * t_seek - t_unit * ((n_i - both) * s_j + (n_j - both) * s_i)
