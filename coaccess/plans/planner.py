"""Which layout moves the least: rows moved in an epoch, estimated from counts on a sample."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coaccess.operators.access import request_ladder, uses


@dataclass
class Choice:
    """The chosen layout and each layout's estimated bytes for an epoch; never changes results."""

    layout: str
    bytes: dict[str, float]
    hot_keys: int

    def explain(self) -> str:
        return "\n".join([f"layout: {self.layout}; {self.hot_keys} hot keys broadcast", *[f"  {k}: {v:,.0f} bytes" for k, v in sorted(self.bytes.items(), key=lambda x: x[1])]])


def plan_access(cells: DataFrame, plan: DataFrame, index_map: DataFrame | None, executors: int, model_bytes: int, sample_fraction: float = 1.0, broadcast_limit: int = 256 << 20, entry_bytes: int = 16) -> Choice:
    """Compare moving values to batches, moving partial dots to examples, and shipping the whole model."""
    ladder = request_ladder(uses(cells, plan, index_map)).first()
    scale = 1 / sample_fraction
    found = {"by_batch": 2 * float(ladder["directory"] or 0) * entry_bytes * scale, "by_key": 2 * float(ladder["composite"] or 0) * entry_bytes * scale}
    if model_bytes <= broadcast_limit:
        found["broadcast"] = float(model_bytes * executors)
    hot = index_map.select("key").distinct().count() if index_map is not None else 0
    return Choice(min(found, key=found.get), found, hot)


def fits_broadcast(df: DataFrame, limit_rows: int) -> bool:
    """Whether ``df`` has at most ``limit_rows`` rows, found without counting further."""
    return df.limit(limit_rows + 1).agg(F.count(F.lit(1))).first()[0] <= limit_rows
