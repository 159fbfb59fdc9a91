"""Synthetic baskets: weighted maximal patterns, correlated, corrupted, packed into transactions of Poisson length.

Everything is a function of hashed seeds, so any row can be made again by any task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: The two published parameter sets.
SHORT = {"n_items": 1000, "avg_len": 5, "avg_pattern": 5, "n_patterns": 5, "correlation": 0.1, "corruption": 0.1}
LONG = {"n_items": 10000, "avg_len": 10, "avg_pattern": 5, "n_patterns": 20, "correlation": 0.1, "corruption": 0.1}


def patterns(n_items: int, avg_pattern: float, n_patterns: int, correlation: float, corruption: float, seed: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Patterns, their weights (exponential, summing to one) and corruption levels (normal around the mean)."""
    rng = np.random.default_rng(seed)
    out: list[np.ndarray] = []
    for _ in range(n_patterns):
        size = max(1, rng.poisson(avg_pattern))
        shared = np.zeros(0, dtype=int)
        if out:
            part = min(1.0, rng.exponential(correlation))
            shared = rng.choice(out[-1], size=min(len(out[-1]), int(round(part * size))), replace=False)
        fresh = rng.choice(n_items, size=size, replace=False)
        out.append(np.unique(np.r_[shared, fresh])[: max(size, len(shared))])
    weight = rng.exponential(1.0, n_patterns)
    return out, weight / weight.sum(), np.clip(rng.normal(corruption, 0.1, n_patterns), 0, 1)


def synth_baskets(spark: SparkSession, n: int, n_items: int = 1000, avg_len: float = 5, avg_pattern: float = 5, n_patterns: int = 5, correlation: float = 0.1, corruption: float = 0.1, seed: int = 7) -> DataFrame:
    """tid, items: n transactions."""
    made = patterns(n_items, avg_pattern, n_patterns, correlation, corruption, seed)

    def run(batches):
        sets, weight, level = made
        for batch in batches:
            rows = []
            for tid in batch.column(0).to_pylist():
                rng = np.random.default_rng([seed, tid])
                size, items = max(1, rng.poisson(avg_len)), set()
                while len(items) < size:
                    p = rng.choice(len(sets), p=weight)
                    kept = list(sets[p])
                    while kept and rng.random() < level[p]:
                        kept.pop(rng.integers(len(kept)))
                    if len(items) + len(kept) > size and items and rng.random() < 0.5:
                        break
                    items.update(kept or [int(rng.integers(n_items))])
                rows.append(sorted(f"i{x:05d}" for x in items))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.string()))], names=["tid", "items"])

    return spark.range(n).withColumnRenamed("id", "tid").mapInArrow(run, "tid bigint, items array<string>")
