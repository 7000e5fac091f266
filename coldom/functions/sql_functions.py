"""SQL functions of the engine, inlined by Catalyst, and Arrow functions for what users bring along."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

DEFINITIONS = {
    "norm_term": ("s STRING", "STRING", "upper(trim(s))"),
    "jaccard_sets": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "CASE WHEN size(array_union(a, b)) = 0 THEN 0D ELSE size(array_intersect(a, b)) / size(array_union(a, b)) END"),
    "drops": ("v ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "transform(v, (x, i) -> CASE WHEN i + 1 < size(v) THEN round(x - v[i + 1], 9) ELSE CAST(NULL AS DOUBLE) END)"),
    "steepest_drop": ("v ARRAY<DOUBLE>", "INT", "CAST(array_position(transform(v, (x, i) -> round(x - coalesce(get(v, i + 1), 0D), 9)), array_max(transform(v, (x, i) -> round(x - coalesce(get(v, i + 1), 0D), 9)))) AS INT)"),
    "block_numbers": (
        "v ARRAY<DOUBLE>", "ARRAY<INT>",
        "transform(v, (x, i) -> 1 + size(filter(sequence(0, size(v) - 1), j -> j < i AND v[j] > v[j + 1] AND round(v[j] - v[j + 1], 9) >= coalesce(array_max(transform(filter(sequence(0, size(v) - 1), k -> k > j AND k + 1 < size(v)), k -> round(v[k] - v[k + 1], 9))), 0D))))",
    ),
}


def register(spark: SparkSession) -> list[str]:
    """Create the functions for this session; SQL users call them by name."""
    for name, (parameters, result, body) in DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")
    return list(DEFINITIONS)


def user_similarity(f: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> Callable[[Column, Column, Column, Column], Column]:
    """A similarity over (inter, na, nb, n) for ``similarity.score``, run in Arrow batches."""

    @F.pandas_udf("double")
    def run(inter: pd.Series, na: pd.Series, nb: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series(f(inter.to_numpy(), na.to_numpy(), nb.to_numpy(), n.to_numpy()))

    return lambda i, a, b, n: run(i, a, b, F.coalesce(n, F.lit(0.0)))


def literal_blocks(values: list[float]) -> list[int]:
    """Block numbers by cutting at the steepest remaining drop again and again: the definition, for tests."""
    out, start, number = [], 0, 1
    while start < len(values):
        drops = [round(values[i] - values[i + 1], 9) for i in range(start, len(values) - 1)]
        best = max(drops, default=0)
        stop = start + drops.index(best) + 1 if best > 0 else len(values)
        out += [number] * (stop - start)
        start, number = stop, number + 1
    return out
