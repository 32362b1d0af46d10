"""Edit distance with costs of letters and gaps: an Arrow-batched UDF, for the ablation only."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


def gap_distance(a: str, b: str, change: float, opening: float, further: float) -> float:
    """Affine gaps: a gap of n letters costs opening + further n."""
    inf = float("inf")
    n = len(b)
    same = [0.0] + [inf] * n
    down = [inf] * (n + 1)
    across = [inf] + [opening + further * j for j in range(1, n + 1)]
    for i, x in enumerate(a, 1):
        s, d, r = [inf] * (n + 1), [opening + further * i] + [inf] * n, [inf] * (n + 1)
        for j, y in enumerate(b, 1):
            s[j] = min(same[j - 1], down[j - 1], across[j - 1]) + (0.0 if x == y else change)
            d[j] = min(min(same[j], across[j]) + opening + further, down[j] + further)
            r[j] = min(min(s[j - 1], d[j - 1]) + opening + further, r[j - 1] + further)
        same, down, across = s, d, r
    return min(same[n], down[n], across[n])


def costed_distance(change: float = 1.0, opening: float = 0.0, further: float = 1.0):
    @F.pandas_udf(T.DoubleType())
    def distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else gap_distance(x, y, change, opening, further) for x, y in zip(a, b, strict=True)], dtype=float)

    return distance
