"""Python entry points for convenience; no plan of the library uses them on a hot path."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType


@pandas_udf(DoubleType())
def haversine_miles(lon0: pd.Series, lat0: pd.Series, lon1: pd.Series, lat1: pd.Series) -> pd.Series:
    a = np.sin(np.radians(lat1 - lat0) / 2) ** 2 + np.cos(np.radians(lat0)) * np.cos(np.radians(lat1)) * np.sin(np.radians(lon1 - lon0) / 2) ** 2
    return pd.Series(2 * 3958.8 * np.arcsin(np.sqrt(np.minimum(1.0, a))))


@pandas_udf(DoubleType())
def hoeffding_half_width(f: pd.Series, n: pd.Series, alpha: pd.Series) -> float:
    """Half-width of n * mean(f) from the largest f seen, over a group of draws."""
    return float(n.iloc[0] * f.max() * math.sqrt(math.log(2 / alpha.iloc[0]) / (2 * len(f))))


@udtf(returnType="t bigint, rank bigint")
class ExpandDraws:
    """expand_draws(seed, key, n, budget): the draws of ``plans.sampling.draw_leaves`` for one key."""

    def eval(self, seed: int, key: str, n: int, budget: int):
        import hashlib

        for t in range(1, budget + 1):
            yield t, int(hashlib.md5(f"{seed}:{key}:{t}".encode()).hexdigest()[:15], 16) % n


def register(spark) -> None:
    spark.udf.register("haversine_miles", haversine_miles)
    spark.udf.register("hoeffding_half_width", hoeffding_half_width)
    spark.udtf.register("expand_draws", ExpandDraws)
