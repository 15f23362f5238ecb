"""Best possible area with one point per bucket, for small series.

Total area is convex in each single point, so hull vertices suffice; a dynamic
programme over pairs of neighbouring picks finds the optimum.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geometry
from . import buckets, refine


def best_picks(parts: list[refine.Bucket]) -> tuple[float, list[int]]:
    n = len(parts)
    if n < 3:
        return 0.0, [0] * n
    pu, pv = [p.u for p in parts], [p.v for p in parts]
    score = np.zeros((len(pu[0]), len(pu[1])))
    back = []
    for i in range(2, n):
        area = geometry.doubled_area(
            pu[i - 2][:, None, None], pv[i - 2][:, None, None], pu[i - 1][None, :, None], pv[i - 1][None, :, None], pu[i][None, None, :], pv[i][None, None, :]
        ) / 2
        every = score[:, :, None] + area
        back.append(every.argmax(0))
        score = every.max(0)
    a, b = np.unravel_index(score.argmax(), score.shape)
    picks = [int(b), int(a)]
    for step in reversed(back):
        picks.append(int(step[picks[-1], picks[-2]]))
    return float(score.max()), picks[::-1]


def best_area(df: DataFrame, m: int, edge: str = "right", scale: float | None = None) -> DataFrame:
    """(series_id, best_area): the optimum of the sampling objective."""
    parts = refine.partial_candidates(buckets.assign(df, m, edge), scale)

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"series_id": [key[0]], "best_area": [best_picks(refine.gather(pdf, "avg", 1, scale))[0]]})

    return parts.groupBy("series_id").applyInPandas(kernel, "series_id string, best_area double")


def ratio(df: DataFrame, sample: DataFrame, m: int, **options) -> DataFrame:
    """(series_id, area, best_area, ratio) of a sample against the optimum."""
    from . import quality

    both = quality.effective_area(sample).join(best_area(df, m, **options), "series_id")
    return both.withColumn("ratio", F.col("area") / F.col("best_area"))
