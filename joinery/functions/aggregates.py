"""Aggregates that Spark lacks, vectorised; each sees one group of at most two rankings."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F


def spearman_udaf():
    """A grouped aggregate (rank_a, rank_b) to the rank correlation of a union of two lists, by the closed formula."""

    @F.pandas_udf("double")
    def rho(a: pd.Series, b: pd.Series) -> float:
        n, d = len(a), (a - b).to_numpy(float)
        return 1.0 if n < 2 else float(1 - 6 * np.sum(d * d) / (n * (n * n - 1)))

    return rho


def kth_smallest(column: str, k: int):
    """The K-th smallest value of a group, null if there are fewer; for groups as small as an answer."""
    return F.element_at(F.sort_array(F.collect_list(column)), F.when(F.count(column) >= k, F.lit(k)).otherwise(F.lit(None).cast("int")))
