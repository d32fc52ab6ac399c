"""SQL surface: a table function for plans, and a chi-square aggregate."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType


@udtf(returnType="rank: bigint, idx: bigint")
class SamplePlan:
    """sample_plan(size, n_cand, seed): the survivors of a small refresh, for SQL users."""

    def eval(self, size: int, n_cand: int, seed: int):
        from sample_upkeep.plans.kernels import stack_draws

        for rank, idx in enumerate(stack_draws(n_cand, size, np.random.default_rng(seed)), 1):
            yield rank, idx


@pandas_udf(DoubleType())
def chi_square(hits: pd.Series, expected: pd.Series) -> float:
    """The chi-square sum of counts against their expectations."""
    return float(((hits - expected) ** 2 / expected).sum())


def register(spark: SparkSession) -> None:
    spark.udtf.register("sample_plan", SamplePlan)
    spark.udf.register("chi_square", chi_square)
