"""Registration of the cost model for SQL: a scalar UDF, a grouped aggregate and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import cost


@F.udtf(returnType="first string, second string, ratio double")
class Crossovers:
    """Four rows: the pairs that meet and la/lb at which they do."""

    def eval(self, win_a: int, win_b: int, bucket_size: int, node_size: int):
        yield from cost.crossovers(win_a, win_b, bucket_size, node_size)


def register(spark: SparkSession) -> None:
    """SQL functions winjoin_unit_cost, winjoin_fit_weight and the table function winjoin_crossovers."""

    @F.pandas_udf("double")
    def unit(code: pd.Series, probe: pd.Series, update: pd.Series, w: pd.Series) -> pd.Series:
        def one(c, p, u, n):
            search, upkeep = cost.touches(c, int(n))
            s, v = cost.PUBLISHED_WEIGHTS[c]
            return p * search * s + u * upkeep * v

        return pd.Series([one(*x) for x in zip(code, probe, update, w, strict=True)])

    spark.udf.register("winjoin_unit_cost", unit)
    spark.udf.register("winjoin_fit_weight", F.pandas_udf(cost.fit_weight, "double"))
    spark.udtf.register("winjoin_crossovers", Crossovers)
