"""Functions for SQL users: register_all(spark)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, StructType

from private_series.core import budget
from private_series.gossip import bounds


@F.udtf(returnType=StructType().add("iteration", IntegerType()).add("eps", DoubleType()).add("spent", DoubleType()))
class BudgetSchedule:
    """SELECT * FROM budget_schedule('G', 0.69, 10, 4)"""

    def eval(self, strategy: str, eps: float, n_it: int, floor: int):
        spent = 0.0
        for i in range(1, n_it + 1):
            e = budget.budget(strategy, i, float(eps), n_it=n_it, floor=floor)
            spent += e
            yield i, e, spent


@F.udtf(returnType=StructType().add("exchanges", IntegerType()).add("exact", DoubleType()))
class GossipBound:
    """SELECT * FROM gossip_bound(1000000, 1.0, 1e-12, 1e-5)"""

    def eval(self, population: int, s2: float, e_max: float, iota: float):
        x = bounds.exchanges(float(population), float(s2), float(e_max), float(iota))
        yield int(np.ceil(x)), x


@F.pandas_udf(ArrayType(DoubleType()))
def vec_sum(v: pd.Series) -> list:
    """For groups that fit in a task; totals of large ones are ``core.assign.cluster_totals``, which sums in the engine."""
    return np.sum(np.stack(v.to_numpy()), axis=0).tolist()


@F.pandas_udf(DoubleType())
def vec_norm(v: pd.Series) -> pd.Series:
    return pd.Series([float(np.linalg.norm(x)) for x in v])


def register_all(spark: SparkSession) -> None:
    spark.udtf.register("budget_schedule", BudgetSchedule)
    spark.udtf.register("gossip_bound", GossipBound)
    spark.udf.register("vec_sum", vec_sum)
    spark.udf.register("vec_norm", vec_norm)
