"""Functions for SQL users: subsets and neighbours of a set as table functions, connectivity as a vectorised function."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.udtf(returnType=T.StructType([T.StructField("subset", T.StringType()), T.StructField("size", T.IntegerType())]))
class Subsets:
    """Rows for every non-empty subset of up to ``cap`` items of a path."""

    def eval(self, path: list, cap: int):
        for k in range(1, min(cap, len(path or [])) + 1):
            for s in combinations(path, k):
                yield " + ".join(str(x) for x in s), k


@F.pandas_udf(T.BooleanType())
def connected(sources: pd.Series, targets: pd.Series) -> pd.Series:
    """Whether edges given by the lists of their ends form one component."""

    def one(a, b) -> bool:
        parts: list[set] = []
        for x, y in zip(a, b, strict=True):
            touch = [p for p in parts if x in p or y in p]
            parts = [p for p in parts if p not in touch] + [set().union({x, y}, *touch)]
        return len(parts) <= 1

    return pd.Series([one(a, b) for a, b in zip(sources, targets, strict=True)])


def register(spark: SparkSession) -> None:
    spark.udtf.register("edge_subsets", Subsets)
    spark.udf.register("edges_connected", connected)
