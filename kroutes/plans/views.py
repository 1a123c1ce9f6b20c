"""SQL surface: views of a graph, a table function that unrolls routes, and a vector distance for Arrow batches."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kroutes.operators.graph import Graph


def register(spark: SparkSession, g: Graph, queries: DataFrame | None = None, routes: DataFrame | None = None) -> None:
    """Temporary views edges, categories, queries and routes, and the functions route_text and routes_of."""
    for name, df in (("edges", g.edges), ("categories", g.categories), ("queries", queries), ("routes", routes)):
        if df is not None:
            df.createOrReplaceTempView(name)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION route_text(path ARRAY<BIGINT>) RETURNS STRING RETURN array_join(transform(path, x -> CAST(x AS STRING)), '>')")
    spark.udtf.register("routes_of", F.udtf(RoutesOf, returnType="seq int, node bigint"))


class RoutesOf:
    """Nodes of a route with their positions; the native twin is ``posexplode``."""

    def eval(self, path: list) -> None:
        yield from enumerate(path or [])


@F.pandas_udf(T.DoubleType())
def vector_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    """Euclidean distance of two array columns in Arrow batches; the native twin folds ``zip_with``."""
    if not len(a):
        return pd.Series([], dtype=float)
    x, y = (np.stack([np.asarray(v, float) for v in s]) for s in (a, b))
    return pd.Series(np.sqrt(((x - y) ** 2).sum(1)))
