"""SQL functions for a session. All but model_score are expressions, so they stay inside generated code."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf

from modelsweep.functions import learners

#: name(parameters) RETURNS type: the expression.
EXPRESSIONS = {
    "md5_bucket(seed INT, id STRING, n INT) RETURNS INT": "CAST(CAST(conv(substring(md5(concat(CAST(seed AS STRING), ':', id)), 1, 8), 16, 10) AS BIGINT) % n AS INT)",
    "vec_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> x * y), CAST(0 AS DOUBLE), (s, v) -> s + v)",
    "sigmoid(z DOUBLE) RETURNS DOUBLE": "1 / (1 + exp(-z))",
}


@pandas_udf(T.DoubleType())
def model_score(payload: pd.Series, features: pd.Series) -> pd.Series:
    """A linear payload's score: rows of one payload are scored together, and it is opened once a batch."""
    out = np.zeros(len(payload))
    for p, rows in payload.groupby(payload, sort=False).indices.items():
        w = learners.load(p)["weights"]
        out[rows] = np.stack([np.asarray(features.iloc[i], float) for i in rows]) @ w["w"] + w["b"][0]
    return pd.Series(out)


@pandas_udf(T.DoubleType())
def weighted_mean(value: pd.Series, weight: pd.Series) -> float:
    """An aggregate: the mean of values by weights; null where there is no weight."""
    total = weight.sum()
    return float((value * weight).sum() / total) if total else None


def register(spark: SparkSession) -> None:
    spark.udf.register("model_score", model_score)
    spark.udf.register("weighted_mean", weighted_mean)
    for head, body in EXPRESSIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
