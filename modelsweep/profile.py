"""What is in a table: a row a column."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def describe(df: DataFrame) -> DataFrame:
    """column, rows, nulls, least, most, mean: numbers by their value, texts and arrays by their length. One scan."""
    measures, names = [], []
    for f in df.schema:
        c = F.col(f"`{f.name}`")
        if isinstance(f.dataType, (T.ArrayType, T.MapType)):
            v = F.when(c.isNotNull(), F.size(c)).cast("double")
        elif isinstance(f.dataType, (T.StringType, T.BinaryType)):
            v = F.length(c).cast("double")
        elif isinstance(f.dataType, T.NumericType):
            v = c.cast("double")
        elif isinstance(f.dataType, T.BooleanType):
            v = c.cast("int").cast("double")
        else:
            v = F.lit(None).cast("double")
        names.append(f.name)
        measures.append(F.struct(F.lit(f.name).alias("column"), F.count(F.lit(1)).alias("rows"), F.count(F.when(c.isNull(), 1)).alias("nulls"), F.min(v).alias("least"), F.max(v).alias("most"), F.avg(v).alias("mean")))
    return df.agg(F.array(*measures).alias("all")).select(F.explode("all").alias("c")).select("c.*")
