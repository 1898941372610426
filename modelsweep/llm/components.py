"""Connected components of an edge table by alternating stars, each round written to the shared folder.

Nodes are binary ids. Minima are pre-aggregated before they move, so a node with very many neighbours needs no task that holds
them all. They are shuffled once more before they meet the edges: then both sides of the join are plain exchanges, which Spark
splits where a hub makes them skewed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from modelsweep.llm.common import materialise


def _apart(column: str):
    """The same value, but no longer known to be partitioned: a join has to exchange it."""
    return F.concat(F.col(column), F.lit(b""))


def _large(e: DataFrame) -> DataFrame:
    both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy(F.col("a").alias("u")).agg(F.least(F.first("a"), F.min("b")).alias("m")).select(_apart("u").alias("u"), "m")
    return both.where("b > a").join(least, F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
    own = least.select(F.col("u").alias("a"), F.col("m").alias("b"))
    rest = down.join(least.select(_apart("u").alias("u"), "m"), F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
    return own.unionByName(rest).distinct()


def components(edges: DataFrame) -> DataFrame:
    """edges (a, b) -> (node, root): every node of an edge and the least node of its component."""
    now = materialise(edges.select("a", "b").where("a <> b").distinct(), "links")
    seen = None
    while True:
        now = materialise(_small(_large(now)), "links")
        mark = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())
        if mark == seen or not mark[0]:
            break
        seen = mark
    roots = now.select(F.col("b").alias("node")).distinct()
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots.select("node", F.col("node").alias("root")))
