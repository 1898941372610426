"""Random shuffle into shards that stay where they are.

Rows stand in the order of a seeded hash, and each shard is a stretch of that order. `exact` cuts the stretches so that sizes
differ by one at most: two scans of the row ids alone find the cuts (counts of hash ranges, then ranks in the ranges that hold a
cut). Then one shuffle deals whole rows by shard, and each partition numbers its own rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from modelsweep.sources.catalog import md5_key

RANGE_BITS = 16


def _cuts(keyed: DataFrame, n_shards: int, row: str) -> tuple[DataFrame, int]:
    """(_range, _base, _edges): by hash range the shards that end before it, and the (key, row) at which shards begin inside it."""
    narrow = keyed.select("_key", F.col(row).alias("_row"), F.expr(f"_key div {1 << (32 - RANGE_BITS)}").alias("_range"))
    counts = narrow.groupBy("_range").count().cache()  # at most 2**RANGE_BITS rows, whatever the data
    total = counts.agg(F.sum("count")).first()[0] or 0
    before = F.coalesce(F.sum("count").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    first = counts.withColumn("_first", before).cache()
    starts = keyed.sparkSession.range(1, n_shards).select(F.expr(f"(id * {total} + {n_shards - 1}) div {n_shards}").alias("_at"))
    # a row a shard: the range in which it begins
    wanted = first.join(F.broadcast(starts), (F.col("_at") >= F.col("_first")) & (F.col("_at") < F.col("_first") + F.col("count"))).select("_range", "_first", "_at")
    own = narrow.join(F.broadcast(wanted.select("_range", "_first").distinct()), "_range")
    ranked = own.withColumn("_rank", F.col("_first") + F.row_number().over(Window.partitionBy("_range").orderBy("_key", "_row")) - 1)
    edges = ranked.join(F.broadcast(wanted.select("_at")), F.col("_rank") == F.col("_at")).groupBy("_range").agg(F.collect_list(F.struct("_key", "_row")).alias("_edges"))
    table = first.join(edges, "_range", "left").select("_range", "_edges", F.coalesce(F.size("_edges"), F.lit(0)).alias("_n"))
    table = table.withColumn("_n", F.greatest("_n", F.lit(0)))
    done = F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return table.select("_range", done.alias("_base"), "_edges"), total


def _deal(df: DataFrame, n_shards: int, row: str) -> DataFrame:
    """Rows with _key and shard -> one partition a shard, numbered by pos in the order of key and row."""
    dealt = df.repartitionById(n_shards, F.col("shard")).sortWithinPartitions("shard", "_key", row)
    out = dealt.withColumn("pos", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))).drop("_key")
    out._dealt_to = n_shards  # so that training needs no second shuffle
    return out


def assign(df: DataFrame, n_shards: int, seed: int = 7, balance: str = "exact", row: str = "row_id") -> DataFrame:
    """df with shard and pos, dealt to one partition a shard and ordered by pos in it. Rows that repeat an id stay together."""
    keyed = df.withColumn("_key", md5_key(seed, row))
    if balance == "exact":
        cuts, _ = _cuts(keyed, n_shards, row)
        met = keyed.withColumn("_range", F.expr(f"_key div {1 << (32 - RANGE_BITS)}")).join(F.broadcast(cuts), "_range")
        inside = F.coalesce(F.size(F.filter("_edges", lambda e: e <= F.struct(F.col("_key").alias("_key"), F.col(row).alias("_row")))), F.lit(0))
        met = met.withColumn("shard", (F.col("_base") + F.greatest(inside, F.lit(0))).cast("int"))
        return _deal(met.drop("_range", "_base", "_edges"), n_shards, row)
    if balance == "hash":
        return _deal(keyed.withColumn("shard", (F.col("_key") % n_shards).cast("int")), n_shards, row)
    raise ValueError(balance)


def reshuffle(df: DataFrame, n_shards: int, epoch: int, seed: int = 7) -> DataFrame:
    """Other shards for another epoch: one full shuffle."""
    return assign(df.drop("shard", "pos"), n_shards, seed + epoch)


def local_order(shards: DataFrame, epoch: int, seed: int = 7) -> DataFrame:
    """Another order inside each shard for an epoch: pos is dealt anew, no row moves between shards."""
    keyed = shards.withColumn("_key", md5_key(seed + epoch, "shard", "pos"))
    return keyed.withColumn("pos", (F.row_number().over(Window.partitionBy("shard").orderBy("_key", "pos")) - 1).cast("long")).drop("_key")


def split(df: DataFrame, share: float = 0.25, seed: int = 99, key: str = "row_id") -> DataFrame:
    """df with is_valid, by the hash of a group key, so rows that share it never part. Shares are kept to a ten-thousandth."""
    return df.withColumn("is_valid", md5_key(seed, key) % 10_000 < round(share * 10_000))


def balance(shards: DataFrame) -> DataFrame:
    """One row: the largest shard against the mean."""
    n = shards.groupBy("shard").count()
    return n.agg(F.max("count").alias("largest"), F.avg("count").alias("mean"), (F.max("count") / F.avg("count")).alias("ratio"))


def label_mix(shards: DataFrame) -> DataFrame:
    """A row a shard: rows, mean label, and its distance from the mean label of all."""
    own = shards.groupBy("shard").agg(F.count(F.lit(1)).alias("rows"), F.sum("label").alias("total"))
    every = own.agg((F.sum("total") / F.sum("rows")).alias("every"))
    return own.crossJoin(F.broadcast(every)).select("shard", "rows", (F.col("total") / F.col("rows")).alias("label_mean"), F.abs(F.col("total") / F.col("rows") - F.col("every")).alias("off"))


def leakage(train: DataFrame, valid: DataFrame, key: str) -> DataFrame:
    """Keys that both sides have."""
    return train.select(key).distinct().join(valid.select(key).distinct(), key, "left_semi")
