"""Tables: load, register, check, write; planted fixtures for training."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    """The tables as temporary views, so that any SQL query can feed a search."""
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


def schema_check(df: DataFrame, want: T.StructType) -> DataFrame:
    """df with the wanted columns only; a missing column or another type raises."""
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f.name for f in want if have.get(f.name) != f.dataType]
    if wrong:
        raise TypeError(f"columns missing or of another type: {wrong}")
    return df.select(*want.names)


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where it is unset, one made here on a single machine, an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        own = tempfile.mkdtemp(prefix="shared-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        found = f"file://{own}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


_written: list[str] = []


def work_path(spark: SparkSession, name: str) -> str:
    _written.append(f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}")
    return _written[-1]


def clear(spark: SparkSession) -> None:
    """Delete every table and state that this process has put into the shared folder. Results that still read them are void."""
    while _written:
        drop(spark, _written.pop())


def bytes_of(spark: SparkSession, path: str) -> int:
    """Bytes of all files under a path, in whatever store it is."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def drop(spark: SparkSession, path: str) -> None:
    """Delete a written table."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """df as a table of the catalog, bucketed and sorted by a key: joins of such tables on it need no exchange. Its files stand in the
    shared folder."""
    df.write.mode("overwrite").option("path", work_path(df.sparkSession, name)).bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return df.sparkSession.table(name)


def materialise(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """Write df in the shared folder and read it again; by: a partition column."""
    path = work_path(df.sparkSession, name)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.parquet(path)


def md5_key(seed: int, *ids: str):
    """The same 32-bit integer in every engine: the first 8 hex digits of md5('seed:id')."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), *[F.col(i).cast("string") for i in ids])), 1, 8), 16, 10).cast("long")


# --- planted training tables (row_id, features, label) ---------------------------------------------------------------------


def events_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x = value / 100, y = 2x + 1/2."""
    x = F.col("value") / 100
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("row_id"), F.array(x).alias("features"), (2 * x + 0.5).alias("label"))


def _planted(column: str, form) -> F.Column:
    return F.aggregate(F.zip_with(F.col(column), F.array(*[F.lit(float(form(i))) for i in range(64)]), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, v: s + v)


def sign_form(i: int) -> float:
    return ((37 * i + 11) % 17 - 8) / 8


def second_form(i: int) -> float:
    return ((29 * i + 5) % 13 - 6) / 6


def embeddings_sign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """64 features; label 1 where a fixed linear form is positive."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("row_id"), F.col("embedding").cast("array<double>").alias("features"), (_planted("embedding", sign_form) > 0).cast("double").alias("label"))


def embeddings_xor(spark: SparkSession, sf_dir: str, scale: float = 8.0) -> DataFrame:
    """64 scaled features; label 1 where two fixed linear forms differ in sign, which needs a hidden layer."""
    e = table(spark, sf_dir, "embeddings")
    label = ((_planted("embedding", sign_form) > 0) != (_planted("embedding", second_form) > 0)).cast("double")
    return e.select(F.col("vec_id").alias("row_id"), F.transform("embedding", lambda v: v.cast("double") * scale).alias("features"), label.alias("label"))


def document_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Eight text-shape features of labelled documents; label is quality."""
    words = F.filter(F.split("text", r"\s+"), lambda w: w != "")
    n = F.greatest(F.size(words), F.lit(1)).cast("double")
    chars = F.greatest(F.length("text"), F.lit(1)).cast("double")
    letters = F.length(F.regexp_replace("text", r"[^\p{L}]", ""))
    lines = F.size(F.split("text", "\n"))
    stops = F.length("text") - F.length(F.regexp_replace("text", r"\.", ""))
    parts = [chars / 10000, n / 1000, F.size(F.array_distinct(words)) / n, letters / chars, F.log(chars) / 10, letters / n / 10, lines / n, stops / n]
    docs = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    return docs.select(F.col("doc_id").alias("row_id"), F.array(*[p.cast("double") for p in parts]).alias("features"), F.col("quality").cast("double").alias("label"), F.md5("text").alias("text_key"))
