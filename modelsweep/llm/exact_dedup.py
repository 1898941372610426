"""Exact dedup by two-pass Bloom filtering, with DataFrame functions only.

Pass 1 counts filter positions (aggregated before they move) and keeps those that two rows or more have set, as 4 kB
bitmaps. Pass 2 tests each row against them: a row with an unset position has no copy and passes straight through; only the
other rows shuffle, and are settled exactly by their SHA-256.

Size bound: the bitmaps that are broadcast hold at most 2**MAX_BITS_LOG2 bits (32 MB), BITS_PER_ROW for each row. More rows than
that are worked off in rounds, a range of hashes each with a filter of its own; the rows' table is sorted by range in its files, so
a round reads its share.

Defined results: null text counts as empty; empty texts are equal to one another; a null id is smaller than any other; of
rows with equal text and id one stays (the last in the written table's order); an empty table gives an empty table; columns of
any name may stand beside.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from modelsweep.llm.common import materialise, text_of, whole, work_path

MAX_BITS_LOG2 = 28
BITS_PER_ROW = 8
_PAGE = 32768
#: Parts that each group of copies is dealt to before its rows meet their group's totals.
SALTS = 128


def normalised_sha(text: Column) -> Column:
    return F.sha2(F.translate(text, string.ascii_uppercase, string.ascii_lowercase).cast("binary"), 256)


def _bits(rows: int) -> int:
    return 1 << min(MAX_BITS_LOG2, max(16, (BITS_PER_ROW * max(rows, 1) - 1).bit_length()))


def _positions(key: Column, bits: int) -> list[Column]:
    return [F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(bits)) for seed in (11, 23)]


def repeated_bits(rows: DataFrame, key: str, bits: int) -> DataFrame:
    """(page, bitmap): the filter positions that were set at least twice."""
    return (
        rows.select(F.explode(F.array(*_positions(F.col(key), bits))).alias("at"))
        .groupBy("at").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
        .groupBy(F.expr(f"at div {_PAGE}").alias("page")).agg(F.bitmap_construct_agg(F.pmod("at", F.lit(_PAGE))).alias("bitmap"))
    )


def _is_set(bitmap: Column, at: Column) -> Column:
    bit = F.pmod(at, F.lit(_PAGE)).cast("int")
    byte = F.conv(F.hex(F.substring(bitmap, F.floor(bit / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.coalesce(F.pmod(F.floor(byte / F.pow(F.lit(2), F.pmod(bit, F.lit(8)))), F.lit(2)) == 1, F.lit(False))


def possibly_repeated(rows: DataFrame, key: str, n_rows: int) -> DataFrame:
    """rows with a boolean column `_maybe`; false is certain."""
    bits = _bits(n_rows)
    pages = repeated_bits(rows, key, bits)
    out, tests = rows, []
    for k, at in enumerate(_positions(F.col(key), bits)):
        out = out.withColumn(f"_at{k}", at).join(F.broadcast(pages.select(F.col("page").alias(f"_page{k}"), F.col("bitmap").alias(f"_map{k}"))), F.expr(f"_at{k} div {_PAGE}") == F.col(f"_page{k}"), "left")
        tests.append(_is_set(F.col(f"_map{k}"), F.col(f"_at{k}")))
    return out.withColumn("_maybe", tests[0] & tests[1]).select(*rows.columns, "_maybe")


def guarded(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """rows with `_maybe`: false where the key is certainly not in keys (a written table). The bitmap that says so is bounded."""
    bits = _bits(keys.count())
    at = lambda c: F.pmod(F.xxhash64(c, F.lit(5)), F.lit(bits))
    pages = keys.select(at(F.col(key)).alias("at")).groupBy(F.expr(f"at div {_PAGE}").alias("_page")).agg(F.bitmap_construct_agg(F.pmod("at", F.lit(_PAGE))).alias("_map"))
    tested = rows.withColumn("_at", at(F.col(key))).join(F.broadcast(pages), F.expr(f"_at div {_PAGE}") == F.col("_page"), "left")
    return tested.withColumn("_maybe", _is_set(F.col("_map"), F.col("_at"))).select(*rows.columns, "_maybe")


def without(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """rows whose key is not in keys. Rows that the bitmap clears pass straight through; only the others meet keys in a join."""
    tested = guarded(rows, keys, key)
    met = tested.where("_maybe").drop("_maybe").join(keys.select(key), key, "left_anti").select(*rows.columns)
    return tested.where(~F.col("_maybe")).drop("_maybe").unionByName(met)


def within(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """rows whose key is in keys; only rows that the bitmap doesn't clear are shuffled."""
    return guarded(rows, keys, key).where("_maybe").drop("_maybe").join(keys.select(key), key, "left_semi").select(*rows.columns)


def settle(rows: DataFrame, key: str, id_col: str, row_col: str, n_rows: int) -> DataFrame:
    """rows with keep_id, group_size and kept. rows must be a written table; row_col tells its rows apart."""
    rounds = -(-n_rows * BITS_PER_ROW // (1 << MAX_BITS_LOG2))
    if rounds <= 1:
        return _settle(rows, key, id_col, row_col, n_rows)
    dealt = materialise(rows.withColumn("_range", F.pmod(F.xxhash64(F.col(key), F.lit(99)), F.lit(rounds))).sortWithinPartitions("_range"), "ranges")
    path, schema = work_path(rows.sparkSession, "settled"), None
    for k in range(rounds):
        part = dealt.where(F.col("_range") == k).drop("_range")
        out = _settle(part, key, id_col, row_col, n_rows // rounds + 1)
        out.write.mode("append").parquet(path)
        schema = schema or out.schema
    return rows.sparkSession.read.schema(schema).parquet(path)


def _settle(rows: DataFrame, key: str, id_col: str, row_col: str, n_rows: int) -> DataFrame:
    tested = possibly_repeated(rows, key, n_rows)
    single = tested.where(~F.col("_maybe")).select(*rows.columns, F.col(id_col).alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"))
    maybe = tested.where("_maybe").drop("_maybe").withColumn("_salt", F.pmod(F.xxhash64(F.col(row_col)), F.lit(SALTS)))
    parts = maybe.groupBy(key, "_salt").agg(F.max(F.struct(F.col(id_col).alias("id"), F.col(row_col).alias("row"))).alias("_top"), F.count(F.lit(1)).alias("_n"))
    groups = parts.groupBy(F.col(key).alias("_key")).agg(F.max("_top").alias("_keep"), F.sum("_n").alias("_size"))
    totals = parts.select(F.col(key).alias("_key"), F.col("_salt").alias("_s")).join(groups, "_key")
    met = maybe.join(totals, (F.col(key) == F.col("_key")) & (F.col("_salt") == F.col("_s")))
    return single.unionByName(met.select(*rows.columns, F.col("_keep.id").alias("keep_id"), F.col("_size").alias("group_size"), (F.col("_keep.row") == F.col(row_col)).alias("kept")))


def exact_groups(docs: DataFrame) -> DataFrame:
    """One row a document: doc_id, keep_id, group_size, kept, text_sha256."""
    rows = materialise(docs.select("doc_id", normalised_sha(text_of(docs)).alias("text_sha256"), F.monotonically_increasing_id().alias("_row")), "exact")
    return settle(rows, "text_sha256", "doc_id", "_row", rows.count()).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def drop_copies(docs: DataFrame) -> DataFrame:
    """docs without the rows whose text (A-Z lower-cased) a row with a larger id has; its columns are kept, whatever their names.
    Null texts count as empty ones, of which one stays; null ids, repeated rows and empty tables as above."""
    rows = materialise(docs.select(whole(docs).alias("_doc"), docs["doc_id"].alias("_id"), normalised_sha(text_of(docs)).alias("_sha"), F.monotonically_increasing_id().alias("_row")), "exact")
    return settle(rows, "_sha", "_id", "_row", rows.count()).where("kept").select("_doc.*")


def op8_exact_dedup(spark, sf_dir: str) -> DataFrame:
    from modelsweep.llm.common import documents

    return exact_groups(documents(spark, sf_dir))


ORACLE = f"""
SELECT doc_id, max(doc_id) OVER (PARTITION BY h) AS keep_id, count(*) OVER (PARTITION BY h) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY h) AS kept, h AS text_sha256
FROM (SELECT doc_id, sha256(translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}')) AS h FROM documents)
"""
