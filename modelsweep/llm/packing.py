"""Harmonic packing of tokenised documents into sequences of at most CAPACITY tokens.

A document is cut into whole sequences, then into halves, quarters and eighths of one while they fit; the tail is shorter
than an eighth. A piece of t tokens belongs to class k = CAPACITY // t, whose sequences hold k pieces each, so classes 1, 2, 4
and 8 waste next to nothing and class k at most one part in k + 1, down to pieces of one token. Every worker ranks its own pieces of each class;
running counts over the workers (a row a worker and class) turn these into ranks of the class, and the rank alone gives the
sequence. What does not fill a last sequence, fewer than k pieces of each class and so a constant, is packed first-fit by
falling length.

Defined results: null text is empty and has the end id alone; rows that repeat a doc_id are packed each; an empty table
gives no pieces.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from modelsweep.llm.common import documents, materialise, small_batches, text_of, utf8
from modelsweep.llm.tokens import crc, encoder, public_path

CAPACITY = 2048


def cut(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of a document's pieces."""
    whole, rest = divmod(n, capacity)
    out = [capacity] * whole
    for part in (capacity // 2, capacity // 4, capacity // 8):
        if rest >= part:
            out.append(part)
            rest -= part
    return out + [rest] * (rest > 0)


def pieces(docs: DataFrame, tokenizer: str) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, and class, worker, nth (among the worker's pieces of the class)."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, worker, seen = encoder(tokenizer), TaskContext.get().partitionId(), [0] * (CAPACITY + 1)
        for b in batches:
            got: list[tuple] = []
            ids = b.column("id").to_pylist()
            for i, j, tokens, counts in code.groups(*utf8(b.column("text"))):
                tokens, at = tokens.astype("<u4"), 0
                for doc, n in zip(ids[i:j], counts.tolist(), strict=True):
                    start = 0
                    for size in cut(n):
                        k = CAPACITY // size
                        got.append((doc, start, size, crc(tokens[at + start : at + start + size]), n, k, worker, seen[k]))
                        seen[k] += 1
                        start += size
                    at += n
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "class", "worker", "nth"]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*got, strict=True)] if got else [pa.array([], pa.int64())] * 8, names=names)

    src = docs.select(docs["doc_id"].cast("long").alias("id"), text_of(docs).alias("text"))
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, class long, worker long, nth long"
    return materialise(src.mapInArrow(run, schema), "pieces")


def first_fit(rows: list[tuple[int, int, int]], first: int) -> list[tuple[int, int, int, int]]:
    """(class, rank, length) by falling length into the first sequence with room: (class, rank, sequence, offset)."""
    room: list[int] = []
    out = []
    for k, rank, size in sorted(rows, key=lambda r: (-r[2], r[0], r[1])):
        s = next((i for i, left in enumerate(room) if left >= size), len(room))
        if s == len(room):
            room.append(CAPACITY)
        out.append((k, rank, first + s, CAPACITY - room[s]))
        room[s] -= size
    return out


def assign(parts: DataFrame) -> DataFrame:
    """Adds sequence_id and offset to a written table of pieces."""
    spark = parts.sparkSession
    counts = parts.groupBy("class", "worker").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(Window.partitionBy("class").orderBy("worker").rowsBetween(Window.unboundedPreceding, -1))
    bases = counts.select("class", "worker", F.coalesce(before, F.lit(0)).alias("base"))
    sizes = {r[0]: r[1] for r in counts.groupBy("class").agg(F.sum("n")).collect()}  # a row a class
    first, at = {}, 0
    for k in sorted(sizes):
        first[k], at = at, at + sizes[k] // k
    ranked = parts.join(bases, ["class", "worker"]).withColumn("rank", F.col("base") + F.col("nth"))
    table = [(k, first[k], sizes[k] // k * k) for k in sizes]
    known = F.broadcast(spark.createDataFrame(table, "class long, first long, filled long"))  # a row a class
    ranked = ranked.join(known, "class")
    full = ranked.where("rank < filled").withColumn("sequence_id", F.expr("first + rank div class"))
    inside = Window.partitionBy("sequence_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    full = full.withColumn("offset", F.coalesce(F.sum("length").over(inside), F.lit(0)))
    rest = ranked.where("rank >= filled")
    left = first_fit([tuple(r) for r in rest.select("class", "rank", "length").collect()], at)  # under k pieces of class k
    placed = F.broadcast(spark.createDataFrame(left, "class long, rank long, sequence_id long, offset long"))
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    return full.select(*cols).unionByName(rest.join(placed, ["class", "rank"]).select(*cols))


def pack(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """The pieces of docs (columns doc_id and text; others may stand beside) with their sequences; nulls and repeated rows as above."""
    return assign(pieces(docs, tokenizer or public_path()))


def op4_harmonic_packing(spark, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))
