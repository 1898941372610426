"""Token-id store: raw id payloads in ascending doc_id order, each with a minimal perfect hash index over its keys.

Layout under the store's URI, for each shard k (a range of ids):
  shard-k.ids    ids one after another, little-endian, 16 bits if the vocabulary fits, else 32
  shard-k.index  perfect hash with fingerprints; by slot: first id's offset, ids, copies; the keys in order with their ends
A keyed read finds the shard by its key range, the slot in constant time, checks the fingerprint and reads one slice.

Defined results: null text is empty (it still has the end id). Rows that repeat a doc_id are all written, side by side, and
the key leads to all of them. A null doc_id comes first and is kept under its own key. An empty table gives no shards' rows.
Ids that share one key may be dealt to several shards, so no key has to fit one task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.llm.common import documents, filesystem, get_file, map_file, materialise, mix64, put_file, small_batches, text_of, utf8, work_path
from modelsweep.llm.perfect_hash import PerfectHash
from modelsweep.llm.tokens import crc, encoder, public_path

#: The key of null ids is this one's, with the null flag set beside it.
_NULL_SALT = np.uint64(0x5851F42D4C957F2D)


def _hash_keys(ids: np.ndarray, null: np.ndarray) -> np.ndarray:
    """Distinct keys for distinct ids; a null takes the value after all others in its own shard."""
    keys = mix64(ids.astype(np.int64).view(np.uint64))
    if null.any():
        free = _NULL_SALT
        while (keys[~null] == free).any():
            free = free + np.uint64(1)
        keys[null] = free
    return keys


def write(docs: DataFrame, uri: str, tokenizer: str) -> DataFrame:
    """Write the store; returns (shard, rows, tokens, first, last, has_null), a row a shard that has rows."""
    small_batches(docs.sparkSession)
    src = docs.select(docs["doc_id"].cast("long").alias("id"), text_of(docs).alias("text")).withColumn("tie", F.xxhash64("text")).withColumn("row", F.monotonically_increasing_id())
    shards = max(1, docs.rdd.getNumPartitions())
    src = src.repartitionByRange(shards, "id", "tie", "row").sortWithinPartitions("id", "tie").select("id", "text")  # not even equal rows have to share a shard

    def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, k = encoder(tokenizer), TaskContext.get().partitionId()
        store, path = filesystem(f"{uri}/shard-{k:06d}")
        out, part, ids, null, size = None, f"{path}.{TaskContext.get().taskAttemptId()}.part", [], [], []
        for b in batches:
            if not b.num_rows:
                continue
            if out is None:
                store.create_dir(path.rpartition("/")[0], recursive=True)
                out = store.open_output_stream(part, compression=None)
            null.append(np.asarray(b.column("id").is_null()))
            ids.append(np.asarray(b.column("id").fill_null(0)))
            for _, _, got, n in code.groups(*utf8(b.column("text"))):
                out.write(got.tobytes())
                size.append(n)
        if out is None:
            return
        out.close()
        store.move(part, f"{path}.ids")
        ids, null, size = np.concatenate(ids), np.concatenate(null), np.concatenate(size)
        end = np.cumsum(size)
        new = np.concatenate([[True], (ids[1:] != ids[:-1]) | (null[1:] != null[:-1])])
        first = np.flatnonzero(new)
        copies = np.diff(np.append(first, len(ids)))
        keys = _hash_keys(ids[first], null[first])
        index = PerfectHash.build(keys)
        place = np.empty((len(first), 2), np.int64)
        place[index.slot(keys)] = np.stack([first, copies], 1)
        put_file(f"{uri}/shard-{k:06d}.index", index.dump(place=place, ids=ids[first], null=null[first], ends=end))
        yield pa.RecordBatch.from_pydict({"shard": [k], "rows": [len(ids)], "tokens": [int(end[-1])], "first": [int(ids[0])], "last": [int(ids[-1])], "has_null": [bool(null.any())]})

    return materialise(src.mapInArrow(shard, "shard long, rows long, tokens long, first long, last long, has_null boolean"), "store-shards")


class Shard:
    """A shard opened for reading."""

    def __init__(self, uri: str, k: int, wide: bool):
        self.index, x = PerfectHash.load(get_file(f"{uri}/shard-{k:06d}.index"))
        self.place, self.ids, self.null, self.ends = x["place"], x["ids"], x["null"], x["ends"]
        self.payload = map_file(f"{uri}/shard-{k:06d}.ids", "<u4" if wide else "<u2")

    def copies(self, ids: np.ndarray, null: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(number of the key, its first row, its rows) of the keys that the index has."""
        at = self.index.find(_hash_keys(ids, null))
        ok = np.flatnonzero(at >= 0)
        return ok, self.place[at[ok], 0], self.place[at[ok], 1]

    def row(self, r: int) -> tuple[int, np.ndarray]:
        start = int(self.ends[r - 1]) if r else 0
        return start, self.payload[start : int(self.ends[r])].astype("<u4")


def _digest(uri: str, shards: list[int], base: dict[int, int], wide: bool):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for n in b.column(0).to_pylist():
                k = shards[n]
                s = Shard(uri, k, wide)
                got: dict[str, list] = {"doc_id": [], "start": [], "n_tokens": [], "ids_crc32": []}
                own, first, copies = s.copies(s.ids, s.null)
                for i, f, c in zip(own.tolist(), first.tolist(), copies.tolist(), strict=True):
                    for r in range(f, f + c):
                        start, ids = s.row(r)
                        got["doc_id"].append(None if s.null[i] else int(s.ids[i]))
                        got["start"].append(base[k] + start)
                        got["n_tokens"].append(len(ids))
                        got["ids_crc32"].append(crc(ids))
                yield pa.RecordBatch.from_pydict(got, schema=pa.schema([(c, pa.int64()) for c in got]))

    return read


def digests(spark: SparkSession, uri: str, shards: DataFrame, wide: bool) -> DataFrame:
    """Every document read back by its key: doc_id, start, n_tokens, ids_crc32. The driver sees a row a shard, no more."""
    rows = sorted(shards.select("shard", "tokens").collect())
    base, at = {}, 0
    for k, tokens in rows:
        base[k], at = at, at + tokens
    n = len(rows)
    return spark.range(0, n, 1, max(1, n)).mapInArrow(_digest(uri, [r[0] for r in rows], base, wide), "doc_id long, start long, n_tokens long, ids_crc32 long")


def lookup(keys: DataFrame, uri: str, shards: DataFrame, wide: bool = False) -> DataFrame:
    """Ids of the documents whose doc_id is in keys (column doc_id, distinct): doc_id, ids array<long>, a row a copy."""
    own = sorted((r["first"], r["last"], r["shard"]) for r in shards.select("first", "last", "shard").collect())  # a row a shard
    edges = keys.sparkSession.sparkContext.broadcast(tuple(np.array(c, np.int64) for c in zip(*own, strict=True)) if own else (np.zeros(0, np.int64),) * 3)

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, last, shard = edges.value
        for b in batches:
            ids = np.asarray(b.column("doc_id"))
            lo, hi = np.searchsorted(last, ids, "left"), np.searchsorted(first, ids, "right")  # a key may lie in several shards
            n = np.maximum(hi - lo, 0)
            at = np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum()) if len(n) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(shard[at]), pa.array(np.repeat(ids, n))], names=["shard", "doc_id"])

    routed = keys.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id IS NOT NULL").mapInArrow(route, "shard long, doc_id long")

    def read(t: pa.Table) -> pa.Table:
        ids, out, found = np.asarray(t["doc_id"]), [], []
        if len(ids):
            s = Shard(uri, t["shard"][0].as_py(), wide)
            for i, f, c in zip(*(x.tolist() for x in s.copies(ids, np.zeros(len(ids), bool))), strict=True):
                for r in range(f, f + c):
                    found.append(int(ids[i]))
                    out.append(s.row(r)[1].astype(np.int64))
        return pa.table({"doc_id": pa.array(found, pa.int64()), "ids": pa.array(out, pa.list_(pa.int64()))})

    return routed.groupBy("shard").applyInArrow(read, "doc_id long, ids array<long>")


def op1_token_store(spark, sf_dir: str, tokenizer: str | None = None) -> DataFrame:
    path = tokenizer or public_path()
    uri = work_path(spark, "token-store")
    shards = write(documents(spark, sf_dir), uri, path)
    return digests(spark, uri, shards, encoder(path).wide)
