"""Shared plumbing: the shared folder, written tables, Arrow text buffers, byte-level word hashing, packed integers.

Null texts count as empty everywhere below. Helpers never look at columns other than the ones they are given, so tables
may carry any extra columns.
"""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import functools
import gc
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of text that a worker turns into numpy arrays at a time.
CHUNK_BYTES = 1 << 19
GOLDEN = np.uint64(0x9E3779B97F4A7C15)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session. Where it is unset, as in tests on one machine,
    one is made here; on a cluster that raises."""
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
    """Delete every table and file that this process has put into the shared folder. Results that still read them are void."""
    while _written:
        path = spark._jvm.org.apache.hadoop.fs.Path(_written.pop())
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it again: cuts the lineage, survives lost executors."""
    path = work_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of a few MB between the JVM and its Python workers: long texts and whole rows then need little memory on
    either side. These two are settings of the session's SQL that may change at any time; they stay so for the session, as a plan is
    run after the function that makes it has returned."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def text_of(df: DataFrame, column: str = "text") -> Column:
    return F.coalesce(df[column].cast("string"), F.lit(""))


def whole(df: DataFrame) -> Column:
    """All columns of df as one struct, whatever their names."""
    return F.struct(*[df["`" + c.replace("`", "``") + "`"] for c in df.columns])


def carried(df: DataFrame) -> DataFrame:
    """All columns of df as one struct `doc`. Its field `text` goes along only once; tables whose text is no string get one beside it."""
    plain = isinstance(df.schema["text"].dataType, T.StringType)
    return df.select(whole(df).alias("doc"), *([] if plain else [text_of(df).alias("text")]))


def texts_of(batch: pa.RecordBatch) -> pa.Array:
    """The texts of a batch of carried rows."""
    return batch.column("text") if "text" in batch.schema.names else batch.column("doc").field("text")


def crc_bucket(column: Column, n: int) -> Column:
    """crc32 of the id as text, mod n; null ids give null."""
    return F.pmod(F.crc32(column.cast("string").cast("binary")), F.lit(n))


def filesystem(uri: str):
    """(pyarrow file system, path) of a URI; used inside tasks, where only Python can be reached."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else f"file://{uri.removeprefix('file:')}")


def put_file(uri: str, data: bytes) -> None:
    """Write a whole file under a name of its own and then move it: a task that runs twice leaves one whole file."""
    store, path = filesystem(uri)
    store.create_dir(path.rpartition("/")[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.part"
    with store.open_output_stream(part, compression=None) as out:
        out.write(data)
    store.move(part, path)


def get_file(uri: str) -> bytes:
    store, path = filesystem(uri)
    with store.open_input_stream(path, compression=None) as f:
        return f.read()


def map_file(uri: str, dtype) -> np.ndarray:
    """A file as a read-only memory-mapped array; a file in a store that can't be mapped is fetched to the worker's own folder first."""
    import os

    store, path = filesystem(uri)
    if store.type_name != "local":
        own = f"{tempfile.gettempdir()}/{uuid.uuid5(uuid.NAMESPACE_URL, uri)}"
        if not os.path.exists(own):
            atexit.register(lambda: os.path.exists(own) and os.remove(own))  # with the worker
            with open(part := f"{own}.{os.getpid()}", "wb") as out:
                out.write(get_file(uri))
            os.replace(part, own)
        path = own
    return np.asarray(np.memmap(path, dtype=dtype, mode="r")) if os.path.getsize(path) else np.zeros(0, dtype)  # a plain array on the mapping


# --- texts as bytes -------------------------------------------------------------------------------------------------


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, n + 1 offsets) of a string column, nulls as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if not pa.types.is_binary(column.type) else b"")
    big = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if big else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def doc_groups(offsets: np.ndarray, most: int = CHUNK_BYTES, docs: int = 1 << 30) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive documents of at most `most` bytes (a longer document stands alone)."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = max(i + 1, min(i + docs, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1))
        yield i, j
        i = j


def relieve() -> None:
    """Give memory that a task has freed back to the system, so that idle workers stay small."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def relieved(run):
    """run, a function from batches to batches, with its worker relieved at the end."""

    @functools.wraps(run)
    def tidy(batches):
        try:
            yield from run(batches)
        finally:
            relieve()

    return tidy


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit mixer, so distinct keys never collide."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def seeded(n: int, seed: int) -> np.ndarray:
    """n random 64-bit values, always the same for a seed."""
    return mix64((np.arange(1, n + 1, dtype=np.uint64) + np.uint64(seed << 20)) * GOLDEN)


#: A random 64-bit value for each byte (A-Z as a-z), and 0 for white space.
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_VALUE = seeded(256, 7)[_LOWER]
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_RADIX = np.uint64(0xD1342543DE82EF95)
_POWERS: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the radix and of its inverse mod 2^64; the worker keeps those that a chunk needs."""
    size = max(n, CHUNK_BYTES + 4096)
    if _POWERS and len(_POWERS[0]) > size:
        return _POWERS[0], _POWERS[1]
    inverse = np.uint64(pow(int(_RADIX), -1, 1 << 64))
    made = [np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(size, r, np.uint64))]) for r in (_RADIX, inverse)]
    if size == CHUNK_BYTES + 4096:
        _POWERS[:] = made
    return made[0], made[1]


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, 64-bit hashes) of the words [^ \\t-\\r]+ of texts that lie one after another; case of A-Z is ignored.

    A word never crosses texts. Long input is worked off in pieces cut at word ends, so memory follows the words, not the bytes.
    """
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    inner = ~_SPACE[data]
    starts = inner.copy()
    starts[1:] &= ~inner[:-1]
    cuts = offsets[(offsets > 0) & (offsets < len(data))]
    starts[cuts] = inner[cuts]
    ends = inner.copy()
    ends[:-1] &= ~inner[1:]
    ends[cuts - 1] = inner[cuts - 1]
    s, e = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    out = np.empty(len(s), np.uint64)
    i = 0
    while i < len(s):
        j = max(i + 1, int(np.searchsorted(e, s[i] + CHUNK_BYTES, "right")))
        lo, hi = s[i], e[j - 1]
        up, down = powers(int(hi - lo) + 1)
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_VALUE[data[lo:hi]] * up[: hi - lo])])
        out[i:j] = (total[e[i:j] - lo] - total[s[i:j] - lo]) * down[s[i:j] - lo]
        i = j
    return s, e, mix64(out ^ (e - s).astype(np.uint64))


def shingles(data: np.ndarray, offsets: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(document number, hash) of every run of `width` words; a shorter text that has words gives one shingle of them all."""
    s, _, h = words(data, offsets)
    doc = np.searchsorted(offsets, s, "right") - 1
    n = len(s)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    rows = np.bincount(doc, minlength=len(offsets) - 1)
    acc, whole = h * GOLDEN, max(0, n - width + 1)
    run = acc[:whole].copy()
    for k in range(1, width):
        run = mix64(run + h[k : whole + k])
    ok = doc[:whole] == doc[width - 1 : width - 1 + whole]
    out_doc, out = doc[:whole][ok], run[ok]
    short = np.flatnonzero((rows > 0) & (rows < width))
    if len(short):
        first = np.searchsorted(doc, short)
        own = []
        for f, k in zip(first, rows[short], strict=True):
            x = acc[f : f + 1]
            for t in range(1, k):
                x = mix64(x + h[f + t : f + t + 1])
            own.append(x[0] ^ np.uint64(k))
        out_doc, out = np.concatenate([out_doc, short]), np.concatenate([out, np.array(own, np.uint64)])
        order = np.argsort(out_doc, kind="stable")
        out_doc, out = out_doc[order], out[order]
    return out_doc, out


# --- packed integers --------------------------------------------------------------------------------------------------


def pack(values: np.ndarray) -> bytes:
    """Integers as bytes: differences of neighbours, byte planes, zstd. Sorted ones become small."""
    x = values.astype(np.uint64, copy=False)
    step = np.diff(x, prepend=np.zeros(1, np.uint64))
    planes = np.ascontiguousarray(step.view(np.uint8).reshape(-1, 8).T)
    return len(x).to_bytes(8, "little") + pa.compress(planes.tobytes(), codec="zstd", asbytes=True) if len(x) else bytes(8)


def unpack(blob: bytes) -> np.ndarray:
    n = int.from_bytes(blob[:8], "little")
    if not n:
        return np.zeros(0, np.uint64)
    planes = np.frombuffer(pa.decompress(blob[8:], decompressed_size=8 * n, codec="zstd", asbytes=True), np.uint8)
    return np.cumsum(np.ascontiguousarray(planes.reshape(8, n).T).view(np.uint64).ravel())


def squeeze(array: np.ndarray) -> bytes:
    raw = array.tobytes()
    return len(raw).to_bytes(8, "little") + (pa.compress(raw, codec="zstd", asbytes=True) if raw else b"")


def unsqueeze(blob: bytes, dtype) -> np.ndarray:
    n = int.from_bytes(blob[:8], "little")
    return np.frombuffer(pa.decompress(blob[8:], decompressed_size=n, codec="zstd", asbytes=True), dtype) if n else np.zeros(0, dtype)
