"""WARC files with Merkle fixity audits.

`write_replicas` packs pages into WARC shards, one gzip member a record, and copies each shard to the replicas. As a shard is
written its leaves are hashed, SHA-256 of (offset, length, stored bytes), and its tree is stored: a node covers FANOUT neighbours and
so an ordered range of offsets. `hash_replica` makes the same tree of what a replica holds now. `descend` compares two stored trees:
roots first, then, level by level, only the children of nodes that differ; each level is a table part of its own, and of both
sides only these children are taken before they meet. Against the tree of the time of writing this tells which replica is right.

Defined results: null html or url are empty; rows that repeat a page_id are records of their own, with record ids of their own; a
null page_id is kept; a missing or short replica file damages all records that it lacks; an empty table gives no records;
columns of any name may stand beside.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.llm.common import documents, filesystem, get_file, materialise, put_file, relieved, small_batches, work_path

FANOUT = 16
_EMPTY = hashlib.sha256(b"").hexdigest()


def record(ident: str, url: str, html: bytes, digest: str) -> bytes:
    """A WARC 1.1 resource record as a gzip member; equal input gives equal bytes. ident: unique in the archive."""
    head = f"WARC/1.1\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:page:{ident}>\r\nWARC-Target-URI: {url}\r\nWARC-Date: 1970-01-01T00:00:00Z\r\nWARC-Block-Digest: sha256:{digest}\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(html)}\r\n\r\n"
    pack = zlib.compressobj(1, zlib.DEFLATED, 31)
    return pack.compress(head.encode() + html + b"\r\n\r\n") + pack.flush()


def parse(member: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and body of a stored record."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    return fields, rest[: int(fields["Content-Length"])]


def leaf(offset: int, length: int, stored: bytes) -> str:
    return hashlib.sha256(f"{offset}:{length}:".encode() + stored).hexdigest()


def tree(leaves: list[str]) -> list[list[str]]:
    """Levels from the leaves to the root."""
    out = [leaves]
    while len(out[-1]) > 1:
        below = out[-1]
        out.append([hashlib.sha256("".join(below[i : i + FANOUT]).encode()).hexdigest() for i in range(0, len(below), FANOUT)])
    return out


_NODE = "shard long, level int, node long, hash string, top boolean"


def _nodes(shard: int, leaves: list[str]) -> pa.Table:
    levels = tree(leaves)
    rows = [(shard, level, n, h, level == len(levels) - 1) for level, hashes in enumerate(levels) for n, h in enumerate(hashes)]
    kinds = (pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.bool_())
    return pa.table({c: pa.array(v, t) for c, v, t in zip(("shard", "level", "node", "hash", "top"), zip(*rows, strict=True), kinds, strict=True)})


def _stored(nodes: DataFrame, name: str) -> DataFrame:
    """The nodes as a written table, a part a level."""
    path = work_path(nodes.sparkSession, name)
    nodes.write.partitionBy("level").parquet(path)
    return nodes.sparkSession.read.schema(nodes.schema).parquet(path)


def write_replicas(pages: DataFrame, uri: str, replicas: tuple[str, ...] = ("a", "b")) -> DataFrame:
    """Write the shards; returns the written table of records: shard, n, page_id, at, size, payload_bytes, payload_sha256, leaf."""
    small_batches(pages.sparkSession)
    src = pages.select(pages["page_id"].cast("long").alias("page_id"), F.coalesce(pages["url"].cast("string"), F.lit("")).alias("url"), F.coalesce(pages["html"].cast("string"), F.lit("")).cast("binary").alias("html"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k, at, n, files = TaskContext.get().partitionId(), 0, 0, []
        for b in batches:
            got: dict[str, list] = {c: [] for c in ("shard", "n", "page_id", "at", "size", "payload_bytes", "payload_sha256", "leaf")}
            for page, url, html in zip(b.column("page_id").to_pylist(), b.column("url").to_pylist(), b.column("html"), strict=True):
                body = html.as_py()
                digest = hashlib.sha256(body).hexdigest()
                stored = record(f"{page}:{k}-{n}", url.replace("\r", " ").replace("\n", " "), body, digest)
                if not files:
                    for r in replicas:
                        store, path = filesystem(f"{uri}/{r}/shard-{k:06d}.warc.gz")
                        store.create_dir(path.rpartition("/")[0], recursive=True)
                        part = f"{path}.{TaskContext.get().taskAttemptId()}.part"
                        files.append((store, part, path, store.open_output_stream(part, compression=None)))
                for f in files:
                    f[3].write(stored)
                for c, v in zip(got, (k, n, page, at, len(stored), len(body), digest, leaf(at, len(stored), stored)), strict=True):
                    got[c].append(v)
                at, n = at + len(stored), n + 1
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.string() if c in ("payload_sha256", "leaf") else pa.int64()) for c, v in got.items()], names=list(got))
        for store, part, path, out in files:
            out.close()
            store.move(part, path)

    return materialise(src.mapInArrow(relieved(run), "shard long, n long, page_id long, at long, size long, payload_bytes long, payload_sha256 string, leaf string"), "warc-records")


def written_tree(records: DataFrame) -> DataFrame:
    """The trees of the time of writing, stored: shard, level, node, hash, top."""

    def run(t: pa.Table) -> pa.Table:
        return _nodes(t["shard"][0].as_py(), t.sort_by("n")["leaf"].to_pylist())

    return _stored(records.select("shard", "n", "leaf").groupBy("shard").applyInArrow(run, _NODE), "warc-tree")


def hash_replica(records: DataFrame, uri: str, replica: str) -> DataFrame:
    """The trees of what a replica holds now, over the records' offset ranges, stored: shard, level, node, hash, top."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("n")
        k = t["shard"][0].as_py()
        store, path = filesystem(f"{uri}/{replica}/shard-{k:06d}.warc.gz")
        leaves, f = [], None
        try:
            f = store.open_input_stream(path, compression=None)
        except OSError:
            pass
        for at, size in zip(t["at"].to_pylist(), t["size"].to_pylist(), strict=True):
            leaves.append(leaf(at, size, f.read(size) if f else b""))
        return _nodes(k, leaves)

    return _stored(records.select("shard", "n", "at", "size").groupBy("shard").applyInArrow(run, _NODE), f"warc-tree-{replica}")


def descend(left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """((shard, n) of the records whose leaves differ, (shard, level, node) of all nodes that were compared) of two stored trees."""
    depth = left.agg(F.max("level")).first()[0]
    none = left.where("level < 0").select("shard", F.col("node").alias("n"))
    if depth is None:
        return none, None
    differ, seen = None, None

    def taken(side: DataFrame, level: int) -> DataFrame:
        here = side.where(F.col("level") == level)
        if differ is None:
            return here.where("top")
        parents = differ.select("shard", F.col("node").alias("parent"))
        below = here.where("NOT top").withColumn("parent", F.expr(f"node div {FANOUT}")).join(parents, ["shard", "parent"], "left_semi")
        return here.where("top").unionByName(below.drop("parent"))

    for level in range(depth, -1, -1):
        both = taken(left, level).join(taken(right, level).select("shard", "node", F.col("hash").alias("other")), ["shard", "node"])
        compared = materialise(both.select("shard", "node", F.lit(level).alias("level"), (F.col("hash") != F.col("other")).alias("differs")), "warc-compared")
        differ = compared.where("differs").select("shard", "node")
        seen = compared.drop("differs") if seen is None else seen.unionByName(compared.drop("differs"))
    return differ.select("shard", F.col("node").alias("n")), seen


def damage(uri: str, records: DataFrame, chosen: str, source: str = "a", target: str = "b") -> None:
    """A drill for the audit: the target's shards become the source's with one byte flipped in each record that the SQL condition
    chooses. A task that runs twice writes the same file twice."""

    def run(t: pa.Table) -> pa.Table:
        name = f"shard-{t['shard'][0].as_py():06d}.warc.gz"
        raw = bytearray(get_file(f"{uri}/{source}/{name}"))
        for at, size in zip(t["at"].to_pylist(), t["size"].to_pylist(), strict=True):
            raw[at + size // 2] ^= 0xFF
        put_file(f"{uri}/{target}/{name}", bytes(raw))
        return t.select(["shard"]).slice(0, 1)

    records.where(chosen).select("shard", "at", "size").groupBy("shard").applyInArrow(run, "shard long").count()


def audit(records: DataFrame, uri: str, stored: DataFrame, replicas: tuple[str, ...] = ("a", "b")) -> DataFrame:
    """records with a boolean column `<replica>_intact` for each replica, and `intact` if all agree with the stored trees."""
    out = records
    for r in replicas:
        bad = descend(stored, hash_replica(records, uri, r))[0].withColumn("_bad", F.lit(True))
        out = out.join(bad, ["shard", "n"], "left").withColumn(f"{r}_intact", F.col("_bad").isNull()).drop("_bad")
    good = F.lit(True)
    for r in replicas:
        good = good & F.col(f"{r}_intact")
    return out.withColumn("intact", good)


#: The drill of op9: about one page in 256 is damaged in the second replica.
DRILL = "substring(md5(cast(coalesce(page_id, -1) as string)), 1, 2) = '00'"


def op9_merkle_audit(spark: SparkSession, sf_dir: str) -> DataFrame:
    uri = work_path(spark, "warc")
    records = write_replicas(documents(spark, sf_dir, "pages"), uri)
    stored = written_tree(records)
    damage(uri, records, DRILL)
    return audit(records, uri, stored).select("page_id", "payload_bytes", "payload_sha256", "intact")


ORACLE = f"""
SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_sha256,
       NOT {DRILL.replace("as string", "as varchar")} AS intact FROM pages
"""
