"""Near-duplicate classes by ProbMinHash over weighted five-word shingles.

1. One pass: a text's shingles (WIDTH words, white space apart, case of A-Z ignored), each weighing 1 + ln(occurrences). Every
   shingle is a Poisson process whose points arrive at its weight's rate, each at a random one of REGISTERS; a register keeps
   the shingle that came first, and a text's processes stop as soon as no register can change. Two texts agree in a register
   with the chance of their probability Jaccard similarity. A text that repeats a shingle is signed once more with all weights
   1, which is its signature by set Jaccard, the measure of step 3; other texts have that one already.
2. Texts with equal shingle sets become one node. Bands of ROWS registers join nodes that share one to that band's least node, by
   way of the least of their salt, so that a band of any size is dealt out; the components of these links are the candidate clusters.
3. Each cluster is verified with the shingle sets (40-bit hashes): nodes with set Jaccard SIMILARITY or more are linked. A
   cluster of more than BLOCK_BYTES is dealt into blocks, each with the same few HUBS, through which copies of one text come
   together at once. Only clusters that this leaves in several parts go on to pairs of blocks, which look for links between
   different parts alone; so nothing is capped. Links that could not join two parts are skipped, by the metric's triangle
   inequality where it proves there is none.
4. The components of the verified links are the classes.

Recall: a pair of set Jaccard s becomes a candidate with chance 1 - (1 - s**ROWS)**BANDS at least, 0.998 at 0.8, 0.99999 at 0.9,
however often either text repeats a passage.
Defined results: a text of fewer than five words is one shingle; a text without words (or null) is a class of its own; rows
that repeat a doc_id are rows of their own; class_id is the least doc_id of the class (null only if all are null), and the row
that has it stays (among equal ids the first in the written table); an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from modelsweep.llm.common import GOLDEN, carried, doc_groups, documents, materialise, mix64, pack, relieved, shingles, small_batches, text_of, texts_of, unpack, utf8
from modelsweep.llm.components import components
from modelsweep.llm.exact_dedup import guarded, within, without

WIDTH = 5
SIMILARITY = 0.8
ROWS = 6
BANDS = 21
REGISTERS = ROWS * BANDS
BLOCK_BYTES = 16 << 20
#: Sets of a large cluster that go to each of its blocks.
HUBS = 8
#: Parts that the nodes of each band are dealt to.
SALTS = 64
#: Shingle sets are kept as hashes of so many bits; a pair of texts with 1,000 shingles differs from exact with chance 1e-6.
SET_BITS = 40


def weighted_sets(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, distinct shingle hash, occurrences), by document and hash."""
    doc, h = shingles(data, offsets, WIDTH)
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    return doc[first], h[first], np.diff(np.append(first, len(h)))


def signatures(doc: np.ndarray, item: np.ndarray, weight: np.ndarray, n: int, registers: int = REGISTERS) -> np.ndarray:
    """n x registers: the low 32 bits of the item that reached each register first."""
    best = np.full((n, registers), np.uint64(0xFFFFFFFFFFFFFFFF))
    flat, limit = best.reshape(-1), np.full(n, np.inf)
    t, step = np.zeros(len(item)), 0
    low = item & np.uint64(0xFFFFFFFF)
    while len(item):
        step += 1
        r = mix64(item + GOLDEN * np.uint64(2 * step + 1))
        t = t - np.log1p(-((r >> np.uint64(11)).astype(np.float64) * 2.0**-53)) / weight
        live = t <= limit[doc]
        if not live.all():
            doc, item, weight, t, r, low = doc[live], item[live], weight[live], t[live], r[live], low[live]
            if not len(item):
                break
        at = (mix64(r ^ GOLDEN) % np.uint64(registers)).astype(np.int64)
        np.minimum.at(flat, doc * registers + at, (t.astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32)) | low)
        on = np.unique(doc)
        worst = best[on].max(1)
        limit[on] = np.where(worst == np.uint64(0xFFFFFFFFFFFFFFFF), np.inf, (worst >> np.uint64(32)).astype(np.uint32).view(np.float32).astype(np.float64))
    return (best & np.uint64(0xFFFFFFFF)).astype(np.uint32)


def band_keys(signature: np.ndarray) -> np.ndarray:
    parts = signature.reshape(len(signature), BANDS, ROWS).astype(np.uint64)
    key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), parts.shape[:2]).copy()
    for k in range(ROWS):
        key = mix64(key * GOLDEN + parts[:, :, k])
    return key.view(np.int64)


def bands_of(doc: np.ndarray, item: np.ndarray, seen: np.ndarray, n: int) -> list[np.ndarray]:
    """Each document's band keys: those by occurrences and, where shingles repeat, the differing ones by the bare set."""
    if not len(item):
        return [np.zeros(0, np.int64)] * n
    out = list(band_keys(signatures(doc, item, 1 + np.log(seen), n)))
    again = np.unique(doc[seen > 1])
    if len(again):
        own = np.isin(doc, again)
        plain = band_keys(signatures(np.searchsorted(again, doc[own]), item[own], np.ones(own.sum()), len(again)))
        for k, keys in zip(again.tolist(), plain, strict=True):
            out[k] = np.concatenate([out[k], keys[keys != out[k]]])
    return out


def packed_set(items: np.ndarray) -> bytes:
    return pack(np.unique(items >> np.uint64(64 - SET_BITS)))


def sets_of(sketch: DataFrame, chosen: DataFrame) -> DataFrame:
    """(node, set) of the chosen rows (a written table)."""
    if "doc" not in sketch.columns:
        return within(sketch.select("row", "node", "set"), chosen, "row").select("node", "set")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, at = utf8(b.column("text"))
            for i, j in doc_groups(at, docs=2000):
                doc, item, _ = weighted_sets(data[at[i] : at[j]], at[i : j + 1] - at[i])
                cut = np.searchsorted(doc, np.arange(j - i + 1))
                yield pa.RecordBatch.from_arrays([b.column("node").slice(i, j - i), pa.array([packed_set(item[x:y]) for x, y in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], names=["node", "set"])

    texts = sketch.select("row", "node", F.coalesce(F.col("doc.text").cast("string"), F.lit("")).alias("text"))
    return within(texts, chosen, "row").select("node", "text").mapInArrow(relieved(run), "node binary, set binary")


def sketches(docs: DataFrame, carry: bool = False) -> DataFrame:
    """Written once: row (the worker's number and a count), doc_id, node (null if the text has no words), shingles, bands, and the
    set; with carry the whole document stands in its place, and sets are made again for the candidates."""
    small_batches(docs.sparkSession)
    ident = docs["doc_id"].cast("long").alias("id")
    src = carried(docs).withColumn("id", F.col("doc.doc_id").cast("long")) if carry else docs.select(ident, text_of(docs).alias("text"))
    schema = T.StructType.fromDDL("row long, doc_id long, node binary, shingles long, set binary, bands array<long>")
    if carry:
        schema.add(src.schema["doc"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row = TaskContext.get().partitionId() << 40
        for b in batches:
            data, at = utf8(texts_of(b))
            for i, j in doc_groups(at, docs=2000):
                doc, item, seen = weighted_sets(data[at[i] : at[j]], at[i : j + 1] - at[i])
                n = j - i
                size = np.bincount(doc, minlength=n)
                cut = np.concatenate([[0], np.cumsum(size)])
                some = np.flatnonzero(size)
                keys = bands_of(doc, item, seen, n)
                bands = [None] * n
                nodes: list = [None] * n
                sets: list = [None] * n
                for k in some.tolist():
                    x = item[cut[k] : cut[k + 1]]
                    bands[k] = keys[k]
                    nodes[k] = np.array([mix64(x ^ GOLDEN).sum(), mix64(x + GOLDEN).sum() + np.uint64(len(x))], np.uint64).tobytes()
                    sets[k] = None if carry else packed_set(x)
                cols = [pa.array(np.arange(row, row + n)), b.column("id").slice(i, n), pa.array(nodes, pa.binary()), pa.array(size), pa.array(sets, pa.binary()), pa.array(bands, pa.list_(pa.int64()))]
                row += n
                yield pa.RecordBatch.from_arrays([*cols, *([b.column("doc").slice(i, n)] if carry else [])], names=["row", "doc_id", "node", "shingles", "set", "bands", *(["doc"] if carry else [])])

    return materialise(src.mapInArrow(relieved(run), schema), "sketches")


def connect(sets: list[np.ndarray], similarity: float = SIMILARITY, parts: list | None = None) -> list[tuple[int, int]]:
    """Links that join the sets into the components of the graph of all pairs of at least that Jaccard similarity. Sets of the same
    part (if given) are known to be joined already."""
    n = len(sets)
    size = np.array([len(s) for s in sets])
    if n < 2:
        return []
    owner = np.repeat(np.arange(n), size)
    _, item = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(item, kind="stable")
    holders, first = owner[order], np.concatenate([[0], np.cumsum(np.bincount(item))])
    cut = np.concatenate([[0], np.cumsum(size)])
    root = np.arange(n) if parts is None else np.unique(np.array([str(x) for x in parts]), return_inverse=True)[1]
    near_hub = np.full(n, np.inf)  # distance to a hub of the same component
    hub = np.full(n, -1)
    far: dict[int, np.ndarray] = {}  # a hub's distances to all
    links = []
    for d in range(n):
        outside = root != root[d]
        if not outside.any():
            if (root == root[0]).all():
                break
            continue
        if hub[d] >= 0 and far[hub[d]][outside].min() - near_hub[d] > 1 - similarity + 1e-9:
            continue
        own = item[cut[d] : cut[d + 1]]
        lo, hi = first[own], first[own + 1]
        spots = np.repeat(lo - np.concatenate([[0], np.cumsum(hi - lo)[:-1]]), hi - lo) + np.arange((hi - lo).sum())
        shared = np.bincount(holders[spots], minlength=n)
        jaccard = shared / (size[d] + size - shared)
        hits = np.flatnonzero((jaccard >= similarity - 1e-12) & outside)
        if hub[d] < 0 and len(far) < 64:
            far[d] = 1 - jaccard
            close = jaccard >= similarity - 1e-12
            hub[close], near_hub[close] = d, 1 - jaccard[close]
        for r in np.unique(root[hits]).tolist():
            links.append((d, int(hits[root[hits] == r][0])))
            root[root == r] = root[d]
    return links


def _links(dealt: DataFrame) -> DataFrame:
    """dealt (root, x, y, node, set, part) -> links (a, b) within each (root, x, y), between different parts."""

    def run(t: pa.Table) -> pa.Table:
        nodes = t["node"].to_pylist()
        order = sorted(range(len(nodes)), key=nodes.__getitem__)
        packed, parts = t["set"].to_pylist(), t["part"].to_pylist()
        links = connect([unpack(packed[i]) for i in order], parts=None if parts[0] is None else [parts[i] for i in order])
        return pa.table({"a": pa.array([nodes[order[i]] for i, _ in links], pa.binary()), "b": pa.array([nodes[order[j]] for _, j in links], pa.binary())})

    return dealt.groupBy("root", "x", "y").applyInArrow(run, "a binary, b binary")


def verified(clusters: DataFrame, sets: DataFrame) -> DataFrame:
    """clusters (node, root), sets (node, set) -> links (a, b) between nodes whose sets are similar; enough to give their components."""
    full = clusters.join(sets, "node")
    blocks = clusters.join(sets.select("node", F.length("set").alias("size")), "node").groupBy("root").agg(F.ceil(F.sum("size") / BLOCK_BYTES).cast("int").alias("blocks"), F.min(F.xxhash64("node")).alias("_low"))
    blocks = materialise(blocks, "blocks")
    dealt = full.join(blocks, "root").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    none = F.lit(None).cast("binary").alias("part")
    own = dealt.select("root", F.col("block").alias("x"), F.col("block").alias("y"), "node", "set", none)
    large = blocks.where("blocks > 1")
    if large.isEmpty():
        return _links(own)
    big = materialise(dealt.where("blocks > 1").select("root", "block", "blocks", "node", "set"), "large-clusters")
    # a few nodes of each large cluster, picked block by block before they are ranked
    few = big.groupBy("root", "block").agg(F.slice(F.array_sort(F.collect_set(F.when(F.pmod(F.xxhash64("node", F.lit(3)), F.lit(64)) == 0, F.col("node")))), 1, HUBS).alias("some"), F.min("node").alias("least"))
    hubs = few.groupBy("root").agg(F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.concat("some", F.array("least")))))), 1, HUBS).alias("hubs"))
    hubs = hubs.select("root", F.explode("hubs").alias("node")).join(big, ["root", "node"])
    copies = hubs.withColumn("x", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).where("x <> block")
    first = materialise(_links(own.unionByName(copies.select("root", "x", F.col("x").alias("y"), "node", "set", none))), "links")
    joined = materialise(components(first), "parts")
    told = big.join(joined.withColumnRenamed("root", "part"), "node", "left").withColumn("part", F.coalesce("part", "node"))
    open_roots = told.groupBy("root").agg(F.min("part").alias("low"), F.max("part").alias("high")).where("low <> high").select("root")
    told = materialise(told.join(open_roots, "root", "left_semi"), "open-clusters")
    pairs = told.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).where("other <> block")
    return first.unionByName(_links(pairs.select("root", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), "node", "set", "part")))


def classes(sketch: DataFrame) -> DataFrame:
    """(node, root) of the nodes that are in a class with another node."""
    one = sketch.where(F.col("node").isNotNull()).groupBy("node").agg(F.min("row").alias("row"))
    nodes = sketch.select("row", "node", "bands").join(one.select("row"), "row", "left_semi")
    bands = nodes.select("node", F.explode("bands").alias("band"), F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int").alias("salt"))
    parts = bands.groupBy("band", "salt").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("n"))
    tops = parts.groupBy("band").agg(F.min("least").alias("top"), F.sum("n").alias("all"), F.collect_list(F.struct("salt", "least", "n")).alias("parts")).where("all > 1")  # SALTS rows a band at most
    shared = materialise(tops.select("band", "top", F.explode("parts").alias("p")).select("band", "top", "p.salt", "p.least", "p.n"), "shared-bands")
    links = shared.where("least <> top").select(F.col("least").alias("a"), F.col("top").alias("b"))
    # nodes alone in their salt are its least and have their link; of the others only those whose band is shared have to move
    several = shared.where("n > 1").select("band", "salt", "least")
    moving = guarded(bands, several, "band").where("_maybe").drop("_maybe")
    inner = moving.join(several, ["band", "salt"]).where("node <> least").select(F.col("node").alias("a"), F.col("least").alias("b"))
    links = links.unionByName(inner)
    clusters = materialise(components(links), "clusters")
    chosen = materialise(one.join(clusters.select("node"), "node", "left_semi").select("row"), "chosen")
    sets = materialise(sets_of(sketch, chosen), "sets")
    return components(verified(clusters, sets))


def label(sketch: DataFrame) -> DataFrame:
    """row, doc_id, class_id, class_size, kept."""
    roots = materialise(classes(sketch), "classes")
    nodes = sketch.where(F.col("node").isNotNull()).groupBy("node").agg(F.min_by(F.struct("doc_id", "row"), F.struct(F.col("doc_id").isNull(), "doc_id", "row")).alias("top"), F.count(F.lit(1)).alias("n"))
    nodes = nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    groups = nodes.groupBy("root").agg(F.min_by("top", F.struct(F.col("top.doc_id").isNull(), F.col("top.doc_id"), F.col("top.row"))).alias("keep"), F.sum("n").alias("class_size"))
    # only nodes with company have to be met again
    groups = groups.where("class_size > 1")
    known = nodes.select("node", "root").join(groups, "root").select("node", "keep", "class_size")
    out = sketch.select("row", "doc_id", "node").join(known, "node", "left")
    alone = F.col("keep").isNull()
    return out.select("row", "doc_id", F.when(alone, F.col("doc_id")).otherwise(F.col("keep.doc_id")).alias("class_id"), F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"), (alone | (F.col("keep.row") == F.col("row"))).alias("kept"))


def op10_near_dup(spark, sf_dir: str) -> DataFrame:
    return label(sketches(documents(spark, sf_dir))).select("doc_id", "class_id", "class_size", "kept")


def keep_one(docs: DataFrame) -> DataFrame:
    """docs with one row of each class; its columns are kept, whatever their names. Texts without words (or null) all stay, as each is
    a class of its own; null ids go after all others; an empty table gives an empty one."""
    table = sketches(docs, carry=True)
    gone = materialise(label(table).where(~F.col("kept")).select("row"), "near-copies")
    return without(table.select("row", "doc"), gone, "row").select("doc.*")
