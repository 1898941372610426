"""Benchmark decontamination: CGK embedding, bit-sampling LSH over item-sized windows, exact edit verification.

Texts are word sequences (white space apart, case of A-Z ignored); each character of a script written without spaces is a word.
An item of n words is found in a document if some stretch of the document is within floor(EDITS * n) word edits of it.

1. Windows that cannot match are passed over without loss: an item and a stretch within e edits share at least
   n - 2 - 3e three-word runs, so a window in which fewer runs belong to items of its size holds no match of that size.
2. Each other window of an item's size, at every start, is embedded by WALKS random walks (a walk reads a word, appends it and steps
   on or stays by a hash of walk, step and word), which turns edit distance into Hamming distance. TRIALS samples of BITS
   embedded positions are the LSH keys; a window that shares a key with an item of that size is a candidate.
3. Candidates are verified by exact semi-global edit distance around the window.
4. Items of fewer than LEAST words, of which step 1 proves nothing, are cut into one piece more than they may have edits. One
   piece must stand in the document unchanged: its places are looked up by hash and verified as in step 3, without loss.

Recall: with mismatch share m of the embedding, 1 - (1 - (1 - m)**BITS)**TRIALS; 0.9997 at m = 0.5, where items at the limit of
edits lie.
The benchmark is the query set: it is worked off in blocks of about BLOCK items, each broadcast (a bound, whatever its size). The
documents are scanned once and pass the blocks one after another.

Defined results: null or empty items match nothing (items of up to four words match verbatim only); null or empty documents have
no match; rows that repeat an id are rows of their own; of an item's matches in a row the nearest, then first, is reported.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from modelsweep.llm.common import GOLDEN, carried, doc_groups, documents, mix64, relieved, small_batches, text_of, texts_of, utf8, words

EDITS = 0.2
LEAST = 6
WALKS = 8
BITS = 4
TRIALS = 128
BLOCK = 5000
_MAP_LOG2 = 24
_PAD = np.uint64(0)


def allowed(n: int) -> int:
    return int(EDITS * n + 1e-9)


#: First and last code points of scripts written without spaces: Thai and Lao, Tibetan, Burmese, Khmer, Tai, Balinese, Javanese,
#: CJK with its kana, signs and full-width forms, Yi.
_NO_SPACES = np.array([(0xE00, 0xEFF), (0xF00, 0x109F), (0x1780, 0x17FF), (0x1950, 0x19FF), (0x1A20, 0x1AAF), (0x1B00, 0x1B7F), (0x2E80, 0x312F), (0x31A0, 0x4DBF), (0x4E00, 0xA4CF), (0xA980, 0xA9FF), (0xAA60, 0xAADF), (0xF900, 0xFAFF), (0xFF00, 0xFF9F), (0x1B000, 0x1B16F), (0x20000, 0x3FFFF)])
_EDGES = (_NO_SPACES + [0, 1]).ravel()


def units(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, hashes) of the words, in which each character of a script written without spaces is a word."""
    lead = np.flatnonzero(data >= 0xE0)
    if len(lead):
        size = np.where(data[lead] >= 0xF0, 4, 3)
        b = [np.concatenate([data, np.zeros(3, np.uint8)])[lead + k].astype(np.int64) & 0x3F for k in range(4)]
        point = np.where(size == 4, (b[0] & 7) << 18 | b[1] << 12 | b[2] << 6 | b[3], (b[0] & 15) << 12 | b[1] << 6 | b[2])
        own = np.searchsorted(_EDGES, point, "right") % 2 == 1
        offsets = np.concatenate([offsets, lead[own], lead[own] + size[own]])
    return words(data, offsets)


def run_of(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of the runs of n words that begin at each word."""
    out = h[: max(0, len(h) - n + 1)] * GOLDEN
    for k in range(1, n):
        out = mix64(out + h[k : k + len(out)]) * GOLDEN
    return out


def runs(h: np.ndarray) -> np.ndarray:
    """Hashes of the three-word runs that begin at each word but the last two."""
    return mix64(mix64(h[:-2] * GOLDEN + h[1:-1]) * GOLDEN + h[2:]) if len(h) > 2 else np.zeros(0, np.uint64)


def embed(rows: np.ndarray) -> np.ndarray:
    """rows x n words -> rows x WALKS x 3n embedded words."""
    count, n = rows.shape
    wide = np.concatenate([rows, np.full((count, 1), _PAD)], 1)
    at = np.zeros((count, WALKS), np.int64)
    base = np.arange(count)[:, None]
    walk = mix64(np.arange(1, WALKS + 1, dtype=np.uint64) * GOLDEN)[None, :]
    out = np.empty((count, WALKS, 3 * n), np.uint64)
    for j in range(3 * n):
        c = wide[base, at]
        out[:, :, j] = c
        step = mix64(c ^ (walk + np.uint64(j))) >> np.uint64(63)
        at = np.minimum(at + step.astype(np.int64), n)
    return out


def keys(rows: np.ndarray) -> np.ndarray:
    """rows x TRIALS LSH keys: each trial samples BITS positions of one walk."""
    n = rows.shape[1]
    e = embed(rows)
    rng = np.random.default_rng([n, 77])
    trial = np.arange(TRIALS, dtype=np.uint64)
    spots = rng.integers(0, 3 * n, (BITS, TRIALS))
    out = np.broadcast_to(mix64(np.uint64(n << 16) + trial), (len(rows), TRIALS)).copy()
    for p in spots:
        out = mix64(out * GOLDEN + e[:, np.arange(TRIALS) % WALKS, p])
    return out


def semi_global(item: np.ndarray, text: np.ndarray) -> tuple[int, int, int]:
    """(edits, start, end) of the stretch of text nearest to item; the shortest start distance first found."""
    m = len(text)
    row, begin = np.zeros(m + 1, np.int64), np.arange(m + 1)
    for i, w in enumerate(item, 1):
        cost = np.where(text == w, 0, 1)
        up, diagonal = row + 1, np.concatenate([[i], row[:-1] + cost])
        take = diagonal <= up
        new = np.where(take, diagonal, up)
        origin = np.where(take, np.concatenate([[0], begin[:-1]]), begin)
        new[0], origin[0] = i, 0
        # steps along the text: new[j] = min over k <= j of new[k] + (j - k)
        lead = new - np.arange(m + 1)
        best = np.minimum.accumulate(lead)
        source = np.maximum.accumulate(np.where(lead == best, np.arange(m + 1), 0))
        better = best + np.arange(m + 1) < new
        row = np.where(better, best + np.arange(m + 1), new)
        begin = np.where(better, origin[source], origin)
    end = int(np.argmin(row))
    return int(row[end]), int(begin[end]), end


class Items:
    """A block of benchmark items, ready to be searched for."""

    def __init__(self, rows: list[tuple[int | None, str]]):
        by_size: dict[int, list[tuple[int | None, np.ndarray]]] = {}
        short: dict[int, list[tuple[int | None, np.ndarray]]] = {}
        grams = []
        for item, text in rows:
            data = np.frombuffer(text.encode(), np.uint8)
            _, _, h = units(data, np.array([0, len(data)]))
            if len(h) >= LEAST:
                by_size.setdefault(len(h), []).append((item, h))
                grams.append(runs(h))
            elif len(h):
                short.setdefault(len(h), []).append((item, h))
        self.map = np.zeros(1 << _MAP_LOG2, bool)
        for g in grams:
            self.map[g >> np.uint64(64 - _MAP_LOG2)] = True
        self.sizes = sorted(by_size)
        self.items = by_size | short
        self.keys, self.runs = {}, {n: np.unique(np.concatenate([runs(h) for _, h in own])) for n, own in by_size.items()}
        for n, own in by_size.items():
            k = keys(np.stack([h for _, h in own])).ravel()
            order = np.argsort(k, kind="stable")
            self.keys[n] = (k[order], (order // TRIALS).astype(np.int64))
        self.least = min((self.need(n) for n in self.sizes), default=1)
        pieces: dict[int, list[tuple[int, int, int, int]]] = {}
        for n, own in short.items():
            cuts = [n * i // (allowed(n) + 1) for i in range(allowed(n) + 2)]
            for k, (_, h) in enumerate(own):
                for x, y in zip(cuts[:-1], cuts[1:], strict=True):
                    pieces.setdefault(y - x, []).append((int(run_of(h[x:y], y - x)[0]), n, k, x))
        #: By a piece's words: sorted hashes, and (item's words, item, place of the piece in it) of each.
        self.pieces = {m: (np.array([p[0] for p in own], np.uint64), [p[1:] for p in own]) for m, unsorted in pieces.items() for own in [sorted(unsorted)]}

    @staticmethod
    def need(n: int) -> int:
        return max(1, n - 2 - 3 * allowed(n))

    def matches(self, h: np.ndarray) -> list[tuple[int | None, int, int, int, int]]:
        """(item, item's words, edits, start, end) for a document's word hashes; the nearest match of each item."""
        found: dict[tuple, tuple] = {}
        self._short(h, found)
        self._long(h, found)
        return [(self.items[n][k][0], n, *best) for (n, k), best in sorted(found.items(), key=lambda x: x[1])]

    def _short(self, h: np.ndarray, found: dict) -> None:
        for m, (table, owners) in self.pieces.items():
            own = run_of(h, m)
            lo = np.searchsorted(table, own, "left")
            for p in np.flatnonzero((lo < len(table)) & (table[np.minimum(lo, len(table) - 1)] == own)).tolist():
                for i in range(lo[p], np.searchsorted(table, own[p], "right")):
                    n, k, x = owners[i]
                    if found.get((n, k), (1,))[0] == 0 and found[n, k][1] <= p - x:
                        continue  # already found unchanged, and before
                    e, item = allowed(n), self.items[n][k][1]
                    low = max(0, p - x - e)
                    edits, start, end = semi_global(item, h[low : p - x + n + e])
                    if edits <= e:
                        new = (edits, low + start, low + end)
                        found[n, k] = min(found.get((n, k), new), new)

    def _long(self, h: np.ndarray, found: dict) -> None:
        if len(h) < LEAST - 1:
            return
        run = runs(h)
        hit = np.flatnonzero(self.map[run >> np.uint64(64 - _MAP_LOG2)])
        if len(hit) < self.least:
            return
        for n in self.sizes:
            need, reach = self.need(n), n + allowed(n)
            if not (len(hit) >= need and (hit[need - 1 :] - hit[: len(hit) - need + 1] < reach).any()):
                continue
            table = self.runs[n]
            at = np.searchsorted(table, run[hit])
            own = np.zeros(len(h) + 1, np.int64)
            own[hit[table[np.minimum(at, len(table) - 1)] == run[hit]] + 1] = 1
            total = np.cumsum(own)
            first = np.arange(max(1, len(h) - n + allowed(n) + 1))
            first = first[total[np.minimum(first + reach, len(h))] - total[np.minimum(first, len(h))] >= need]
            for i in range(0, len(first), 2048):
                self._search(h, first[i : i + 2048], n, found)

    def _search(self, h: np.ndarray, at: np.ndarray, n: int, found: dict) -> None:
        wide = np.concatenate([h, np.full(n, _PAD)])
        table, item = self.keys[n]
        k = keys(wide[at[:, None] + np.arange(n)])
        lo = np.searchsorted(table, k.ravel(), "left")
        hi = np.searchsorted(table, k.ravel(), "right")
        some = np.flatnonzero(hi > lo)
        pairs = {(int(item[j]), int(at[s // TRIALS])) for s in some for j in range(lo[s], hi[s])}
        e, need = allowed(n), self.need(n)
        starts: dict[int, list[int]] = {}
        for k_item, s in sorted(pairs):
            starts.setdefault(k_item, []).append(s)
        run = runs(h)
        for k_item, own in starts.items():
            words_of = self.items[n][k_item][1]
            table = np.unique(runs(words_of))
            cuts = [0, *(i for i in range(1, len(own)) if own[i] - own[i - 1] > n), len(own)]
            for i, j in zip(cuts[:-1], cuts[1:], strict=True):  # starts close together share a stretch
                low, high = max(0, own[i] - e), own[j - 1] + n + 2 * e
                here = run[low : max(low, high - 2)]
                spot = np.minimum(np.searchsorted(table, here), len(table) - 1)
                if (table[spot] == here).sum() < need:
                    continue  # too few of the item's own runs for a match
                edits, start, end = semi_global(words_of, h[low:high])
                if edits <= e:
                    new = (edits, low + start, low + end)
                    found[n, k_item] = min(found.get((n, k_item), new), new)


def blocks(benchmark: DataFrame) -> Iterator[list[tuple[int | None, str]]]:
    """The items, a block of about BLOCK at a time."""
    n = max(1, -(-benchmark.count() // BLOCK))
    src = benchmark.select(benchmark["item_id"].cast("long").alias("id"), text_of(benchmark).alias("text"))
    return (sorted(((r["id"], r["text"]) for r in src.where(F.pmod(F.xxhash64("id", "text"), F.lit(n)) == k).collect()), key=str) for k in range(n))


def _documents(b: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(row, bytes, word starts, word ends, word hashes) of the batch's texts, places counted from the text's first byte."""
    data, at = utf8(texts_of(b))
    for i, j in doc_groups(at):
        part, own = data[at[i] : at[j]], at[i : j + 1] - at[i]
        s, e, h = units(part, own)
        cut = np.searchsorted(s, own)
        for k in range(j - i):
            x = slice(cut[k], cut[k + 1])
            yield i + k, part[own[k] : own[k + 1]], s[x] - own[k], e[x] - own[k], h[x]


_OUT = ["doc_id", "item_id", "item_words", "edits", "start", "end"]


def find(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """A row for each document and item found in it: doc_id, item_id, item_words, edits, start, end (code points of the text,
    from its first word's start to its last one's end)."""
    spark = docs.sparkSession
    small_batches(spark)
    every = docs.select(docs["doc_id"].cast("long").alias("id"), text_of(docs).alias("text"), F.array().cast("array<array<bigint>>").alias("found"))
    *others, last = blocks(benchmark)

    def matches(batch: pa.RecordBatch, items: Items) -> Iterator[tuple[int, list[int]]]:
        """(row, [item, words, edits, start, end])"""
        for row, text, s, e, h in _documents(batch):
            for item, n, edits, x, y in items.matches(h):
                yield row, [item, n, edits, *(len(text[:p].tobytes().decode("utf-8", "replace")) for p in (s[x], e[y - 1]))]

    for rows in others:  # all blocks but the last hand texts on with what they found
        shared = spark.sparkContext.broadcast(Items(rows))

        def more(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in batches:
                found = b.column("found").to_pylist()
                for row, m in matches(b, shared.value):
                    found[row].append(m)
                yield pa.RecordBatch.from_arrays([b.column("id"), b.column("text"), pa.array(found, pa.list_(pa.list_(pa.int64())))], names=["id", "text", "found"])

        every = every.mapInArrow(relieved(more), every.schema)
    shared = spark.sparkContext.broadcast(Items(last))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column("id").to_pylist()
            got = [(ids[row], *m) for row, own in enumerate(b.column("found").to_pylist()) for m in own] + [(ids[row], *m) for row, m in matches(b, shared.value)]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*got, strict=True)] if got else [pa.array([], pa.int64())] * 6, names=_OUT)

    return every.mapInArrow(relieved(run), ", ".join(f"{c} long" for c in _OUT))


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without the rows in which an item was found; its columns are kept, whatever their names. Null and empty texts stay, as do
    null ids; rows that repeat are judged each; an empty table or benchmark takes nothing away. No shuffle."""
    spark = docs.sparkSession
    small_batches(spark)
    out = carried(docs)
    schema = out.schema
    for rows in blocks(benchmark):
        shared = spark.sparkContext.broadcast(Items(rows))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            items = shared.value
            for b in batches:
                yield b.filter(pa.array([not items.matches(h) for *_, h in _documents(b)], pa.bool_()))

        out = out.mapInArrow(relieved(run), schema)
    return out.select("doc.*")


def op6_decontamination(spark, sf_dir: str) -> DataFrame:
    return find(documents(spark, sf_dir), documents(spark, sf_dir, "benchmark")).withColumn("contaminated", F.lit(True))
