"""Substring dedup by longest-previous-factor arrays over distributed, partial suffix arrays.

A byte goes if a LENGTH-byte string that covers it also starts earlier (smaller doc_id, or earlier in the document). That is:
position i goes with the LENGTH bytes from it if its longest previous factor, LPF[i], reaches LENGTH.

Equal strings have to meet in one suffix array. Each window of LENGTH bytes is dealt by its anchor, the GRAM-byte string in it with
the least hash, so equal windows have equal anchors; windows in a row that share one travel as one run of text.
  0. texts shorter than LENGTH can't change and pass straight through; rows equal in id and text are reduced to one and a number.
  1. texts that a smaller doc_id has as a whole are set aside; they go entirely.
  2. anchors are counted, one row a part and bucket; each part is told which of its anchors occur again, and how often.
  3. the runs of these anchors are sent to suffix buckets, those of frequent anchors salted.
  4. a bucket sorts its suffixes (cut at LENGTH bytes), finds each one's previous and next smaller position in suffix order, and from
     the common prefixes with these its LPF (cut at LENGTH, as longer matches change nothing).
  5. what a salted bucket leaves is sorted once more, dealt by the window's own bytes; no key gets more than a row a salt.
  6. the parts gather the positions found and cut their texts.
Texts are shuffled once (the exchange is used three times). No group has to fit a task but the parts' own texts (about
PART_BYTES) and buckets of about BUCKET_BYTES. Messages to more than FAN buckets are dealt in two steps, so that no exchange has a block for each
pair of part and bucket.

Defined results: null text is empty; a null doc_id comes before all others; of rows equal in doc_id and text one is the first;
rows that share a doc_id but not the text are ordered by their SHA-256; an empty table gives an empty table; columns of any
name may stand beside.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.llm.common import GOLDEN, documents, materialise, mix64, pack, relieve, small_batches, squeeze, text_of, unpack, unsqueeze, utf8
from modelsweep.llm.exact_dedup import settle, within, without

LENGTH = 100
GRAM = 32
PART_BYTES = 4 << 20
BUCKET_BYTES = 16 << 20
#: Buckets that a task sends messages to at a time.
FAN = 1024
#: Bytes of messages that are sorted at a time between the two steps of a deal.
GATHER = 32 << 20
#: Occurrences of an anchor that one salt of it takes.
SALT_ROWS = 2048
#: Windows that are sorted at a time.
BATCH = 100_000
_SEGMENT = 1 << 21
_AT = np.uint64((1 << 22) - 1)
_BYTE = mix64(np.arange(1, 257, dtype=np.uint64) * GOLDEN)
_FACTORS = mix64(np.arange(301, 306, dtype=np.uint64) * GOLDEN) | np.uint64(1)


# --- suffix order and longest previous factors -------------------------------------------------------------------------


def suffix_order(windows: np.ndarray) -> np.ndarray:
    """Order of n x LENGTH windows (rows in text order) by their bytes; equal windows stay in text order."""
    return np.argsort(np.ascontiguousarray(windows).view(f"S{windows.shape[1]}").ravel(), kind="stable")


def _minima(x: np.ndarray, levels: int) -> list[np.ndarray]:
    """out[k][i]: the least of x[i] and the 2**k - 1 values after it."""
    out = [x]
    for k in range(levels):
        half = 1 << k
        out.append(np.minimum(out[-1][:-half], out[-1][half:]) if len(out[-1]) > half else out[-1][:0])
    return out


def factors(windows: np.ndarray) -> np.ndarray:
    """LPF of each window, cut at the windows' length. Rows are in text order; the neighbours that count in suffix order are the
    nearest ones before and after with a smaller position, found for all windows at once in strides of falling powers of two."""
    n, length = windows.shape
    if n < 2:
        return np.zeros(n, np.int64)
    order = suffix_order(windows).astype(np.int32)
    text = windows[order]
    same = text[1:] == text[:-1]
    common = np.where(same.all(1), length, same.argmin(1)).astype(np.int16)
    del text, same
    levels = (n - 1).bit_length()
    place, shared = _minima(order, levels), _minima(common, levels)
    out = np.zeros(n, np.int16)
    for step in (-1, 1):
        at, reach = np.arange(n, dtype=np.int32), np.full(n, length, np.int16)
        for k in range(levels, -1, -1):
            size = 1 << k
            if size > n - 1:
                continue
            go = np.flatnonzero(at >= size if step < 0 else at <= n - 1 - size)
            low = at[go] - size if step < 0 else at[go] + 1
            further = place[k][low] > order[go]
            go, low = go[further], low[further]
            reach[go] = np.minimum(reach[go], shared[k][low if step < 0 else low - 1])
            at[go] += step * size
        some = np.flatnonzero(at > 0 if step < 0 else at < n - 1)
        reach = np.minimum(reach[some], common[at[some] - 1 if step < 0 else at[some]])
        out[order[some]] = np.maximum(out[order[some]], reach)
    return out.astype(np.int64)


def reaches(windows: np.ndarray) -> np.ndarray:
    """Whether LPF reaches the windows' length. Rows are in text order."""
    return factors(windows) >= windows.shape[1]


def previous_factors(text: bytes) -> list[int]:
    """LPF of a short text, whole and not cut: for each position the longest match that starts earlier (overlaps count)."""
    n = len(text)
    order = sorted(range(n), key=lambda i: text[i:])
    before, after = [-1] * n, [-1] * n
    stack: list[int] = []
    for p in order:
        while stack and stack[-1] > p:
            after[stack.pop()] = p
        before[p] = stack[-1] if stack else -1
        stack.append(p)

    def common(i: int, j: int) -> int:
        k = 0
        while j >= 0 and i + k < n and text[i + k] == text[j + k]:
            k += 1
        return k

    return [max(common(i, before[i]), common(i, after[i])) for i in range(n)]


# --- anchors ----------------------------------------------------------------------------------------------------------


def _runs(data: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows that share an anchor: (first window, windows, anchor's hash). cuts: the segments' ends in data."""
    n = len(data) - LENGTH + 1
    if n < 1:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    h, width = _BYTE[data], 1
    for factor in _FACTORS:
        h = h[:-width] * factor + h[width:]
        width *= 2
    h = mix64(h)
    least = (h & ~_AT) | np.arange(len(h), dtype=np.uint64)
    spread, width = LENGTH - GRAM + 1, 1
    while 2 * width <= spread:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    least = np.minimum(least[: n], least[spread - width : spread - width + n])
    anchor = (least & _AT).astype(np.int64)
    segment = np.searchsorted(cuts, np.arange(n), "right")
    ok = np.arange(n) + LENGTH <= cuts[segment]
    new = np.ones(n, bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | ~ok[:-1]
    first = np.flatnonzero(new & ok)
    end = np.append(np.flatnonzero(new | ~ok), n)
    return first, end[np.searchsorted(end, first, "right")] - first, mix64(h[anchor[first]] + GOLDEN)


def _anchored(data: np.ndarray, at: np.ndarray, chosen: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For groups of the chosen texts: (bytes, first window in the bytes, windows, anchor, text's number, start in the text)."""
    segments = [(k, a, min(int(at[k + 1] - at[k]), a + _SEGMENT + LENGTH - 1)) for k in chosen.tolist() for a in range(0, int(at[k + 1] - at[k]) - LENGTH + 1, _SEGMENT)]
    i = 0
    while i < len(segments):
        j, size = i, 0
        while j < len(segments) and (j == i or size + segments[j][2] - segments[j][1] <= _SEGMENT):
            size += segments[j][2] - segments[j][1]
            j += 1
        part = segments[i:j]
        joined = np.concatenate([data[at[k] + a : at[k] + b] for k, a, b in part])
        cuts = np.cumsum([b - a for _, a, b in part])
        first, windows, anchor = _runs(joined, cuts)
        seg = np.searchsorted(cuts, first, "right")
        text, offset = np.array([p[0] for p in part]), np.array([p[1] for p in part])
        start = first - np.concatenate([[0], cuts])[seg] + offset[seg]
        yield joined, first, windows, anchor, text[seg], start
        i = j


# --- the parts' work ---------------------------------------------------------------------------------------------------

_MESSAGE = "part int, kind int, keys binary, counts binary, data binary"
_COPY, _AGAIN, _FOUND, _LEFT = range(4)


def _messages(rows: list[tuple]) -> pa.Table:
    kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
    cols = list(zip(*rows, strict=True)) if rows else [()] * 5
    return pa.table({n: pa.array(c, t) for n, c, t in zip(("part", "kind", "keys", "counts", "data"), cols, kinds, strict=True)})


def _copies(messages: pa.Table) -> set[tuple[int, bytes]]:
    own = messages.filter(pc.equal(messages["kind"], _COPY)).select(["keys", "data"])
    return {(int.from_bytes(m["keys"], "big", signed=True), m["data"]) for m in own.to_pylist()}


def _texts(t: pa.Table, messages: pa.Table) -> Iterator[tuple[pa.Table, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """The part's rows, a batch at a time: the rows, their bytes and offsets, place and tie, and which are copies."""
    gone = _copies(messages)
    for b in t.to_batches():
        if not b.num_rows:
            continue
        data, at = utf8(b.column("text"))
        place, tie = np.asarray(b.column("place")), np.asarray(b.column("tie"))
        copy = np.zeros(len(place), bool)
        if gone:
            copy[:] = [(p, s) in gone for p, s in zip(place.tolist(), b.column("sha").to_pylist(), strict=True)]
        yield b, data, at, place, tie, copy


def _relieved(run):
    """run, a function of one table, with its worker relieved at the end."""

    def tidy(t: pa.Table) -> pa.Table:
        out = run(t)
        relieve()
        return out

    return tidy


def _relieved_pair(run):
    def tidy(texts: pa.Table, messages: pa.Table) -> pa.Table:
        out = run(texts, messages)
        relieve()
        return out

    return tidy


def _by_bucket(place: np.ndarray, buckets: int) -> Iterator[tuple[int, np.ndarray]]:
    order = np.argsort(place, kind="stable")
    cut = np.searchsorted(place[order], np.arange(buckets + 1))
    for k in np.flatnonzero(np.diff(cut)).tolist():
        yield k, order[cut[k] : cut[k + 1]]


def _count_anchors(buckets: int):
    def run(texts: pa.Table, messages: pa.Table) -> pa.Table:
        if not texts.num_rows:
            return _messages([])
        part = texts["part"][0].as_py()
        held = [x[3] for _, data, at, _, _, copy in _texts(texts, messages) for x in _anchored(data, at, np.flatnonzero(~copy))]
        keys, counts = np.unique(np.concatenate(held) if held else np.zeros(0, np.uint64), return_counts=True)
        return _messages([(k, part, pack(keys[x]), squeeze(counts[x].astype("<u4")), None) for k, x in _by_bucket((keys % np.uint64(buckets)).astype(np.int64), buckets)])

    return run


def _repeated(t: pa.Table) -> pa.Table:
    """A bucket's anchors -> to each part those of its own that occur again, with their number in all parts."""
    parts = t["kind"].to_pylist()
    keys = [unpack(x.as_py()) for x in t["keys"]]
    counts = [unsqueeze(x.as_py(), "<u4").astype(np.int64) for x in t["counts"]]
    own, back = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(back, weights=np.concatenate(counts), minlength=len(own)).astype(np.int64)[back]
    out, at = [], 0
    for part, k in zip(parts, keys, strict=True):
        n = total[at : at + len(k)]
        at += len(k)
        if (again := n > 1).any():
            out.append((part, _AGAIN, pack(k[again]), squeeze(n[again].astype("<u4")), None))
    return _messages(out)


def _blob(place: np.ndarray, tie: np.ndarray, start: np.ndarray, n: np.ndarray, more: list[bytes]) -> bytes:
    parts = [squeeze(place.astype("<i8")), squeeze(tie.astype("<i8")), squeeze(start.astype("<u4")), squeeze(n.astype("<u4")), *more]
    return b"".join(len(p).to_bytes(8, "little") + p for p in parts)


def _unblob(blob: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(blob):
        n = int.from_bytes(blob[at : at + 8], "little")
        out.append(blob[at + 8 : at + 8 + n])
        at += 8 + n
    return out


def _spans(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """first[0], first[0] + 1, ... for n[0] values, then for the next."""
    return np.repeat(first - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum()) if len(n) else np.zeros(0, np.int64)


def _send_runs(buckets: int, salt_rows: int):
    def run(texts: pa.Table, messages: pa.Table) -> pa.Table:
        told = [m for m in messages.select(["kind", "keys", "counts"]).filter(pc.equal(messages["kind"], _AGAIN)).to_pylist()]
        if not texts.num_rows or not told:
            return _messages([])
        keys = np.concatenate([unpack(m["keys"]) for m in told])
        counts = np.concatenate([unsqueeze(m["counts"], "<u4") for m in told]).astype(np.int64)
        order = np.argsort(keys)
        keys, counts = keys[order], counts[order]
        out = []
        every = ((place, tie, *x) for _, data, at, place, tie, copy in _texts(texts, messages) for x in _anchored(data, at, np.flatnonzero(~copy)))
        for place, tie, joined, first, n, anchor, text, start in every:
            spot = np.minimum(np.searchsorted(keys, anchor), len(keys) - 1)
            x = np.flatnonzero(keys[spot] == anchor)
            if not len(x):
                continue
            salts = -(-counts[spot[x]] // salt_rows)
            own = mix64(place[text[x]].astype(np.uint64) * GOLDEN + (start[x] >> 16).astype(np.uint64)) % salts.astype(np.uint64)
            to = (mix64(anchor[x] + own * GOLDEN) % np.uint64(buckets)).astype(np.int64)
            for k, y in _by_bucket(to, buckets):
                z = x[y]
                letters = joined[_spans(first[z], n[z] + LENGTH - 1)]
                more = [squeeze(anchor[z]), squeeze((salts[y] > 1).astype(np.uint8)), squeeze(letters)]
                out.append((k, _LEFT, None, None, _blob(place[text[z]], tie[text[z]], start[z], n[z], more)))
        return _messages(out)

    return run


def _to_parts(place: np.ndarray, tie: np.ndarray, start: np.ndarray, parts: int) -> list[tuple]:
    """Found window starts (in text order) as ranges, a message a part."""
    if not len(place):
        return []
    new = np.ones(len(place), bool)
    new[1:] = (place[1:] != place[:-1]) | (tie[1:] != tie[:-1]) | (start[1:] != start[:-1] + 1)
    first = np.flatnonzero(new)
    n = np.diff(np.append(first, len(place)))
    to = part_of(place[first], tie[first], parts)
    return [(k, _FOUND, None, None, _blob(place[first[x]], tie[first[x]], start[first[x]], n[x], [])) for k, x in _by_bucket(to, parts)]


def part_of(place: np.ndarray, tie: np.ndarray, parts: int) -> np.ndarray:
    """The part of a row; `part_column` says the same in Spark. The tie is of the text, so rows of one id are spread."""
    return (place ^ (place >> 16) ^ tie) % parts


def part_column(parts: int) -> Column:
    return F.pmod(F.col("place").bitwiseXOR(F.shiftright("place", 16)).bitwiseXOR(F.col("tie")), F.lit(parts)).cast("int")


def _sort_runs(parts: int, buckets: int):
    """A suffix bucket: found positions go to their parts, salted first ones to the buckets of their own bytes."""

    def run(t: pa.Table) -> pa.Table:
        blobs = [_unblob(x.as_py()) for x in t["data"]]
        col = lambda k, kind: np.concatenate([unsqueeze(b[k], kind) for b in blobs])
        place, tie, start, n = col(0, "<i8"), col(1, "<i8"), col(2, "<u4").astype(np.int64), col(3, "<u4").astype(np.int64)
        anchor, salted, letters = col(4, np.uint64), col(5, np.uint8).astype(bool), col(6, np.uint8)
        del blobs
        base = np.concatenate([[0], np.cumsum(n + LENGTH - 1)])[:-1]
        order = np.argsort(anchor, kind="stable")
        ends = np.append(np.flatnonzero(np.diff(anchor[order])) + 1, len(order))
        total = np.cumsum(n[order])
        out, i = [], 0
        while i < len(order):
            done = total[i - 1] if i else 0
            fit = int(np.searchsorted(ends, np.searchsorted(total, done + BATCH, "right"), "right")) - 1
            j = int(ends[max(fit, np.searchsorted(ends, i, "right"))])  # whole anchors; one at least
            x = order[i:j]
            x = x[np.lexsort((start[x], tie[x], place[x]))]
            i = j
            owner = np.repeat(x, n[x])
            windows = np.lib.stride_tricks.sliding_window_view(letters, LENGTH)[_spans(base[x], n[x])]
            found = reaches(windows)
            begin = _spans(start[x], n[x])
            y = np.flatnonzero(found)
            out += _to_parts(place[owner[y]], tie[owner[y]], begin[y], parts)
            if (left := np.flatnonzero(~found & salted[owner])).size:
                key = _hash_windows(windows[left])
                for k, z in _by_bucket((key % np.uint64(buckets)).astype(np.int64), buckets):
                    w = left[z]
                    out.append((k, _LEFT, None, None, _blob(place[owner[w]], tie[owner[w]], begin[w], np.ones(len(w), np.int64), [squeeze(windows[w])])))
        return _messages(out)

    return run


def _hash_windows(windows: np.ndarray) -> np.ndarray:
    words = np.ascontiguousarray(np.pad(windows, ((0, 0), (0, -windows.shape[1] % 8)))).view(np.uint64)
    out = np.zeros(len(words), np.uint64)
    for k in range(words.shape[1]):
        out = mix64(out * GOLDEN + words[:, k])
    return out


def _sort_left(parts: int):
    """Windows that salted buckets left first, dealt by their bytes. Found positions pass through to their parts."""

    def run(t: pa.Table) -> pa.Table:
        rows = t.to_pylist()
        out = [(m["part"], _FOUND, None, None, m["data"]) for m in rows if m["kind"] == _FOUND]
        blobs = [_unblob(m["data"]) for m in rows if m["kind"] == _LEFT]
        del rows
        if blobs:
            col = lambda k, kind: np.concatenate([unsqueeze(b[k], kind) for b in blobs])
            place, tie, start, windows = col(0, "<i8"), col(1, "<i8"), col(2, "<u4").astype(np.int64), col(4, np.uint8).reshape(-1, LENGTH)
            key = _hash_windows(windows)
            order = np.argsort(key, kind="stable")
            ends = np.append(np.flatnonzero(np.diff(key[order])) + 1, len(order))
            i = 0
            while i < len(order):
                j = int(ends[np.searchsorted(ends, min(i + BATCH, len(order)))])
                x = order[i:j]
                x = x[np.lexsort((start[x], tie[x], place[x]))]
                y = x[reaches(windows[x])]
                out += _to_parts(place[y], tie[y], start[y], parts)
                i = j
        return _messages(out)

    return run


_RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def merged(row: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ranges [first, last) of rows' bytes as their maximal runs, in order."""
    order = np.lexsort((first, row))
    row, first, last = row[order], first[order], last[order]
    if not len(row):
        return row, first, last
    base = int(last.max()) + 1  # rows apart, so that no range of one reaches another
    far = np.maximum.accumulate(last + row * base)
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (first[1:] + row[1:] * base > far[:-1])
    at = np.flatnonzero(new)
    return row[at], first[at], far[np.append(at[1:], len(row)) - 1] - row[at] * base


def _cut_texts(with_text: bool):
    def run(texts: pa.Table, messages: pa.Table) -> pa.Table:
        row_of = {x: i for i, x in enumerate(zip(texts["place"].to_pylist(), texts["tie"].to_pylist(), strict=True))}
        rows, firsts, lasts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for blob in messages.filter(pc.equal(messages["kind"], _FOUND))["data"]:
            p, r, s, k = (unsqueeze(x, y) for x, y in zip(_unblob(blob.as_py()), ("<i8", "<i8", "<u4", "<u4"), strict=True))
            rows.append(np.array([row_of[x] for x in zip(p.tolist(), r.tolist(), strict=True)], np.int64))
            firsts.append(s.astype(np.int64))
            lasts.append(s.astype(np.int64) + k + LENGTH - 1)
        row, first, last = merged(*(np.concatenate(x) for x in (rows, firsts, lasts)))
        cut = np.searchsorted(row, np.arange(texts.num_rows + 1))
        out: dict[str, list] = {"n_bytes": [], "n_removed": [], "n_spans": [], "kept_sha256": []} | ({"kept": []} if with_text else {})
        i = 0
        for _, data, at, _, _, copy in _texts(texts, messages):
            for a, b, all_of_it in zip(at[:-1].tolist(), at[1:].tolist(), copy.tolist(), strict=True):
                mine = slice(cut[i], cut[i + 1])
                gone = [0, b - a] if all_of_it else np.stack([first[mine], last[mine]], 1).ravel().tolist()
                edges = [0, *gone, b - a]
                parts = [data[a + x : a + y] for x, y in zip(edges[::2], edges[1::2], strict=True)]
                digest = hashlib.sha256()
                for part in parts:
                    digest.update(part)
                values = [b - a, sum(gone[1::2]) - sum(gone[::2]), len(gone) // 2, digest.hexdigest()]
                if with_text:
                    values.append(b"".join(part.tobytes() for part in parts))
                for column, v in zip(out.values(), values, strict=True):
                    column.append(v)
                i += 1
        kinds = {"n_bytes": pa.int64(), "n_removed": pa.int64(), "n_spans": pa.int64(), "kept_sha256": pa.string(), "kept": pa.binary()}
        return pa.table({"doc_id": texts["doc_id"]} | {c: pa.array(v, kinds[c]) for c, v in out.items()})

    return run


def _regroup(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The messages of a coarse bucket, sorted by their own bucket a few MB at a time."""
    held, size = [], 0
    for b in batches:
        held.append(b)
        size += b.nbytes
        if size > GATHER:
            yield from pa.Table.from_batches(held).sort_by("part").to_batches()
            held, size = [], 0
    if held:
        yield from pa.Table.from_batches(held).sort_by("part").to_batches()


def remove_repeats(docs: DataFrame, with_text: bool = False, salt_rows: int = SALT_ROWS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, and with with_text the bytes that stay (kept)."""
    small_batches(docs.sparkSession)
    spark = docs.sparkSession
    place = F.coalesce(docs["doc_id"].cast("long"), F.lit(-(2**63) + 1))
    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), place.alias("place"), text_of(docs).alias("text")).withColumn("bytes", F.octet_length("text").cast("long"))
    short = src.where(F.col("bytes") < LENGTH).select("doc_id", F.col("bytes").alias("n_bytes"), F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"), *([F.col("text").cast("binary").alias("kept")] if with_text else []))
    src = src.where(F.col("bytes") >= LENGTH).withColumn("sha", F.sha2(F.col("text").cast("binary"), 256))
    # the order of SHA-256 values as a number; the row's identity as a string
    src = src.withColumn("tie", F.conv(F.substring("sha", 1, 15), 16, 10).cast("long")).withColumn("own", F.concat(F.col("place").cast("string"), F.lit(":"), F.col("sha")))
    sizes = materialise(src.select("doc_id", "place", "tie", "sha", "own", "bytes", (-F.col("place")).alias("last"), F.monotonically_increasing_id().alias("row")), "text-hashes")
    n, total = sizes.agg(F.count(F.lit(1)), F.coalesce(F.sum("bytes"), F.lit(0))).first()
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // PART_BYTES))
    buckets = max(1, min(parts, -(-total // BUCKET_BYTES)))
    settled = settle(sizes, "sha", "last", "row", n).where(F.col("group_size") > 1)
    settled = materialise(settled.groupBy("own", "doc_id", "place", "tie", "sha", "bytes").agg(F.max("kept").alias("first"), F.count(F.lit(1)).alias("n")), "copies")
    again = settled.where("n > 1").select("own")
    repeats = None
    if not again.isEmpty():  # rows equal in id and text: one goes on, the others go as a whole
        src = without(src, again, "own").unionByName(within(src, again, "own").dropDuplicates(["own"]))
        repeats = settled.where("n > 1").select("doc_id", F.explode(F.sequence(F.lit(2), F.col("n").cast("int"))).alias("k"), "bytes")
        repeats = repeats.select("doc_id", F.col("bytes").alias("n_bytes"), F.col("bytes").alias("n_removed"), F.lit(1).cast("long").alias("n_spans"), F.lit(hashlib.sha256().hexdigest()).alias("kept_sha256"), *([F.lit(b"").alias("kept")] if with_text else []))
    texts = src.withColumn("part", part_column(parts)).select("part", "doc_id", "place", "tie", F.unhex("sha").alias("sha"), "text").repartitionById(parts, F.col("part"))
    copy_messages = settled.where(~F.col("first")).select(part_column(parts).alias("part"), F.lit(_COPY).alias("kind"), F.unhex(F.lpad(F.hex("place"), 16, "0")).alias("keys"), F.lit(None).cast("binary").alias("counts"), F.unhex("sha").alias("data"))

    def meet(messages: DataFrame, work, schema: str) -> DataFrame:
        return texts.groupBy("part").cogroup(messages.repartitionById(parts, F.col("part")).groupBy("part")).applyInArrow(_relieved_pair(work), schema)

    def dealt(rows: DataFrame, n_to: int, work) -> DataFrame:
        if n_to > FAN:
            rows = rows.repartitionById(FAN, F.expr(f"part % {FAN}")).mapInArrow(_regroup, _MESSAGE)
        return rows.repartitionById(n_to, F.col("part")).groupBy("part").applyInArrow(_relieved(work), _MESSAGE)

    told = dealt(meet(copy_messages, _count_anchors(buckets), _MESSAGE), buckets, _repeated)
    runs = meet(told.unionByName(copy_messages), _send_runs(buckets, salt_rows), _MESSAGE)
    first = dealt(runs, buckets, _sort_runs(parts, buckets))
    found = dealt(first, parts, _sort_left(parts))
    out = meet(found.unionByName(copy_messages), _cut_texts(with_text), _RESULT + (", kept binary" if with_text else "")).unionByName(short)
    return out.unionByName(repeats) if repeats is not None else out


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir))
