"""Interpolated modified Kneser-Ney n-gram model of any order, counted in Spark and kept as sorted hash arrays that workers map into memory.

Counting (already summed and packed in each shuffle):
  1. words of the training texts -> word files by hash range: sorted 64-bit hashes and counts. A word's number is its place.
  2. n-grams of word numbers -> gram files of the highest order. They are dealt by their second word, and if that is frequent by a
     salt of their first, so that all n-grams of a context lie in one bucket, whose sums are the context's own; those of one
     suffix do too, or leave a partial number for each salt. A bucket sends its suffixes, with the number of words seen before
     each, to the buckets of the next lower order, and so on down to pairs.
  3. what each bucket of pairs says of its words (followers seen once, twice, more; all; predecessors) -> summed by word range.
A gram file holds, sorted by hash, a table of the hashes' first bits, 32 bits more, and the counts in a byte (larger ones aside); a
context file the same for contexts that were seen twice or more, as all others have one follower, seen once.
Discounts come from counts of counts over all data, order by order. Scoring maps these files and asks them for all tokens of a
group of texts at once.

A text is its words [^ \\t-\\r]+ (case of A-Z ignored) and one end; order - 1 begin marks stand before the first word. Counts of the highest
order are occurrences, those of lower ones distinct words before; below single words is the uniform distribution over all
words, the end and one unknown word. An unseen n-gram is taken for a seen one with chance 2**-26.

Files hold about FILE_GRAMS n-grams, whatever the partitions of the input; more than FAN of them are dealt to in two steps.

Defined results: null text is empty (its end alone is scored); no training rows: every probability is 1; null ids are trained
on, and held_out is false for them; a repeated row counts as often as it stands there; columns of any name may stand beside.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from modelsweep.llm.common import GOLDEN, crc_bucket, doc_groups, documents, map_file, materialise, mix64, pack, put_file, relieve, relieved, small_batches, squeeze, text_of, unpack, unsqueeze, utf8, words, work_path

ORDER = 3
MOST_FILES = 1 << 16
#: Tokens that a counting task gathers before it sums and sends them on.
GATHER = 1_500_000
FILE_GRAMS = 2_000_000
#: Occurrences of a second word that one salt of it takes.
SALT_TOKENS = 1_000_000
#: Buckets that a task sends messages to at a time.
FAN = 1024
_BIG = 255


def _sums(keys: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, sorted, and the sum of counts (ones if not given) of each."""
    if counts is None:
        return np.unique(keys, return_counts=True)
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    return keys[first], np.add.reduceat(counts, first) if len(first) else counts


def _bucket(hashes: np.ndarray, bits: int) -> np.ndarray:
    return (hashes >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(hashes), np.int64)


def _texts(b: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Groups of the batch's texts: first row, row after the last, word hashes, document of each word (from 0)."""
    data, at = utf8(b.column("text"))
    for i, j in doc_groups(at):
        own = at[i : j + 1] - at[i]
        s, _, h = words(data[at[i] : at[j]], own)
        yield i, j, h, np.searchsorted(own, s, "right") - 1


def _send(keys: np.ndarray, counts: np.ndarray, place: np.ndarray, files: int) -> pa.RecordBatch:
    """One row a bucket: sorted keys packed, counts."""
    order = np.argsort(place, kind="stable")
    cut = np.searchsorted(place[order], np.arange(files + 1))
    rows = [(k, pack(keys[x]), squeeze(counts[x].astype("<u4"))) for k in range(files) if len(x := order[cut[k] : cut[k + 1]])]
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary()), pa.array([r[2] for r in rows], pa.binary())], names=["bucket", "keys", "counts"])


_SENT = "bucket int, keys binary, counts binary"


def _received(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    keys = np.concatenate([unpack(x.as_py()) for x in t["keys"]])
    return _sums(keys, np.concatenate([unsqueeze(x.as_py(), "<u4") for x in t["counts"]]).astype(np.int64))


class Words:
    """The word files, mapped: hashes to numbers and counts."""

    def __init__(self, uri: str, bits: int, sizes: list[int]):
        self.uri, self.bits, self.sizes = uri, bits, sizes
        self.base = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        self.total = int(self.base[-1])
        self.hash: dict[int, np.ndarray] = {}

    def numbers(self, h: np.ndarray) -> np.ndarray:
        """Word numbers, -1 for unknown words."""
        if not len(h):
            return np.zeros(0, np.int64)
        own, back = np.unique(h, return_inverse=True)
        out = np.full(len(own), -1, np.int64)
        place = _bucket(own, self.bits)
        for k in np.unique(place).tolist():
            if not self.sizes[k]:
                continue
            if k not in self.hash:
                self.hash[k] = map_file(f"{self.uri}/words-{k:06d}.hash", "<u8")
            x = slice(*np.searchsorted(place, [k, k + 1]))
            at = np.minimum(np.searchsorted(self.hash[k], own[x]), self.sizes[k] - 1)
            out[x] = np.where(self.hash[k][at] == own[x], self.base[k] + at, -1)
        return out[back]

    def table(self, numbers: np.ndarray, kinds: tuple[str, ...], cache: dict) -> np.ndarray:
        """What the files of each kind (4-byte integers by word) say for word numbers >= 0, a column a kind; the marks' file stands after
        the words'."""
        own, back = np.unique(numbers, return_inverse=True)
        got = np.zeros((len(own), len(kinds)), np.int64)
        place = np.searchsorted(self.base[1:], own, "right")
        for k in np.unique(place).tolist():
            x = slice(*np.searchsorted(place, [k, k + 1]))
            for c, kind in enumerate(kinds):
                if (kind, k) not in cache:
                    cache[kind, k] = map_file(f"{self.uri}/words-{k:06d}.{kind}", "<u4")
                got[x, c] = cache[kind, k][own[x] - self.base[k]]
        return got[back]

    def values(self, numbers: np.ndarray, kind: str, cache: dict) -> np.ndarray:
        return self.table(numbers, (kind,), cache)[:, 0]


def count_words(train: DataFrame, uri: str, bits: int) -> tuple[list[int], int, int]:
    """Write the word files; (sizes of the files, word tokens, texts)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in batches:
            for _, _, h, _ in _texts(b):
                held.append(np.unique(h, return_counts=True))
                n += len(held[-1][0])
                if n > GATHER:
                    keys, counts = _sums(np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held]))
                    yield _send(keys, counts, _bucket(keys, bits), 1 << bits)
                    held, n = [], 0
        if held:
            keys, counts = _sums(np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held]))
            yield _send(keys, counts, _bucket(keys, bits), 1 << bits)

    def write(t: pa.Table) -> pa.Table:
        k = t["bucket"][0].as_py()
        keys, counts = _received(t)
        put_file(f"{uri}/words-{k:06d}.hash", keys.astype("<u8").tobytes())
        put_file(f"{uri}/words-{k:06d}.count", np.minimum(counts, 2**32 - 1).astype("<u4").tobytes())
        return pa.table({"bucket": pa.array([k], pa.int32()), "n": [len(keys)], "tokens": [int(counts.sum())]})

    got = {r["bucket"]: (r["n"], r["tokens"]) for r in train.mapInArrow(count, _SENT).groupBy("bucket").applyInArrow(write, "bucket int, n long, tokens long").collect()}  # a row a file
    return [got.get(k, (0, 0))[0] for k in range(1 << bits)], sum(x[1] for x in got.values()), train.count()


# --- n-grams ------------------------------------------------------------------------------------------------------------


def _grams(numbers: np.ndarray, doc: np.ndarray, docs: int, total: int, order: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """(columns of all tokens' n-grams, the token last; each token's place in its text; its document). The begin mark is number
    `total`, the end `total` + 1; unknown words stay -1."""
    n = np.bincount(doc, minlength=docs) if len(doc) else np.zeros(docs, np.int64)
    stop = np.cumsum(n + 1) - 1
    token = np.full(len(numbers) + docs, total + 1, np.int64)
    inner = np.ones(len(token), bool)
    inner[stop] = False
    token[inner] = numbers
    of = np.repeat(np.arange(docs), n + 1)
    place = np.arange(len(token)) - np.repeat(stop - n, n + 1)
    columns = [token]
    for k in range(1, order):
        before = np.full(len(token), total, np.int64)
        before[k:] = np.where(place[k:] >= k, token[:-k], total)
        columns.insert(0, before)
    return columns, place, of


def gram_hash(columns: list[np.ndarray]) -> np.ndarray:
    out = np.zeros(len(columns[0]), np.uint64)
    for c in columns:
        out = mix64(out * GOLDEN + c.astype(np.uint64) + np.uint64(1))
    return out


def _order_of(columns: list[np.ndarray]) -> np.ndarray:
    """By all words from the second on, then by the first: n-grams with one suffix stand together, and equal ones do."""
    parts = [c.astype(np.uint64) for c in (*columns[1:], columns[0])]
    keys = [(a << np.uint64(32)) | b for a, b in zip(parts[::2], parts[1::2], strict=False)] + parts[len(parts) // 2 * 2 :]
    return np.lexsort(keys[::-1]) if len(keys) > 1 else np.argsort(keys[0])


def _distinct(columns: list[np.ndarray], counts: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct n-grams in that order, and the sums of their counts."""
    order = _order_of(columns)
    columns = [c[order] for c in columns]
    new = np.zeros(len(order), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    first = np.flatnonzero(new)
    return [c[first] for c in columns], np.add.reduceat(counts[order], first) if len(first) else counts[:0]


def _blob(columns: list[np.ndarray], counts: np.ndarray) -> bytes:
    """Columns of numbers (the second one sorted, so as differences) and counts, as byte planes, compressed."""
    made = []
    for k, c in enumerate([*columns, counts]):
        x = c.astype(np.uint32)
        if k == 1:
            x = np.diff(x, prepend=np.uint32(0))
        made.append(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 4).T).tobytes())
    return len(counts).to_bytes(8, "little") + pa.compress(b"".join(made), codec="zstd", asbytes=True)


def _unblob(blob: bytes, order: int) -> tuple[list[np.ndarray], np.ndarray]:
    n = int.from_bytes(blob[:8], "little")
    raw = np.frombuffer(pa.decompress(blob[8:], decompressed_size=4 * n * (order + 1), codec="zstd", asbytes=True), np.uint8)
    out = [np.ascontiguousarray(x.T).view("<u4").ravel().astype(np.int64) for x in raw.reshape(order + 1, 4, n)]
    out[1] = np.cumsum(out[1])
    return out[:-1], out[-1]


class Dealer:
    """The buckets of n-grams."""

    def __init__(self, files: int, vocabulary: Words, texts: int):
        self.files, self.words, self.texts, self.cache = files, vocabulary, texts, {}

    def counts(self, numbers: np.ndarray) -> np.ndarray:
        """Training counts of words; those of begin and end are the number of texts; 0 for unknown ones."""
        out = np.zeros(len(numbers), np.int64)
        inner = (numbers >= 0) & (numbers < self.words.total)
        out[inner] = self.words.values(numbers[inner], "count", self.cache)
        out[numbers >= self.words.total] = self.texts
        return out

    def bucket(self, columns: list[np.ndarray], second: np.ndarray | None = None) -> np.ndarray:
        """second: training counts of the second words, if they are at hand."""
        if len(columns) == 2:
            return (mix64(gram_hash(columns) + GOLDEN) % np.uint64(self.files)).astype(np.int64)
        if second is None:
            second = self.counts(columns[1])
        salts = np.maximum(1, -(-second // SALT_TOKENS)).astype(np.uint64)
        salt = mix64(columns[0].astype(np.uint64) * GOLDEN + np.uint64(7)) % salts
        return (mix64(columns[1].astype(np.uint64) * GOLDEN + salt) % np.uint64(self.files)).astype(np.int64)

    def send(self, columns: list[np.ndarray], counts: np.ndarray, coarse: bool) -> list[tuple[int, bytes]]:
        """A message a bucket, or with coarse one for each FAN-th part of all buckets; n-grams are in their order."""
        place = self.bucket(columns)
        if coarse and self.files > FAN:
            place = place % FAN
        order = np.argsort(place, kind="stable")
        cut = np.flatnonzero(np.diff(place[order], prepend=-1)).tolist() + [len(order)]
        return [(int(place[order[a]]), _blob([c[order[a:b]] for c in columns], counts[order[a:b]])) for a, b in zip(cut[:-1], cut[1:], strict=True)]


_GRAMS = "bucket int, data binary"


def _gram_batch(rows: list[tuple[int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary())], names=["bucket", "data"])


class _Shared:
    """What tasks need to open the vocabulary and to deal n-grams."""

    def __init__(self, vocabulary: Words, files: int, texts: int):
        self.words, self.files, self.texts = (vocabulary.uri, vocabulary.bits, vocabulary.sizes), files, texts

    def dealer(self) -> Dealer:
        return Dealer(self.files, Words(*self.words), self.texts)


def _refine(shared, order: int):
    """Messages to coarse buckets, put together for their own ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer, held, n = shared.value.dealer(), [], 0

        def flush():
            columns, counts = _distinct([np.concatenate([x[0][k] for x in held]) for k in range(order)], np.concatenate([x[1] for x in held]))
            return _gram_batch(dealer.send(columns, counts, False))

        for b in batches:
            for data in b.column("data").to_pylist():
                held.append(_unblob(data, order))
                n += len(held[-1][1])
                if n > 4 * GATHER:
                    yield flush()
                    held, n = [], 0
        if held:
            yield flush()

    return run


def count_grams(train: DataFrame, order: int, shared) -> DataFrame:
    """Messages with the n-grams of the texts: bucket, data."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer, held, n = shared.value.dealer(), [], 0

        def flush():
            columns = [np.concatenate([x[k] for x in held]) for k in range(order)]
            return _gram_batch(dealer.send(*_distinct(columns, np.ones(len(columns[0]), np.int64)), True))

        for b in batches:
            for i, j, h, doc in _texts(b):
                held.append([c.astype(np.uint32) for c in _grams(dealer.words.numbers(h), doc, j - i, dealer.words.total, order)[0]])
                n += len(held[-1][0])
                if n > GATHER:
                    yield flush()
                    held, n = [], 0
        if held:
            yield flush()

    return train.mapInArrow(relieved(count), _GRAMS)


def _write_table(uri: str, h: np.ndarray, columns: list[np.ndarray]) -> None:
    """One file: n, bits of the first table, rows and places of large values; large values; the table; 32 bits more; a byte a column."""
    order = np.argsort(h)
    h, bits = h[order], max(1, min(24, len(h).bit_length() - 5))
    prefix = (h >> np.uint64(64 - bits)).astype(np.int64)
    start = np.searchsorted(prefix, np.arange((1 << bits) + 1)).astype("<u4")
    rest = ((h << np.uint64(bits)) >> np.uint64(32)).astype("<u4")
    small, large = [], []
    for k, c in enumerate(columns):
        c = c[order]
        at = np.flatnonzero(c >= _BIG)
        large.append(np.stack([at * len(columns) + k, c[at]], 1))
        small.append(np.minimum(c, _BIG).astype(np.uint8))
    big = np.concatenate(large)
    big = big[np.argsort(big[:, 0])].astype("<u8")
    parts = [np.array([len(h), bits, len(big), len(columns)], "<u8"), big, start, rest, *small]
    put_file(uri, b"".join(p.tobytes() for p in parts))


class _Table:
    """Such a file, mapped."""

    def __init__(self, uri: str):
        raw = map_file(uri, np.uint8)
        n, bits, large, columns = (int(x) for x in raw[:32].view("<u8"))
        at = 32
        self.big = raw[at : at + 16 * large].view("<u8").reshape(large, 2)
        at += 16 * large
        self.start = raw[at : at + 4 * ((1 << bits) + 1)].view("<u4")
        at += 4 * ((1 << bits) + 1)
        self.rest = raw[at : at + 4 * n].view("<u4")
        at += 4 * n
        self.values, self.bits, self.n = raw[at : at + n * columns].reshape(columns, n), bits, n

    def find(self, h: np.ndarray) -> np.ndarray:
        """Rows of hashes, -1 for those that are not there."""
        prefix = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        want = ((h << np.uint64(self.bits)) >> np.uint64(32)).astype("<u4")
        lo, end = self.start[prefix].astype(np.int64), self.start[prefix + 1].astype(np.int64)
        at, longest = lo.copy(), int((end - lo).max(initial=0))
        for k in range(longest.bit_length() - 1, -1, -1):  # the first row of the range that is not less, found bit by bit for all at once
            ahead = at + (1 << k)
            ahead[(ahead > end) | (self.rest.take(ahead - 1, mode="clip") >= want)] = 0
            np.maximum(at, ahead, out=at)
        at[(at >= end) | (self.rest.take(at, mode="clip") != want)] = -1
        return at

    def value(self, rows: np.ndarray, column: int) -> np.ndarray:
        out = self.values[column][rows].astype(np.int64)
        if (big := np.flatnonzero(out == _BIG)).size:
            key = (rows[big] * len(self.values) + column).astype(np.uint64)
            out[big] = self.big[np.searchsorted(self.big[:, 0], key), 1].astype(np.int64)
        return out


#: What word files say beside counts: followers seen once, twice and more, their counts in all, predecessors.
KINDS = ("once", "twice", "more", "follow", "before")
_DONE = ", ".join(f"n{c} long" for c in range(1, 5))


def write_grams(messages: DataFrame, order: int, uri: str, shared) -> DataFrame:
    """Write the gram files and the context files of an order. Returns messages for the next lower order, or of words after pairs, and
    counts of counts n1..n4; written."""

    def write(t: pa.Table) -> pa.Table:
        dealer, k = shared.value.dealer(), t["bucket"][0].as_py()
        got = [_unblob(x.as_py(), order) for x in t["data"]]
        columns, counts = _distinct([np.concatenate([x[0][j] for x in got]) for j in range(order)], np.concatenate([x[1] for x in got]))
        del got
        _write_table(f"{uri}/grams{order}-{k:08d}.bin", gram_hash(columns), [counts])
        if order > 2:
            h = gram_hash(columns[:-1])
            by = np.argsort(h, kind="stable")
            first = np.flatnonzero(np.diff(h[by], prepend=~h[by[:1]]))
            c = counts[by]
            total = np.add.reduceat(c, first)
            more = np.flatnonzero(total > 1)
            sums = [total] + [np.add.reduceat(x.astype(np.int64), first) for x in (c == 1, c == 2, c >= 3)]
            _write_table(f"{uri}/contexts{order}-{k:08d}.bin", h[by][first][more], [x[more] for x in sums])
            del h, by, c, sums
            new = np.zeros(len(counts), bool)
            new[:1] = True
            for x in columns[1:]:
                new[1:] |= x[1:] != x[:-1]
            at = np.flatnonzero(new)
            suffix, before = [x[at] for x in columns[1:]], np.diff(np.append(at, len(counts)))
            again = _order_of(suffix)
            rows = dealer.send([x[again] for x in suffix], before[again], True)
        else:
            own = dealer.words
            numbers = np.concatenate([columns[0], columns[0], columns[1]]).astype(np.uint64)
            kind = np.concatenate([np.minimum(counts, 3) - 1, np.full(len(counts), 3), np.full(len(counts), 4)]).astype(np.uint64)
            weight = np.concatenate([np.ones(len(counts), np.int64), counts, np.ones(len(counts), np.int64)])
            code, n = _sums((numbers << np.uint64(3)) | kind, weight)
            place = np.searchsorted(own.base[1:], (code >> np.uint64(3)).astype(np.int64), "right")
            cut = np.searchsorted(place, np.arange(len(own.sizes) + 2))
            rows = [(w, b"".join(len(x).to_bytes(8, "little") + x for x in (pack(code[cut[w] : cut[w + 1]]), squeeze(n[cut[w] : cut[w + 1]].astype("<u8"))))) for w in range(len(own.sizes) + 1) if cut[w] < cut[w + 1]]
        out = {"bucket": pa.array([r[0] for r in rows], pa.int32()), "data": pa.array([r[1] for r in rows], pa.binary())}
        for c in range(1, 5):
            out[f"n{c}"] = pa.array([int((counts == c).sum())] + [0] * (len(rows) - 1), pa.int64())
        del columns, counts
        relieve()
        return pa.table(out)

    if shared.value.files > FAN:
        messages = messages.repartitionById(FAN, messages["bucket"]).mapInArrow(relieved(_refine(shared, order)), _GRAMS)
    return materialise(messages.repartitionById(shared.value.files, messages["bucket"]).groupBy("bucket").applyInArrow(write, f"{_GRAMS}, {_DONE}"), f"grams-{order}")


def sum_words(parts: DataFrame, uri: str, vocabulary: Words) -> dict[str, int]:
    """Write each word's sums; returns the counts of counts of predecessors t1..t4, how many words have 3 or more, and all."""
    shared = parts.sparkSession.sparkContext.broadcast((vocabulary.uri, vocabulary.bits, vocabulary.sizes))

    def write(t: pa.Table) -> pa.Table:
        own, k = Words(*shared.value), t["bucket"][0].as_py()
        size = own.sizes[k] if k < len(own.sizes) else 2
        table = np.zeros((size, len(KINDS)), np.int64)
        for data in t["data"]:
            blob = data.as_py()
            n = int.from_bytes(blob[:8], "little")
            code, counts = unpack(blob[8 : 8 + n]), unsqueeze(blob[16 + n :], "<u8")
            table[(code >> np.uint64(3)).astype(np.int64) - own.base[k], (code & np.uint64(7)).astype(np.int64)] += counts.astype(np.int64)
        for c, kind in enumerate(KINDS):
            put_file(f"{uri}/words-{k:06d}.{kind}", np.minimum(table[:, c], 2**32 - 1).astype("<u4").tobytes())
        before = table[:, KINDS.index("before")]
        return pa.table({f"t{c}": [int((before == c).sum())] for c in range(1, 5)} | {"three": [int((before >= 3).sum())], "all": [int(before.sum())]})

    names = ["t1", "t2", "t3", "t4", "three", "all"]
    row = parts.select("bucket", "data").groupBy("bucket").applyInArrow(write, ", ".join(f"`{c}` long" for c in names)).agg(*[F.sum(c).alias(c) for c in names]).first()
    return {c: row[c] or 0 for c in names}


def discounts(n1: int, n2: int, n3: int, n4: int) -> np.ndarray:
    """Discounts of counts 0, 1, 2 and 3 or more. Where a count of counts is missing, half of one."""
    if not n1 or not n2:
        return np.array([0, 0.5, 0.5, 0.5])
    y = n1 / (n1 + 2 * n2)
    d = [0, 1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 0.5]
    return np.array([0, *(float(np.clip(x, 0.01, k - 0.01)) for k, x in enumerate(d[1:], 1))])


class Model:
    """The model's constants and the places of its files; opened by workers. discounts: by order, from 2 on."""

    def __init__(self, uri: str, vocabulary: Words, files: int, tokens: int, texts: int, order: int, found: dict[int, np.ndarray], before: dict[str, int]):
        self.uri, self.bits, self.sizes, self.files, self.texts, self.order = uri, vocabulary.bits, vocabulary.sizes, files, texts, order
        self.tokens = tokens + texts
        self.types = sum(self.sizes) + (texts > 0)
        self.discounts = found
        self.first = discounts(*(before[f"t{c}"] for c in range(1, 5)))
        self.mass = before["all"]
        self.left = float(self.first[1] * before["t1"] + self.first[2] * before["t2"] + self.first[3] * before["three"])


class Scorer:
    def __init__(self, model: Model):
        self.m, self.words, self.cache, self.tables = model, Words(model.uri, model.bits, model.sizes), {}, {}
        self.dealer = Dealer(model.files, self.words, model.texts)

    def _ask(self, name: str, bucket: np.ndarray, h: np.ndarray, columns: int) -> list[np.ndarray]:
        """What the files of a name say of hashes: whether they are there, and their columns (0 if not)."""
        spread = np.uint64(max(1, self.m.files.bit_length()))
        order = np.argsort((bucket.astype(np.uint64) << (np.uint64(64) - spread)) | (h >> spread))
        bucket, h = bucket[order], h[order]
        out = [np.zeros(len(h), bool), *(np.zeros(len(h), np.int64) for _ in range(columns))]
        cut = np.flatnonzero(np.diff(bucket, prepend=-1)).tolist() + [len(h)]
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            key = (name, int(bucket[a]))
            if key not in self.tables:
                try:
                    self.tables[key] = _Table(f"{self.m.uri}/{name}-{key[1]:08d}.bin")
                except OSError:
                    self.tables[key] = None  # nothing fell into that bucket
            if (table := self.tables[key]) is None or not table.n:
                continue
            rows = table.find(h[a:b])
            hit = np.flatnonzero(rows >= 0)
            at = order[a:b][hit]
            out[0][at] = True
            for k in range(columns):
                out[k + 1][at] = table.value(rows[hit], k)
        return out

    def _marks(self) -> np.ndarray:
        """What the word files say of begin and end, a row each."""
        if "marks" not in self.cache:
            self.cache["marks"] = self.words.table(np.array([self.words.total, self.words.total + 1]), KINDS, self.cache)
        return self.cache["marks"]

    def look(self, h: np.ndarray, doc: np.ndarray, docs: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
        """_grams of the words with these hashes, and the statistics of their tokens, a row each for the training count and KINDS; zeros
        for unknown words. Every word is looked up once."""
        own, back = np.unique(h, return_inverse=True)
        numbers = self.words.numbers(own)
        columns, place, of = _grams(numbers[back], doc, docs, self.words.total, self.m.order)
        stats = np.zeros((1 + len(KINDS), len(place)), np.int64)
        if self.m.tokens:
            known, found = numbers >= 0, np.zeros((1 + len(KINDS), len(own)), np.int64)
            found[:, known] = self.words.table(numbers[known], ("count", *KINDS), self.cache).T
            last = columns[-1] > self.words.total
            inner = np.flatnonzero(~last)
            for row, x in zip(stats, found, strict=True):
                row[inner] = x[back]
            stats[:, last] = np.array([self.m.texts, *self._marks()[1]])[:, None]
        return columns, place, of, stats

    def probability(self, columns: list[np.ndarray], place: np.ndarray, stats: np.ndarray) -> np.ndarray:
        """Interpolated probability of each token after the words before it (word numbers, -1 unknown)."""
        m, token, counts = self.m, columns[-1], stats[0]
        if not m.tokens:
            return np.ones(len(token))
        before = stats[1 + KINDS.index("before")]
        p = (np.maximum(before - m.first[np.minimum(before, 3)], 0) + m.left / (m.types + 1)) / m.mass
        seen = np.ones(len(token), bool)  # whether the n-gram of the order before is there
        for k in range(2, m.order + 1):
            own, d = columns[-k:], m.discounts[k]
            if k == 2:  # the word before is the token one place back, or the begin mark
                first, back = place == 0, np.empty((len(KINDS) - 1, len(token)), np.int64)
                back[:, 1:] = stats[1:-1, :-1]
                back[:, first] = self._marks()[0][:-1, None]
                once, twice, more, total = back
                second = None
            else:
                total, once, twice, more = (np.zeros(len(token), np.int64) for _ in range(4))
                there = np.empty(len(token), bool)  # a context is the n-gram of the order before that ends at the word before
                there[1:] = seen[:-1]
                there[place == 0] = m.texts > 0
                total[there], once[there] = 1, 1
                second = np.zeros(len(token), np.int64)
                back = k - 2  # the second word stands so many places back
                second[back:] = counts[: len(counts) - back] if back else counts
                second[place < back] = m.texts
                at = np.flatnonzero(there)
                found, *sums = self._ask(f"contexts{k}", self.dealer.bucket([c[at] for c in own], second[at]), gram_hash([c[at] for c in own[:-1]]), 4)
                for out, x in zip((total, once, twice, more), sums, strict=True):
                    out[at[found]] = x[found]
            at = np.flatnonzero((total > 0) & (token >= 0))
            c, seen = np.zeros(len(token), np.int64), np.zeros(len(token), bool)
            seen[at], c[at] = self._ask(f"grams{k}", self.dealer.bucket([x[at] for x in own], None if second is None else second[at]), gram_hash([x[at] for x in own]), 1)
            at = np.flatnonzero(total > 0)
            gamma = (d[1] * once[at] + d[2] * twice[at] + d[3] * more[at]) / total[at]
            p[at] = np.maximum(c[at] - d[np.minimum(c[at], 3)], 0) / total[at] + gamma * p[at]
        return p


def train(docs: DataFrame, uri: str, order: int = ORDER) -> Model:
    """Count the model over the rows of docs (column text)."""
    if order < 2:
        raise ValueError("the least order is 2")
    small_batches(docs.sparkSession)
    spark, docs = docs.sparkSession, docs.select(text_of(docs).alias("text"))
    bits = min(MOST_FILES, max(1, docs.rdd.getNumPartitions())).bit_length() - 1
    sizes, tokens, texts = count_words(docs, uri, bits)
    if sum(sizes) + 2 >= 1 << 32:
        raise ValueError("more distinct words than 32-bit numbers can name")
    vocabulary, files = Words(uri, bits, sizes), max(1, -(-(tokens + texts) // FILE_GRAMS))
    shared = spark.sparkContext.broadcast(_Shared(vocabulary, files, texts))
    found, messages = {}, count_grams(docs, order, shared)
    for k in range(order, 1, -1):
        messages = write_grams(messages, k, uri, shared)
        found[k] = discounts(*(x or 0 for x in messages.agg(*[F.sum(f"n{c}") for c in range(1, 5)]).first()))
        spark._jvm.System.gc()  # shuffle files of the order above go once nothing refers to them
    return Model(uri, vocabulary, files, tokens, texts, order, found, sum_words(messages, uri, vocabulary))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, n_tokens, n_known, base_score, score of every whole text; perplexity is 10 ** (-score / n_tokens)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = Scorer(shared.value)
        m = s.m
        for b in batches:
            for i, j, h, doc in _texts(b):
                columns, place, of, stats = s.look(h, doc, j - i)
                c = stats[0]
                base = np.log10((c + 0.1) / (m.tokens + 0.1 * (m.types + 1)))
                own = np.log10(s.probability(columns, place, stats))
                add = lambda x, of=of, n=j - i: np.bincount(of, weights=x, minlength=n)
                yield pa.RecordBatch.from_arrays([b.column("id").slice(i, j - i), pa.array(np.bincount(of, minlength=j - i)), pa.array(add(c > 0).astype(np.int64)), pa.array(add(base)), pa.array(add(own))], names=["doc_id", "n_tokens", "n_known", "base_score", "score"])

    src = docs.select(docs["doc_id"].cast("long").alias("id"), text_of(docs).alias("text"))
    return src.mapInArrow(relieved(run), "doc_id long, n_tokens long, n_known long, base_score double, score double")


def op7_lm_scores(spark: SparkSession, sf_dir: str, order: int = ORDER) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = F.coalesce(crc_bucket(F.col("doc_id"), 10) == 0, F.lit(False))
    model = train(docs.where(~held), work_path(spark, "kneser-ney"), order)
    return score(docs, model).select("doc_id", held.alias("held_out"), "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score")
