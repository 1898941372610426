"""Texts to ids with a tokenizer of the tokenizers library, each distinct word once.

The public word tokenizer drops white space and never merges across words, so a text's ids are its words' ids in a row. For
such a tokenizer whole groups of texts are cut into words with array operations, a word is known by a 64-bit hash, and the ids of
known words are gathered from one table; only new words go to the library. A stretch between white space that has characters
outside ASCII and the Latin-1 letters, or a special token's mark, counts as one word, which the library cuts itself. Any other
tokenizer gets its texts whole. Both ways give the same ids; tests compare them.

The table is bounded by words and by ids (MOST_WORDS, MOST_IDS), whatever the texts, and begins anew beyond. Two different words
of a table share a hash with chance 2**-27 at its bound of words.
"""

from __future__ import annotations

import hashlib
import json
import os
import zlib
from collections.abc import Iterator

import numpy as np

from modelsweep.llm.common import CHUNK_BYTES, GOLDEN, doc_groups, mix64, powers, seeded

MOST_WORDS = 400_000
MOST_IDS = 2_000_000
#: Longer words are hashed by the library's own digest, as the radix hash is only good for short strings.
_SHORT = 256
#: How the public word tokenizer cuts normalised text.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
NORMALIZERS = ["NFC", "Replace", "Lowercase"]

_BLANK, _LETTER, _DIGIT, _SIGN, _WHOLE = range(5)
_KIND = np.full(256, _SIGN, np.uint8)
_KIND[[0x20, *range(0x09, 0x0E)]] = _BLANK
_KIND[48:58] = _DIGIT
_KIND[[*range(65, 91), *range(97, 123)]] = _LETTER
_VALUE = seeded(256, 7)
_CUT = (_KIND == _BLANK) | (_KIND == _DIGIT)


def _follow(low: np.ndarray, at: np.ndarray) -> np.ndarray:
    """How many letters after the apostrophes at `at` belong to them: 1 for s t m d, 2 for re ve ll, else 0."""
    one, two = (low[np.minimum(at + k, len(low) - 1)] for k in (1, 2))
    single = np.isin(one, np.frombuffer(b"stmd", np.uint8))
    double = ((one == 114) & (two == 101)) | ((one == 118) & (two == 101)) | ((one == 108) & (two == 108))
    return np.where(single, 1, np.where(double, 2, 0))


def cut(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes in lower case, word starts, word ends, whether the library has to cut the word) of texts that lie one after another,
    as the public word tokenizer cuts them."""
    n = len(data)
    kind, low = _KIND[data], data.copy()
    low[(data >= 65) & (data <= 90)] += 32
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    odd = np.flatnonzero(data >= 0x80)
    marks = np.flatnonzero((data[:-1] == 60) & (data[1:] == 124)) if n > 1 else odd[:0]
    if len(odd):
        lead = odd[data[odd] == 0xC3]
        second = data[lead + 1]
        latin = lead[(second != 0x97) & (second != 0xB7)]
        kind[latin], kind[latin + 1] = _LETTER, _LETTER
        upper = latin[data[latin + 1] <= 0x9E] + 1
        low[upper] += 32
        strange = odd[kind[odd] != _LETTER]
    else:
        strange = odd
    if len(strange) or len(marks):
        inner = kind != _BLANK
        begin = inner.copy()
        begin[1:] &= ~inner[:-1] | edge[1:n]
        number = np.cumsum(begin)
        whole = np.zeros(number[-1] + 1, bool)
        whole[number[strange]] = True
        whole[number[marks]] = True
        own = inner & whole[number]
        kind[own] = _WHOLE
        low[own] = data[own]
    change = np.ones(n + 1, bool)
    change[1:n] = (kind[1:] != kind[:-1]) | (kind[1:] == _DIGIT) | edge[1:n]
    inner = kind != _BLANK
    starts, ends = inner & change[:n], inner & change[1:]
    quote = np.flatnonzero((data == 39) & starts & ends & (kind == _SIGN))
    quote = quote[(quote + 1 < n) & ~edge[np.minimum(quote + 1, n)]]
    quote = quote[kind[quote + 1] == _LETTER]
    size = _follow(low, quote)
    size[(size == 2) & change[np.minimum(quote + 2, n)]] = 0  # the second letter has to be of the same run
    quote, size = quote[size > 0], size[size > 0]
    starts[quote + 1] = False
    ends[quote] = False
    last = quote + size
    more = ~change[last + 1]
    ends[last] = True
    starts[last[more] + 1] = True
    first = np.flatnonzero(starts)
    return low, first, np.flatnonzero(ends) + 1, kind[first] == _WHOLE


def hashes(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word, never 0."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    up, down = powers(len(low) + 1)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_VALUE[low] * up[: len(low)])])
    out = mix64(((total[ends] - total[starts]) * down[starts]) ^ ((ends - starts).astype(np.uint64) * GOLDEN))
    for k in np.flatnonzero(ends - starts > _SHORT).tolist():
        out[k] = int.from_bytes(hashlib.blake2b(low[starts[k] : ends[k]].tobytes(), digest_size=8).digest(), "little")
    out[out == 0] = 1
    return out


class _Table:
    """Ids of known words: open addressing by hash over flat arrays."""

    def __init__(self, words: int, kind):
        self.mask = np.uint64((1 << max(10, (2 * words - 1).bit_length())) - 1)
        size = int(self.mask) + 1
        self.key, self.start, self.size = np.zeros(size, np.uint64), np.zeros(size, np.int32), np.zeros(size, np.int32)
        self.room, self.used, self.ids, self.n = words, 0, np.zeros(1 << 16, kind), 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """The slot of each hash: its own, or the free one that ends its chain."""
        at = h & self.mask
        got = self.key[at]
        left = np.flatnonzero((got != h) & (got != 0))
        while len(left):
            at[left] = (at[left] + np.uint64(1)) & self.mask
            got = self.key[at[left]]
            left = left[(got != h[left]) & (got != 0)]
        return at.astype(np.int64)

    def add(self, h: np.ndarray, flat: np.ndarray, size: np.ndarray) -> None:
        """Distinct new hashes, the ids of their words in a row, and each one's number of ids."""
        if self.n + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids[: self.n], np.zeros(max(self.n, len(flat)) + (1 << 16), self.ids.dtype)])
        self.ids[self.n : self.n + len(flat)] = flat
        begin = self.n + np.concatenate([[0], np.cumsum(size)[:-1]])
        self.n += len(flat)
        self.used += len(h)
        left = np.arange(len(h))
        while len(left):  # of those that want one free slot the last gets it
            at = self.find(h[left])
            self.key[at] = h[left]
            won = self.key[at] == h[left]
            self.start[at[won]], self.size[at[won]] = begin[left[won]], size[left[won]]
            left = left[~won]


class Encoder:
    def __init__(self, path: str, end_id: int | None = 1):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        step = ((spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}])[0]
        steps = [x["type"] for x in (spec.get("normalizer") or {}).get("normalizers", [])]
        self.by_word = bool(step.get("pattern", {}).get("Regex") == WORD_PATTERN and step.get("invert") and steps == NORMALIZERS)
        self.wide = self.tokenizer.get_vocab_size() > 1 << 16
        self.kind = np.dtype("<u4" if self.wide else "<u2")
        self.end = end_id
        suffix, vocabulary = (spec.get("model") or {}).get("end_of_word_suffix"), self.tokenizer.get_vocab()
        self.by_word = self.by_word and bool(suffix)
        self.closes = np.zeros(max(vocabulary.values(), default=0) + 1, bool)  # ids that end a word
        self.closes[[i for t, i in vocabulary.items() if suffix and t.endswith(suffix)]] = True
        self.table = _Table(1 << 14, self.kind)

    def _library(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _flat(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids in a row, each text's number of ids)"""
        each = self._library(texts)
        return np.array([x for y in each for x in y], self.kind), np.array([len(x) for x in each], np.int64)

    def _words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """What _flat gives, for words that are one word to the library too. As each call costs, a row of words is one text; its ids
        are cut after those that end a word."""
        flat, size = [], []
        for i in range(0, len(words), 64):
            part = words[i : i + 64]
            ids = np.array(self._library([b" ".join(part).decode()])[0], self.kind)
            ends = np.flatnonzero(self.closes[ids]) + 1
            if len(ends) == len(part) and ends[-1] == len(ids):
                flat.append(ids)
                size.append(np.diff(ends, prepend=0))
            else:
                ids, n = self._flat([w.decode() for w in part])
                flat.append(ids)
                size.append(n)
        return np.concatenate(flat), np.concatenate(size)

    def _learn(self, h: np.ndarray, low: np.ndarray, starts: np.ndarray, ends: np.ndarray, strange: np.ndarray) -> np.ndarray:
        """The slots of words, after new ones went through the library."""
        slot = self.table.find(h)
        new = np.flatnonzero(self.table.key[slot] == 0)
        if not len(new):
            return slot
        _, first = np.unique(h[new], return_index=True)
        if self.table.used + len(first) > self.table.room or self.table.n > MOST_IDS:
            old, self.table = self.table, _Table(max(min(8 * self.table.room, MOST_WORDS), 2 * len(np.unique(h))), self.kind)
            if old.room < MOST_WORDS and old.n <= MOST_IDS:  # a small table moves into a larger one
                known = np.flatnonzero(old.key)
                size = old.size[known].astype(np.int64)
                stop = np.cumsum(size)
                self.table.add(old.key[known], old.ids[np.repeat(old.start[known] - (stop - size), size) + np.arange(size.sum())], size)
            return self._learn(h, low, starts, ends, strange)
        new = new[first]
        for own, ask in ((new[~strange[new]], self._words), (new[strange[new]], lambda x: self._flat([w.decode() for w in x]))):
            for i in range(0, len(own), 4096):
                part = own[i : i + 4096]
                self.table.add(h[part], *ask([low[a:b].tobytes() for a, b in zip(starts[part].tolist(), ends[part].tolist(), strict=True)]))
        return self.table.find(h)

    def _group(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, ids of each text's words) without end ids."""
        low, starts, ends, strange = cut(data, offsets)
        slot = self._learn(hashes(low, starts, ends), low, starts, ends, strange)
        size, begin = self.table.size[slot].astype(np.int64), self.table.start[slot].astype(np.int64)
        stop = np.cumsum(size)
        total = int(stop[-1]) if len(stop) else 0
        ids = self.table.ids[np.repeat(begin - (stop - size), size) + np.arange(total)]
        at = np.searchsorted(starts, offsets)
        return ids, np.diff(np.concatenate([[0], stop])[at])

    def _long(self, data: np.ndarray) -> np.ndarray:
        """Ids of one long text, worked off in pieces that end after white space or a digit, where words end too."""
        out, a, n = [], 0, len(data)
        while a < n:
            b = min(n, a + CHUNK_BYTES)
            if b < n:
                ends = np.flatnonzero(_CUT[data[a:b]])
                while not len(ends) and b < n:
                    a0, b = b, min(n, b + CHUNK_BYTES)
                    ends = np.flatnonzero(_CUT[data[a0:b]]) + a0 - a
                b = a + int(ends[-1]) + 1 if len(ends) else n
            part = data[a:b]
            if len(part) <= 4 * CHUNK_BYTES:
                out.append(self._group(part, np.array([0, len(part)]))[0])
            else:  # one huge word
                out.append(np.array(self._library([part.tobytes().decode()])[0], self.kind))
            a = b
        return np.concatenate(out)

    def groups(self, data: np.ndarray, at: np.ndarray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """For UTF-8 texts (bytes, offsets): ranges of texts i, j with all their ids in a row and each text's number of ids; every
        text is followed by the end id."""
        for i, j in doc_groups(at):
            part, own = data[at[i] : at[j]], at[i : j + 1] - at[i]
            if not self.by_word:
                ids, n = self._flat([part[a:b].tobytes().decode() for a, b in zip(own[:-1], own[1:], strict=True)])
            elif j == i + 1 and len(part) > CHUNK_BYTES:
                ids = self._long(part)
                n = np.array([len(ids)])
            else:
                ids, n = self._group(part, own)
            if self.end is not None:
                ids, n = np.insert(ids, np.cumsum(n), self.end), n + 1
            yield i, j, ids, n

    def encode(self, texts: list[str | None]) -> list[list[int]]:
        raw = [(t or "").encode() for t in texts]
        at = np.concatenate([[0], np.cumsum([len(x) for x in raw], dtype=np.int64)])
        out = []
        for _, _, ids, n in self.groups(np.frombuffer(b"".join(raw), np.uint8), at):
            out += [x.tolist() for x in np.split(ids, np.cumsum(n)[:-1])]
        return out


_encoders: dict[tuple, Encoder] = {}


def encoder(path: str, end_id: int | None = 1) -> Encoder:
    """The worker's encoder for a tokenizer file, loaded once."""
    if (path, end_id) not in _encoders:
        _encoders[path, end_id] = Encoder(path, end_id)
    return _encoders[path, end_id]


def public_path(name: str = "word_bpe_49k.json") -> str:
    from modelsweep import _tokenizer_assets

    return _tokenizer_assets.path(name)


def crc(ids: np.ndarray) -> int:
    """Of ids as little-endian unsigned 32-bit integers."""
    return zlib.crc32(ids.astype("<u4", copy=False).tobytes())
