"""Language identification by nearest centroid: TF-IDF vectors of hashed byte n-grams against several centroids a language.

Fit: SAMPLE_ROWS labelled rows (the bound; smallest hashes of id, label and text), dealt evenly to the languages, one at least to
each. Their vectors are normalised and clustered by spherical k-means, CENTROIDS a language. Prediction covers every whole text.

Rejection: a text is rejected if it has no letter, or if its cosine to the best centroid is below the limit for texts with as
many n-grams. The limits come from windows of sampled texts in several lengths: their cosines to centroids of the other half of
the sample, and those of the same windows with their letters in random order. Where the two part (the LOW quantile of true
ones above the 1 - LOW quantile of the others), the limit is the middle; where they overlap, as in very short texts, only what
lies under nearly all true windows goes.

Defined results: null text, or none with a letter: `und`, score 0, rejected. No labelled rows: all are `und`. Ties go to the
language that sorts first. Null ids are never learned from, and held_out is false for them. Rows that repeat id, label and text
are learned from once and predicted each. Columns of any name may stand beside. More than MOST_LANGUAGES labels raise.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from modelsweep.llm.common import CHUNK_BYTES, carried, crc_bucket, doc_groups, documents, relieve, relieved, small_batches, text_of, texts_of, utf8

DIM_LOG2 = 12
DIM = 1 << DIM_LOG2
SAMPLE_ROWS = 2400
CENTROIDS = 4
MOST_LANGUAGES = 4096
LOW = 0.005
#: Bytes of a sampled text that the limits are fitted on, and the window lengths that are tried in them.
WINDOW = 2048
#: Windows of each length and half of the sample that are scored, about.
TRIED = 200
LENGTHS = (6, 10, 16, 24, 40, 64, 128, 256, 512, 1024, 2048)

_LETTER = np.full(256, 32, np.uint8)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[65:91] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)


def counts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """documents x DIM: how often each hashed 2- and 3-gram of bytes occurs; digits and signs are blanks. Worked off in slices."""
    n = len(offsets) - 1
    out = np.zeros(n * DIM, np.int64)
    for a in range(0, len(data), CHUNK_BYTES):
        x = _LETTER[data[a : a + CHUNK_BYTES + 2]].astype(np.uint32)
        doc = np.searchsorted(offsets, np.arange(a, a + len(x)), "right") - 1
        for width in (2, 3):
            m = min(CHUNK_BYTES, len(x) - width + 1)
            if m < 1:
                continue
            code = x[:m].copy()
            for k in range(1, width):
                code = (code << np.uint32(8)) | x[k : m + k]
            ok = (doc[:m] == doc[width - 1 : m + width - 1]) & ((code & np.uint32(0xFFFF)) != 0x2020)
            cell = ((code * np.uint32(0x9E3779B1)) >> np.uint32(32 - DIM_LOG2)).astype(np.int64)
            out += np.bincount((doc[:m] * DIM + cell)[ok], minlength=n * DIM)
    return out.reshape(n, DIM).astype(np.float32)


def vectors(tf: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = np.log1p(tf, dtype=np.float32)
    x *= idf
    norm = np.sqrt(np.einsum("ij,ij->i", x, x))
    x /= np.where(norm > 0, norm, 1)[:, None]
    return x


def cluster(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means; starts from the farthest points in turn, so it is the same each time."""
    seeds = [x.mean(0)]
    for _ in range(min(k, len(x)) - 1):
        seeds.append(x[np.argmin(np.max(x @ np.stack(seeds).T, 1))])
    c = np.stack(seeds)
    for _ in range(rounds):
        near = np.argmax(x @ c.T, 1)
        c = np.stack([x[near == i].mean(0) if (near == i).any() else c[i] for i in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-9)
    return c.astype(np.float32)


def _centroids(tf: np.ndarray, idf: np.ndarray, langs: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(centroids, number of each one's language) of some rows' languages. Only one language's rows are vectors at a time."""
    names = sorted(set(langs[rows].tolist()))
    parts = [cluster(vectors(tf[rows[langs[rows] == name]], idf), CENTROIDS) for name in names]
    return (np.concatenate(parts) if parts else np.zeros((0, DIM), np.float32)), np.repeat(np.arange(len(parts)), [len(p) for p in parts])


def _joined(texts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return (np.concatenate(texts) if texts else np.zeros(0, np.uint8)), np.concatenate([[0], np.cumsum([len(t) for t in texts], dtype=np.int64)])


class Model:
    """Centroids (rows), their languages, idf and the limits by number of different n-grams. A few MB for any input."""

    def __init__(self, tf: np.ndarray, langs: np.ndarray, windows: list[bytes] = ()):
        self.names = sorted(set(langs.tolist()))
        seen = np.zeros(tf.shape[1], np.int64)
        for i in range(0, len(tf), 128):
            seen += (tf[i : i + 128] > 0).sum(0)
        self.idf = (np.log((1 + len(tf)) / (1 + seen)) + 1).astype(np.float32)
        self.centroids, self.of = _centroids(tf, self.idf, langs, np.arange(len(tf)))
        self.grams, self.limits = np.zeros(0), np.zeros(0)
        if len(windows):
            self._fit_limits(tf, langs, [np.frombuffer(w, np.uint8) for w in windows])

    def _fit_limits(self, tf: np.ndarray, langs: np.ndarray, windows: list[np.ndarray]) -> None:
        rng = np.random.default_rng(0)
        half = np.arange(len(tf)) % 2 == 0
        sides = [(_centroids(tf, self.idf, langs, np.flatnonzero(h))[0], np.flatnonzero(~h)) for h in (half, ~half) if h.any() and (~h).any()]
        grams, limits = [], []
        for length in LENGTHS:
            true, noise, size = [], [], []
            for centroids, rows in sides:
                own = [windows[i][:length] for i in rows.tolist() if len(windows[i]) >= length]
                own = own[:: max(1, len(own) // TRIED)]
                for texts, out in ((own, true), ([rng.permutation(w) for w in own], noise)):
                    for i in range(0, len(texts), 128):
                        own_tf = counts(*_joined(texts[i : i + 128]))
                        out.append((vectors(own_tf, self.idf) @ centroids.T).max(1))
                        if out is true:
                            size.append((own_tf > 0).sum(1))
            if sum(map(len, true)) < 20:
                continue
            true, noise = np.concatenate(true), np.concatenate(noise)
            low, high = np.quantile(true, LOW), np.quantile(noise, 1 - LOW)
            grams.append(float(np.median(np.concatenate(size))))
            limits.append((low + high) / 2 if low > high else 0.5 * low)
        self.grams, self.limits = np.array(grams), np.array(limits)

    def predict(self, tf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(language number, cosine, rejected)"""
        if not self.names:
            return np.zeros(len(tf), int), np.zeros(len(tf)), np.ones(len(tf), bool)
        cos = vectors(tf, self.idf) @ self.centroids.T
        best = np.argmax(cos, 1)
        score = np.clip(cos[np.arange(len(cos)), best], 0, 1).astype(float)
        total = (tf > 0).sum(1)
        limit = np.interp(np.log(np.maximum(total, 1)), np.log(np.maximum(self.grams, 1)), self.limits) if len(self.grams) else np.zeros(len(tf))
        return self.of[best], score, (score < limit) | (total == 0)


def fit(docs: DataFrame) -> Model:
    """Learn from the labelled rows that aren't held out. Two scans: labels are counted; then rows whose hash is under their language's
    share, about three times as many as wanted, are featurised, and of these each language's smallest hashes are taken."""
    spark = docs.sparkSession
    small_batches(spark)
    rows = docs.select(docs["doc_id"].alias("id"), docs["lang"].cast("string").alias("lang"), text_of(docs).alias("text")).where(F.col("lang").isNotNull() & (crc_bucket(F.col("id"), 3) != 1))
    langs = rows.groupBy("lang").count().limit(MOST_LANGUAGES + 1).collect()
    if len(langs) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    if not langs:
        return Model(np.zeros((0, DIM), np.int64), np.zeros(0, "U1"))
    want = max(1, SAMPLE_ROWS // len(langs))
    shares = F.broadcast(spark.createDataFrame([(r[0], min(1.0, (3 * want + 64) / r[1])) for r in langs], "lang string, share double"))  # a row a language
    key = F.xxhash64("id", "lang", "text")
    near = rows.withColumn("key", key).join(shares, "lang").where(F.pmod("key", F.lit(1 << 30)) < F.col("share") * float(1 << 30))
    near = near.groupBy("lang", "key").agg(F.first("text").alias("text"))

    def featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, at = utf8(b.column("text"))
            for i, j in doc_groups(at, docs=64):
                tf = counts(data[at[i] : at[j]], at[i : j + 1] - at[i])
                keep = np.flatnonzero(tf.sum(1))
                spot = at[i + keep] + (at[i + keep + 1] - at[i + keep]) // 3  # not the texts' beginnings
                ends = np.minimum(at[i + keep + 1], np.maximum(spot, at[i + keep + 1] - WINDOW) + WINDOW)
                cut = [data[max(a, e - WINDOW) : e].tobytes() for a, e in zip(at[i + keep].tolist(), ends.tolist(), strict=True)]
                own = pa.array(i + keep)
                yield pa.RecordBatch.from_arrays([b.column("key").take(own), b.column("lang").take(own), pa.array([zlib.compress(np.minimum(tf[k], 65535).astype("<u2").tobytes(), 1) for k in keep], pa.binary()), pa.array(cut, pa.binary())], names=["key", "lang", "tf", "window"])

    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.pmod("key", F.lit(1 << 30)), "key"))
    chosen = near.mapInArrow(relieved(featurise), "key bigint, lang string, tf binary, window binary").withColumn("rank", rank).where(F.col("rank") <= want)
    got = sorted((r["lang"], r["key"], bytes(r["tf"]), bytes(r["window"])) for r in chosen.collect())  # SAMPLE_ROWS, or a row a language
    tf = np.zeros((len(got), DIM), "<u2")
    for i, x in enumerate(got):
        tf[i] = np.frombuffer(zlib.decompress(x[2]), "<u2")
    langs, windows = np.array([x[0] for x in got]) if got else np.zeros(0, "U1"), [x[3] for x in got]
    del got
    model = Model(tf, langs, windows)
    del tf, windows
    relieve()
    return model


def _judge(texts: pa.Array, model: Model) -> Iterator[tuple[int, int, list[str], np.ndarray, np.ndarray]]:
    """For ranges of texts i, j: languages, scores, whether rejected."""
    data, at = utf8(texts)
    for i, j in doc_groups(at, docs=128):
        part = data[at[i] : at[j]]
        own = at[i : j + 1] - at[i]
        lang, cos, rejected = model.predict(counts(part, own))
        letters = np.bincount(np.searchsorted(own, np.flatnonzero((_LETTER[part] != 32) & (part < 128)), "right") - 1, minlength=j - i)
        has = letters > 0
        for k in np.flatnonzero(~has):
            has[k] = any(map(str.isalpha, texts[int(i + k)].as_py() or ""))
        has &= bool(model.names)
        yield i, j, [model.names[x] if ok else "und" for x, ok in zip(lang, has, strict=True)], np.where(has, cos, 0.0), rejected | ~has


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score and rejected for every whole text. No shuffle."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)
    small_batches(spark)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j, names, scores, rejected in _judge(b.column("text"), shared.value):
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(i, j - i), pa.array(names, pa.string()), pa.array(scores), pa.array(rejected)], names=["doc_id", "lang_pred", "score", "rejected"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(relieved(score), "doc_id long, lang_pred string, score double, rejected boolean")


def op2_language_id(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = F.coalesce(crc_bucket(F.col("doc_id"), 3) == 1, F.lit(False))
    return predict(docs, fit(docs)).withColumn("held_out", held)


def keep_known(docs: DataFrame) -> DataFrame:
    """docs without the rows that are rejected (see above for nulls and texts without letters); its columns are kept, whatever their
    names, and rows that repeat an id are judged each. An empty table gives an empty one."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(fit(docs))
    small_batches(spark)
    src = carried(docs)

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            gone = [rejected for *_, rejected in _judge(texts_of(b), shared.value)]
            yield b.filter(pa.array(~np.concatenate(gone) if gone else np.zeros(0, bool)))

    return src.mapInArrow(relieved(pick), src.schema).select("doc.*")
