"""Staged feature transfer: a frozen trunk cut into segments; each chosen layer is built from the view of the one before it."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from modelsweep.plans import memory
from modelsweep.sources.catalog import bytes_of, drop, work_path


def arithmetic_weight(layer: int, i: int, j: int) -> float:
    """Fixed small weights, so that every engine has the same trunk."""
    return ((31 * i + 17 * j + 7 * layer) % 13 - 6) / 32


class Trunk:
    """Dense + ReLU layers of given widths over the input; `work` counts multiplications of each layer."""

    def __init__(self, n_in: int, widths: tuple[int, ...]):
        self.sizes = (n_in, *widths)
        self.weights = [np.array([[arithmetic_weight(k, i, j) for j in range(b)] for i in range(a)]) for k, (a, b) in enumerate(zip(self.sizes[:-1], self.sizes[1:], strict=True), 1)]
        self.work = [a * b for a, b in zip(self.sizes[:-1], self.sizes[1:], strict=True)]

    def run(self, x: np.ndarray, begin: int, end: int) -> np.ndarray:
        for w in self.weights[begin:end]:
            x = np.maximum(x @ w, 0)
        return x


class ConvTrunk:
    """3 x 3 convolutions with ReLU over square images, `filters` maps a layer; the first layer sees one map."""

    def __init__(self, side: int, filters: tuple[int, ...]):
        self.sides = [side - 2 * k for k in range(len(filters) + 1)]
        self.maps = (1, *filters)
        self.sizes = tuple(s * s * m for s, m in zip(self.sides, self.maps, strict=True))
        self.weights = [np.array([[arithmetic_weight(k, i, j) for j in range(b)] for i in range(9 * a)]) for k, (a, b) in enumerate(zip(self.maps[:-1], self.maps[1:], strict=True), 1)]
        self.work = [9 * a * b * s * s for a, b, s in zip(self.maps[:-1], self.maps[1:], self.sides[1:], strict=True)]

    def run(self, x: np.ndarray, begin: int, end: int) -> np.ndarray:
        for k in range(begin, end):
            image = x.reshape(len(x), self.sides[k], self.sides[k], self.maps[k])
            patches = np.lib.stride_tricks.sliding_window_view(image, (3, 3), (1, 2)).transpose(0, 1, 2, 4, 5, 3)
            x = np.maximum(patches.reshape(-1, 9 * self.maps[k]) @ self.weights[k], 0).reshape(len(x), -1)
        return x


def _matrix(b: pa.RecordBatch, column: str) -> np.ndarray:
    return np.asarray(b.column(column).flatten(), float).reshape(b.num_rows, -1)


def segment(df: DataFrame, trunk: Trunk, begin: int, end: int, source: str = "features") -> DataFrame:
    """row_id, label and the features after layer `end`, from those after layer `begin`. Partitions stay as they are."""

    def infer(batches):
        for b in batches:
            if b.num_rows:
                y = trunk.run(_matrix(b, source), begin, end)
                yield pa.RecordBatch.from_arrays([b.column("row_id"), b.column("label"), pa.FixedSizeListArray.from_arrays(pa.array(y.ravel()), y.shape[1]).cast(pa.list_(pa.float64()))], names=["row_id", "label", "features"])

    return df.select("row_id", F.col("label").cast("double"), source).mapInArrow(infer, "row_id long, label double, features array<double>")


def plan_repeated(df: DataFrame, trunk: Trunk, layers: list[int], train) -> dict[int, object]:
    """Naive: every layer's features from the input."""
    return {n: train(segment(df, trunk, 0, n)) for n in layers}


def plan_all_at_once(df: DataFrame, trunk: Trunk, layers: list[int], train) -> dict[int, object]:
    """One inference that keeps all chosen layers, wide rows cached together."""

    def infer(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x, at, cols = _matrix(b, "features"), 0, []
            for n in layers:
                x, at = trunk.run(x, at, n), n
                cols.append(pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64())))
            yield pa.RecordBatch.from_arrays([b.column("row_id"), b.column("label"), *cols], names=["row_id", "label", *[f"f{n}" for n in layers]])

    wide = df.select("row_id", F.col("label").cast("double"), "features").mapInArrow(infer, "row_id long, label double, " + ", ".join(f"f{n} array<double>" for n in layers)).persist()
    try:
        return {n: train(wide.select("row_id", "label", F.col(f"f{n}").alias("features"))) for n in layers}
    finally:
        wide.unpersist()


def plan_staged(df: DataFrame, trunk: Trunk, layers: list[int], train, budget_gb: float = 4.0) -> dict[int, object]:
    """Each layer from the written view of the layer before. Only two views exist at a time: the one before goes as soon as the next
    one is written. A view that memory.choose finds room for in the budget is kept there for its training, by its measured size."""
    spark, out, view, at, path = df.sparkSession, {}, df, 0, None
    for n in layers:
        new = work_path(spark, f"layer-{n}")
        segment(view, trunk, at, n).write.parquet(new)
        if path:
            drop(spark, path)
        size = bytes_of(spark, new) / 1e9
        choice = memory.choose(spark.createDataFrame([(n, size)], "layer int, gb double"), budget_gb).first()
        view, at, path = spark.read.parquet(new), n, new
        kept = view.persist(memory.LEVELS[choice["level"]]) if choice["level"] != "disk" else view
        try:
            out[n] = train(kept)
        finally:
            if kept.is_cached:
                kept.unpersist()
    return out


def flops(trunk: Trunk, layers: list[int]) -> dict[str, int]:
    """Multiplications a row: repeated against staged (and all at once)."""
    return {"repeated": sum(sum(trunk.work[:n]) for n in layers), "staged": sum(trunk.work[: max(layers)]), "all at once": sum(trunk.work[: max(layers)])}


def stitch(columns: list[str], how: str):
    """One feature vector of several layers: concat, mean or max (of equal lengths)."""
    if how == "concat":
        return F.concat(*columns)
    join = (lambda a, b: a + b) if how == "mean" else F.greatest
    out = F.col(columns[0])
    for c in columns[1:]:
        out = F.zip_with(out, F.col(c), join)
    return F.transform(out, lambda v: v / len(columns)) if how == "mean" else out


def pool(column: str, width: int, kind: str = "mean"):
    """Neighbouring features in groups of `width`, averaged or maximised."""
    groups = F.transform(F.sequence(F.lit(0), F.floor((F.size(column) - 1) / width).cast("int")), lambda i: F.slice(column, i * width + 1, width))
    return F.transform(groups, (lambda g: F.aggregate(g, F.lit(0.0), lambda s, v: s + v) / F.size(g)) if kind == "mean" else F.array_max)


def text_slots(text, dim: int, ngrams: int = 1):
    """The slots of a text's words, and with ngrams over 1 of its runs of up to so many words: array<long>."""
    words = F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda w: w != "")

    def runs(n: int):
        found = F.transform(F.sequence(F.lit(1), F.greatest(F.size(words) - n + 1, F.lit(1))), lambda i: F.array_join(F.slice(words, i, n), " "))
        return F.when(F.size(words) >= n, found).otherwise(F.array().cast("array<string>"))

    every = F.concat(words, *[runs(n) for n in range(2, ngrams + 1)]) if ngrams > 1 else words
    return F.transform(every, lambda w: F.pmod(F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long"), F.lit(dim)))


def text_features(df: DataFrame, text: str, dim: int, ngrams: int = 1, out: str = "features") -> DataFrame:
    """df with hashed counts of its texts' words (and runs of words): array<double> of length dim. A word is touched once."""
    schema = df.schema
    slotted = df.withColumn("_slots", F.coalesce(text_slots(F.col(text), dim, ngrams), F.array().cast("array<long>")))

    def count(batches):
        for b in batches:
            slots = b.column("_slots")
            row = np.repeat(np.arange(b.num_rows), np.asarray(slots.value_lengths()))
            counts = np.bincount(row * dim + np.asarray(slots.flatten()), minlength=b.num_rows * dim).astype(float)
            own = pa.FixedSizeListArray.from_arrays(pa.array(counts), dim).cast(pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([*(b.column(f.name) for f in schema), own], names=[*schema.names, out])

    return slotted.mapInArrow(count, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema) + f", `{out}` array<double>")
