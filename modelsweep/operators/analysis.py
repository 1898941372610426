"""Groups, windows, neighbours, ablations, explanations: the higher-level interfaces around model selection."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

# --- learning over groups ------------------------------------------------------------------------------------------------


def _sums(x: str, y: str) -> list:
    a, b = F.col(x), F.col(y)
    return [F.count(F.lit(1)).alias("n"), F.sum(a).alias("sx"), F.sum(b).alias("sy"), F.sum(a * a).alias("sxx"), F.sum(a * b).alias("sxy")]


def solve(sums: DataFrame) -> DataFrame:
    """Least-squares slope and intercept from sums, rounded."""
    d = F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx")
    slope = F.when(d != 0, (F.col("n") * F.col("sxy") - F.col("sx") * F.col("sy")) / d)
    return sums.withColumn("slope", slope).withColumn("intercept", (F.col("sy") - F.col("slope") * F.col("sx")) / F.col("n")).withColumns({c: F.round(c, 4) for c in ("slope", "intercept")}).drop("sx", "sy", "sxx", "sxy")


def fit_groups(df: DataFrame, keys: list[str], x: str, y: str) -> DataFrame:
    """One scan for all groups; sums are pre-aggregated, so a hot group is no hot task."""
    return solve(df.groupBy(*keys).agg(*_sums(x, y)))


def fit_groups_independent(df: DataFrame, keys: list[str], x: str, y: str) -> DataFrame:
    """The baseline: a filter and a scan for each group."""
    out = None
    for g in df.select(*keys).distinct().collect():  # a row a group
        cond = F.lit(True)
        for k in keys:
            cond = cond & F.col(k).eqNullSafe(F.lit(g[k]))
        part = solve(df.where(cond).agg(*[F.lit(g[k]).alias(k) for k in keys], *_sums(x, y)))
        out = part if out is None else out.unionByName(part)
    return out


def fit_hierarchy(df: DataFrame, keys: list[str], x: str, y: str) -> DataFrame:
    """Models of every level of a rollup from one aggregation."""
    return solve(df.rollup(*keys).agg(F.grouping_id().cast("int").alias("level"), *_sums(x, y)))


def fallback(models: DataFrame, keys: list[str], least: int) -> DataFrame:
    """Leaf groups with fewer than `least` rows take the slope of the parent level."""
    leaf, parent = models.where("level = 0"), models.where("level = 1").select(*keys[:-1], F.col("slope").alias("parent_slope"))
    joined = leaf.join(F.broadcast(parent), keys[:-1], "left")
    return joined.withColumn("effective", F.when(F.col("n") < least, F.col("parent_slope")).otherwise(F.col("slope"))).select(*keys, "n", "effective")


def leave_group_out(df: DataFrame, key: str, x: str, y: str) -> DataFrame:
    """Each group's influence: the slope without it, from the total's sums minus its own. One scan."""
    own = df.groupBy(key).agg(*_sums(x, y))
    names = ["n", "sx", "sy", "sxx", "sxy"]
    total = own.agg(*[F.sum(c).alias(f"t_{c}") for c in names])
    rest = own.crossJoin(F.broadcast(total)).select(key, *[(F.col(f"t_{c}") - F.col(c)).alias(c) for c in names])
    return solve(rest)


# --- windows over series ---------------------------------------------------------------------------------------------------


def chunk(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """user_id, w_start, n, total by window."""
    t = events.withColumn("at", F.col("ts").cast("timestamp"))
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return t.groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select("user_id", F.col("w.start").alias("w_start"), "n", "total")


def chunk_many(events: DataFrame, granule_days: int, multiples: list[int]) -> DataFrame:
    """Several window lengths from one scan: the finest granule first, then rolled up. days, user_id, w_start, n, total."""
    day = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (86400 * granule_days))
    fine = events.groupBy("user_id", day.alias("g")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    each = fine.withColumn("m", F.explode(F.array(*map(F.lit, multiples))))
    rolled = each.groupBy("m", "user_id", F.floor(F.col("g") / F.col("m")).alias("c")).agg(F.sum("n").alias("n"), F.round(F.sum("total"), 4).alias("total"))
    return rolled.select((F.col("m") * granule_days).alias("days"), "user_id", (F.col("c") * F.col("m") * granule_days).alias("start_day"), "n", "total")


def relabel(df: DataFrame, label: str, positive: str) -> DataFrame:
    return df.withColumn("binary", (F.col(label) == positive).cast("int"))


# --- neighbours ------------------------------------------------------------------------------------------------------------


def neighbours(edges: DataFrame, features: DataFrame, how: list[str]) -> DataFrame:
    """edges (src, dst), features (node, value) -> node and a column for each of mean, sum, max, count over a node's neighbours."""
    kinds = {"mean": F.avg("value"), "sum": F.sum("value"), "max": F.max("value"), "count": F.count("value")}
    return edges.join(features, edges["dst"] == features["node"]).groupBy(F.col("src").alias("node")).agg(*[kinds[h].alias(h) for h in how])


def neighbour_mean(edges: DataFrame, features: DataFrame) -> DataFrame:
    """neighbours by mean alone: node, value."""
    return neighbours(edges, features, ["mean"]).withColumnRenamed("mean", "value")


def sample_neighbours(edges: DataFrame, most: int) -> DataFrame:
    """At most `most` neighbours of each node, by hash rank; a sampling operator."""
    key = F.md5(F.concat_ws(":", F.col("src").cast("string"), F.col("dst").cast("string")))
    return edges.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(key, "dst"))).where(F.col("r") <= most).drop("r")


# --- ablations -------------------------------------------------------------------------------------------------------------


def feature_configs(base: dict, n: int) -> list[dict]:
    """The full model and one without each feature."""
    every = list(range(n))
    return [base | {"config_id": 0, "mask": every}] + [base | {"config_id": i + 1, "mask": [j for j in every if j != i]} for i in every]


def ablation_report(metrics: DataFrame) -> DataFrame:
    """metrics (config_id, loss), config 0 is the full model -> delta and rank of what was left out."""
    full = F.max(F.when(F.col("config_id") == 0, F.col("loss")))
    joined = metrics.crossJoin(F.broadcast(metrics.agg(full.alias("full_loss"))))
    return joined.where("config_id > 0").withColumn("delta", F.round(F.col("loss") - F.col("full_loss"), 6)).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("delta"), "config_id"))).select("config_id", "delta", "rank")  # a row a configuration


# --- explanations ------------------------------------------------------------------------------------------------------------


def occlude(df: DataFrame, w1: np.ndarray, w2: np.ndarray, side: int, patch: int, incremental: bool) -> DataFrame:
    """row_id, patch, delta: how the score relu(x w1) w2 falls when a patch of the image is blanked.

    Full: a whole forward for each patch. Incremental: the first layer's sums are kept and only the patch's part is taken off.
    """
    cells = [[(r + dr) * side + c + dc for dr in range(patch) for dc in range(patch)] for r in range(0, side - patch + 1, patch) for c in range(0, side - patch + 1, patch)]

    def run(batches):
        for b in batches:
            n = b.num_rows
            x = np.asarray(b.column("features").flatten(), float).reshape(n, -1)
            z = x @ w1
            base = np.maximum(z, 0) @ w2
            out = []
            for own in cells:
                if incremental:
                    out.append(base - np.maximum(z - x[:, own] @ w1[own], 0) @ w2)
                else:
                    masked = x.copy()
                    masked[:, own] = 0
                    out.append(base - np.maximum(masked @ w1, 0) @ w2)
            delta = np.stack(out, 1)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.asarray(b.column("row_id")), len(cells))), pa.array(np.tile(np.arange(len(cells), dtype=np.int32), n)), pa.array(delta.ravel())], names=["row_id", "patch", "delta"])

    return df.select(F.col("row_id").cast("long"), "features").mapInArrow(run, "row_id long, patch int, delta double")


def occlude_text(df: DataFrame, weight_of, window: int) -> DataFrame:
    """row_id, at, delta: how an additive score of words falls when `window` words from `at` are dropped. weight_of(word) -> Column."""
    words = F.filter(F.split("text", r"\s+"), lambda w: w != "")
    starts = F.filter(F.sequence(F.lit(0), F.greatest(F.size("words") - 1, F.lit(0))), lambda i: (i % window == 0) & (F.size("words") > 0))
    spread = df.select("row_id", words.alias("words")).select("row_id", "words", F.explode(starts).alias("at"))
    return spread.select("row_id", "at", F.aggregate(F.slice("words", F.col("at") + 1, F.lit(window)), F.lit(0.0), lambda s, w: s + weight_of(w)).alias("delta"))


def top_patches(deltas: DataFrame, k: int) -> DataFrame:
    """The k patches of each row with the largest delta: a top-k report."""
    return deltas.withColumn("rank", F.row_number().over(Window.partitionBy("row_id").orderBy(F.desc("delta"), "patch"))).where(F.col("rank") <= k)


def _cells(side: int, patch: int) -> list[list[int]]:
    return [[(r + dr) * side + c + dc for dr in range(patch) for dc in range(patch)] for r in range(0, side - patch + 1, patch) for c in range(0, side - patch + 1, patch)]


def coarse_to_fine(df: DataFrame, w1: np.ndarray, w2: np.ndarray, side: int, coarse: int, fine: int, keep: int) -> DataFrame:
    """Large patches first; small ones are only masked inside the `keep` best large ones (approximate). row_id, patch, delta."""
    large, small, per = _cells(side, coarse), _cells(side, fine), side // fine
    inside = [[p for p, cells in enumerate(small) if set(cells) <= set(own)] for own in large]
    assert per * per == len(small)

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x = np.asarray(b.column("features").flatten(), float).reshape(b.num_rows, -1)
            z = x @ w1
            base = np.maximum(z, 0) @ w2
            fall = lambda rows, own: base[rows] - np.maximum(z[rows] - x[np.ix_(rows, own)] @ w1[own], 0) @ w2
            every = np.arange(b.num_rows)
            first = np.stack([fall(every, own) for own in large], 1)
            best = np.argsort(-first, 1, kind="stable")[:, :keep]
            ids, out = np.asarray(b.column("row_id")), []
            for k, patches in enumerate(inside):
                rows = np.flatnonzero((best == k).any(1))
                out += [(ids[rows], np.full(len(rows), p, np.int32), fall(rows, small[p])) for p in patches if len(rows)]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["row_id", "patch", "delta"])

    return df.select(F.col("row_id").cast("long"), "features").mapInArrow(run, "row_id long, patch int, delta double")
