"""The experiment workloads by name, where they are not a method's own query: what wins, and by how much."""

from __future__ import annotations

import hashlib
import time

import numpy as np
from pyspark.sql import functions as F

from modelsweep.operators import analysis as A
from modelsweep.operators import baselines, hybrids, placement, rotation
from modelsweep.operators import transfer as T
from modelsweep.plans import costs
from modelsweep.plans import schedule as S
from modelsweep.registry import query
from modelsweep.search import procedures as P
from modelsweep.sources import catalog
from modelsweep.workloads.analysing import W1, W2, star
from modelsweep.workloads.training import CONFIGS, EPOCHS, flat, line, sgd_sql
from modelsweep.workloads.transferring import LAYERS, TRUNK


@query("w_fig2_makespans", "SELECT * FROM (VALUES ('data parallel', 9.0::double), ('rotation', 3.0::double), ('sequential', 9.0::double), ('task parallel', 3.0::double)) t(strategy, makespan)")
def w_fig2(spark, sf_dir):
    """Three configurations on three workers, unit passes. Data parallelism runs a configuration on all workers at once, in c units (here 3)."""
    ones, c = np.ones((3, 3)), 3.0
    rows = [("sequential", float(ones.sum())), ("task parallel", float(ones.sum(1).max())), ("rotation", S.makespan(S.cyclic(ones))), ("data parallel", c * len(ones))]
    return spark.createDataFrame(rows, "strategy string, makespan double")


@query("b09_heterogeneous_configs", "SELECT 0::bigint AS violations, true AS within_bound")
def b09(spark, sf_dir):
    """Configurations of very different cost."""
    t = S.times(6, 4, 8) * np.array([[1.0], [1.0], [2.0], [4.0], [8.0], [16.0]])
    passes = S.random_dense(t, 2)
    return S.violations(S.frame(spark, passes), 6, 4).agg(F.sum("n").alias("violations"), F.lit(S.makespan(passes) <= 2 * S.lower_bound(t)).alias("within_bound"))


@query("b13_replanning_after_kills", "SELECT * FROM (VALUES (0, 4::bigint, 16::bigint), (1, 2::bigint, 8::bigint)) t(epoch, configs, passes)")
def b13(spark, sf_dir):
    """Halving kills two of four at the first epoch's end; the second epoch is planned for the two that are left."""
    log = rotation.fit_waves(line(spark, sf_dir), 4, CONFIGS, EPOCHS, procedure=P.Halving(2)).log_frame(spark)
    return log.groupBy("epoch").agg(F.countDistinct("config_id").alias("configs"), F.count(F.lit(1)).alias("passes"))


@query("c11_added_config_starts_afresh", "SELECT 0::bigint AS mismatches")
def c11a(spark, sf_dir):
    """A configuration added at an epoch's end trains as if it had been alone; survivors' states are untouched by it."""
    extra = {"config_id": 9, "arch": "linear", "lr": 0.3, "batch_size": 100}
    add = lambda epoch, losses: (sorted(losses), [extra] if epoch == 0 else [])
    with_it = rotation.fit_waves(line(spark, sf_dir), 4, CONFIGS[:1], 2, procedure=add).states
    alone = rotation.fit_waves(line(spark, sf_dir), 4, CONFIGS[:1], 2).states
    fresh = baselines.sequential(line(spark, sf_dir), 4, [CONFIGS[1], extra], 1).states  # second of two, as in the epoch it joined
    return spark.createDataFrame([(int(with_it[0] != alone[0]) + int(with_it[9] != fresh[9]),)], "mismatches long")


@query("m16_two_runs_equal", "SELECT 4::bigint AS models, 0::bigint AS mismatches")
def m16(spark, sf_dir):
    runs = [rotation.fit_waves(line(spark, sf_dir), 4, CONFIGS, 1).states for _ in range(2)]
    rows = [(c, *(hashlib.sha256(r[c]).hexdigest() for r in runs)) for c in runs[0]]
    return spark.createDataFrame(rows, "config_id int, a string, b string").agg(F.count(F.lit(1)).alias("models"), F.sum((F.col("a") != F.col("b")).cast("long")).alias("mismatches"))


@query("w_ft_work_ratio", "SELECT j::int AS layers, round(sum(d.c) / max(d.c), 6) AS ratio FROM (VALUES (1), (2), (3)) t(j), (VALUES (1, 1024), (2, 1152), (3, 1184)) d(l, c) WHERE d.l <= j GROUP BY j")
def w_ft(spark, sf_dir):
    """Work of repeated inference over staged, as more layers are compared: it grows with their number."""
    rows = []
    for j in (1, 2, 3):
        f = T.flops(TRUNK, LAYERS[:j])
        rows.append((j, f["repeated"] / f["staged"]))
    return spark.createDataFrame(rows, "layers int, ratio double").withColumn("ratio", F.round("ratio", 6))


_WORDS = " UNION ALL ".join(f"SELECT '{t}' AS source, {k} AS id, unnest(list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')) AS w FROM {t}" for t, k in (("documents", "doc_id"), ("conversations", "conv_id * 100 + turn"), ("benchmark", "item_id")))


@query("w_text_stitched", f"""WITH w AS ({_WORDS}), f0 AS (SELECT source, id, i, count(*) FILTER (('0x'||substr(md5(w),1,8))::bigint % 16 = i)::double AS v FROM w, range(16) t(i) GROUP BY ALL),
f1 AS (SELECT source, id, j AS i, greatest(sum(v * (((31 * i + 17 * j + 7) % 13 - 6) / 32.0)), 0) AS v FROM f0, range(12) t(j) GROUP BY ALL),
f2 AS (SELECT source, id, j AS i, greatest(sum(v * (((31 * i + 17 * j + 14) % 13 - 6) / 32.0)), 0) AS v FROM f1, range(8) t(j) GROUP BY ALL)
SELECT source, id, 36 AS width, round(sum(v), 3) AS total FROM (FROM f0 UNION ALL FROM f1 UNION ALL FROM f2) GROUP BY ALL""")
def w_text(spark, sf_dir):
    """Hashed words of three tables and what two trunk layers make of them, stitched: width and sum of every text's features."""
    ident = {"documents": F.col("doc_id"), "conversations": F.col("conv_id") * 100 + F.col("turn"), "benchmark": F.col("item_id")}
    trunk, out = T.Trunk(16, (12, 8)), None
    for source, key in ident.items():
        d = catalog.table(spark, sf_dir, source).select(key.cast("long").alias("row_id"), F.lit(0.0).alias("label"), "text")
        base = catalog.materialise(T.text_features(d, "text", 16).where(F.size(T.text_slots(F.col("text"), 16)) > 0).select("row_id", "label", "features"), "text")
        one = catalog.materialise(T.segment(base, trunk, 0, 1), "layer-1")
        two = T.segment(one, trunk, 1, 2)
        met = base.select("row_id", F.col("features").alias("f0")).join(one.select("row_id", F.col("features").alias("f1")), "row_id").join(two.select("row_id", F.col("features").alias("f2")), "row_id")
        stitched = T.stitch(["f0", "f1", "f2"], "concat")
        part = met.select(F.lit(source).alias("source"), F.col("row_id").alias("id"), F.size(stitched).alias("width"), F.round(F.aggregate(stitched, F.lit(0.0), lambda s, v: s + v), 3).alias("total"))
        out = part if out is None else out.unionByName(part)
    return out


_MANY = [0.005 * (i + 1) for i in range(32)]


@query("w_batch_fused_32", sgd_sql(order="h.h", epochs=1, rates=_MANY))
def w_batch(spark, sf_dir):
    """32 small models in one tensor, from one scan."""
    return flat(spark, hybrids.fused(line(spark, sf_dir), 4, [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": 100} for i, lr in enumerate(_MANY)], 1))


@query("w_batch_measured")
def w_batch_measured(spark, sf_dir):
    """Seconds of 32 models by rotation one by one and in one tensor, and the largest difference of their weights."""
    from modelsweep.functions.learners import load

    configs = [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": 100} for i, lr in enumerate(_MANY)]
    rows, out = line(spark, sf_dir, 1), []
    began = time.perf_counter()
    fused = hybrids.fused(rows, 1, configs, 1)
    middle = time.perf_counter()
    apart = rotation.fit(rows, 1, configs, 1).states
    last = time.perf_counter()
    gap = max(float(np.abs(load(fused[c])["weights"]["w"] - load(apart[c])["weights"]["w"]).max()) for c in apart)
    out = [("fused", middle - began, gap), ("one by one", last - middle, gap)]
    return spark.createDataFrame(out, "how string, seconds double, largest_difference double")


@query("w_group_shared_equals_independent", "SELECT 0::bigint AS differences")
def w_group(spark, sf_dir):
    rows = star(spark, sf_dir)
    one, two = A.fit_groups(rows, ["r_name"], "x", "y"), A.fit_groups_independent(rows, ["r_name"], "x", "y")
    cols = ["r_name", "n", "slope", "intercept"]
    return one.select(*cols).exceptAll(two.select(*cols)).agg(F.count(F.lit(1)).alias("differences"))


@query("w_graph_staged_equals_scratch", "SELECT 0::bigint AS differences")
def w_graph(spark, sf_dir):
    """Two hops from a written first hop, and from scratch."""
    from modelsweep.workloads.analysing import _graph

    edges, features = _graph(spark, sf_dir)
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    staged = A.neighbour_mean(back, catalog.materialise(A.neighbour_mean(edges, features), "hop-1"))
    scratch = A.neighbour_mean(back, A.neighbour_mean(edges, features)).withColumnRenamed("value", "other")
    return staged.join(scratch, "node", "full").agg(F.sum((F.abs(F.coalesce("value", F.lit(0.0)) - F.coalesce("other", F.lit(1.0))) > 1e-9).cast("long")).alias("differences"))


@query("w_xpl_incremental_equals_full", "SELECT count(*) * 4 AS patches, 0::bigint AS differences FROM embeddings")
def w_xpl(spark, sf_dir):
    rows = catalog.embeddings_sign(spark, sf_dir)
    one, two = A.occlude(rows, W1, W2, 8, 4, True), A.occlude(rows, W1, W2, 8, 4, False).withColumnRenamed("delta", "other")
    both = one.join(two, ["row_id", "patch"])
    return both.agg(F.count(F.lit(1)).alias("patches"), F.sum((F.abs(F.col("delta") - F.col("other")) > 1e-6).cast("long")).alias("differences"))


@query("w_cloud_frontier")
def w_cloud(spark, sf_dir):
    """Hours and money of a workload by strategy and offer, with restarts under preemption; which points no other beats."""
    rows = []
    for strategy, restart, mem in (("rotation", "pass", 8.0), ("gang", "epoch", 8.0)):
        for offer, price, rate in (("on demand", 3.0, 0.0), ("preemptible", 1.0, 0.005)):
            hours = costs.interruptions(400, 0.05, rate, 5, restart)
            rows.append((f"{strategy}, {offer}", hours, hours * price, mem))
    t = spark.createDataFrame(rows, "name string, hours double, cost double, mem double")
    best = costs.frontier(t, "name", ["hours", "cost"]).select("name").withColumn("on_frontier", F.lit(True))
    return t.join(best, "name", "left").select("name", F.round("hours", 4).alias("hours"), F.round("cost", 4).alias("cost"), F.coalesce("on_frontier", F.lit(False)).alias("on_frontier"))


@query("w_place_measured")
def w_place(spark, sf_dir):
    """The placements timed on one table, their bytes written, and the frontier over both and governance."""
    path = rotation.store_shards(line(spark, sf_dir), "table")
    rows, timed = spark.read.parquet(path), []
    modes = (
        ("inside", lambda: placement.inside(spark, rows, CONFIGS).collect(), 1, 3),
        ("partial", lambda: placement.partial(rows, 4, CONFIGS, 1), 1, 2),
        ("direct files", lambda: placement.direct_files(rows, 4, CONFIGS, 1, path), 1, 1),
        ("export", lambda: placement.export_to(rows, 4, CONFIGS, 1), 2, 0),
    )
    for mode, run, copies, governed in modes:
        began = time.perf_counter()
        got = run()
        took = 1e3 * (time.perf_counter() - began)
        timed.append((mode, took, catalog.bytes_of(spark, got[1]) if mode == "export" else 0, copies, governed))
    return placement.compare(spark, timed)


@query("x06_influence_equals_refit", "SELECT 0::bigint AS differences")
def x06(spark, sf_dir):
    """Leaving each region out by subtraction, and by fitting the rest again."""
    rows = star(spark, sf_dir)
    short = A.leave_group_out(rows, "r_name", "x", "y")
    out = None
    for (name,) in rows.select("r_name").distinct().collect():
        part = A.solve(rows.where(F.col("r_name") != name).agg(F.lit(name).alias("r_name"), *A._sums("x", "y")))
        out = part if out is None else out.unionByName(part)
    return short.join(out.select("r_name", F.col("slope").alias("other")), "r_name").agg(F.sum((F.abs(F.col("slope") - F.col("other")) > 1e-3).cast("long")).alias("differences"))

