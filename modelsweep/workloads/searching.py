"""Search procedures on synthetic learning curves, whose parameters come from md5."""

from __future__ import annotations

from pyspark.sql import functions as F

from modelsweep.registry import query
from modelsweep.search import procedures as P

N, E = 27, 4
CURVES_SQL = f"""curves AS (SELECT c::int AS config_id, e::int AS epoch,
round(u1 + 2 * exp(-(0.2 + u2) * e), 6) AS value FROM (SELECT c, e, ('0x'||substr(md5('1:'||c||':floor'),1,8))::bigint / 4294967296.0 AS u1,
('0x'||substr(md5('1:'||c||':speed'),1,8))::bigint / 4294967296.0 AS u2 FROM range({N}) a(c), range({E}) b(e)))"""


def curves(spark):
    """config_id, epoch, value: a + 2 exp(-(0.2 + b) epoch)."""
    u = lambda name: F.conv(F.substring(F.md5(F.concat(F.lit("1:"), F.col("config_id").cast("string"), F.lit(f":{name}"))), 1, 8), 16, 10).cast("double") / 2.0**32
    t = spark.range(N).select(F.col("id").cast("int").alias("config_id"), F.explode(F.sequence(F.lit(0), F.lit(E - 1))).alias("epoch"))
    return t.withColumn("value", F.round(u("floor") + 2 * F.exp(-(F.lit(0.2) + u("speed")) * F.col("epoch")), 6))


def losses(spark, epoch: int) -> dict[int, float]:
    return {r[0]: r[1] for r in curves(spark).where(F.col("epoch") == epoch).select("config_id", "value").collect()}


@query("c01_grid64", """SELECT (16 * b + 4 * l + r)::int AS config_id, (16 * (b + 1))::bigint AS batch_size, ([0.0, 0.0001, 0.001, 0.01])[l + 1]::double AS l2,
([0.001, 0.01, 0.1, 1.0])[r + 1]::double AS lr FROM range(4) t(b), range(4) u(l), range(4) v(r)""")
def c01(spark, sf_dir):
    return P.grid(spark, {"lr": [0.001, 0.01, 0.1, 1.0], "l2": [0.0, 0.0001, 0.001, 0.01], "batch_size": [16, 32, 48, 64]})


@query("c02_random_search", """SELECT c::int AS config_id, round(exp(ln(0.0001) + u1 * (ln(1.0) - ln(0.0001))), 9) AS lr, (1 + floor(u2 * 8))::bigint AS depth, (['relu', 'tanh'])[(floor(u3 * 2) + 1)::int] AS act FROM (
SELECT c, ('0x'||substr(md5('5:'||c||':lr'),1,8))::bigint / 4294967296.0 AS u1, ('0x'||substr(md5('5:'||c||':depth'),1,8))::bigint / 4294967296.0 AS u2, ('0x'||substr(md5('5:'||c||':act'),1,8))::bigint / 4294967296.0 AS u3 FROM range(50) t(c))""")
def c02(spark, sf_dir):
    return P.random(spark, {"lr": ("log", 0.0001, 1.0), "depth": ("int", 1, 8), "act": ("choice", ["relu", "tanh"])}, 50, 5).withColumn("lr", F.round("lr", 9))


@query("c03_successive_halving", f"""WITH {CURVES_SQL},
r1 AS (SELECT config_id FROM curves WHERE epoch = 0 ORDER BY value, config_id LIMIT {N // 3}),
r2 AS (SELECT config_id FROM curves SEMI JOIN r1 USING (config_id) WHERE epoch = 1 ORDER BY value, config_id LIMIT {N // 9})
SELECT 0 AS rung, config_id FROM curves WHERE epoch = 0 UNION ALL SELECT 1, config_id FROM r1 UNION ALL SELECT 2, config_id FROM r2""")
def c03(spark, sf_dir):
    return P.halving(curves(spark), 3, 3)


@query("c04_hyperband_brackets", """WITH s AS (SELECT (4 - s)::int AS s FROM range(5) t(s)), n AS (SELECT s, ceil(5 * pow(3, s) / (s + 1))::bigint AS n FROM s)
SELECT s AS bracket, i::int AS rung, (n // pow(3, i)::bigint)::bigint AS n, (81 // pow(3, s - i)::bigint)::bigint AS r FROM n, range(5) t(i) WHERE i <= s""")
def c04(spark, sf_dir):
    return P.hyperband_brackets(spark, 81, 3)


@query("c05_asha", f"SELECT {N}::bigint AS configs, 9::bigint AS first_promotions, true AS best_promoted")
def c05(spark, sf_dir):
    """All report rung 0 one after another; in the end the best third have moved up, whatever was promoted early."""
    asha, first = P.Asha(3, 3), set()
    for c, v in sorted(losses(spark, 0).items()):
        asha.report(c, 0, v)
    first = {c for c, r in asha.promote() if r == 1}
    top = sorted(losses(spark, 0).items(), key=lambda x: (x[1], x[0]))[: N // 3]
    return spark.createDataFrame([(N, len(first), {c for c, _ in top} == first)], "configs long, first_promotions long, best_promoted boolean")


@query("c06_density_ratio_split", f"WITH {CURVES_SQL} SELECT config_id, row_number() OVER (ORDER BY value, config_id) <= ceil(0.25 * {N}) AS good FROM curves WHERE epoch = 0")
def c06(spark, sf_dir):
    history = [({"config_id": c}, v) for c, v in losses(spark, 0).items()]
    good, bad = P.DensityRatio({}, 0.25).split(sorted(history, key=lambda h: (h[1], h[0]["config_id"])))
    return spark.createDataFrame([(g["config_id"], True) for g in good] + [(b["config_id"], False) for b in bad], "config_id int, good boolean")


@query("c09_subset_configs", "SELECT (6 * b + 2 * m + f)::int AS config_id, ([1, 2, 2])[m + 1]::int AS features, (['all', 'recent'])[f + 1] AS row_filter FROM range(2) a(b), range(3) c(m), range(2) d(f)")
def c09(spark, sf_dir):
    got = P.subset_configs([{"lr": 0.1}, {"lr": 0.2}], [[0], [0, 1], [1, 2]], ["all", "recent"])
    return spark.createDataFrame([(c["config_id"], len(c["mask"]), c["row_filter"]) for c in got], "config_id int, features int, row_filter string")


@query("c11_add_kill", f"WITH {CURVES_SQL} SELECT DISTINCT config_id FROM curves WHERE config_id % 3 <> 0 UNION ALL SELECT (100 + i)::int FROM range(5) t(i)")
def c11(spark, sf_dir):
    ids = curves(spark).select("config_id").distinct()
    return P.next_configs(ids, ids.where("config_id % 3 = 0"), spark.range(5).select((F.col("id") + 100).cast("int").alias("config_id")))


@query("c12_one_at_a_time", "SELECT p::int AS p, 1.0::double / p AS utilisation FROM range(1, 9) t(p)")
def c12(spark, sf_dir):
    """A single configuration keeps one of p workers busy."""
    import numpy as np

    from modelsweep.plans import schedule as S

    rows = [(p, p / (p * S.makespan(S.cyclic(np.ones((1, p)))))) for p in range(1, 9)]
    return spark.createDataFrame(rows, "p int, utilisation double")


@query("c13_plateau", f"""WITH {CURVES_SQL}, w AS (SELECT *, min(value) OVER (PARTITION BY config_id ORDER BY epoch ROWS BETWEEN UNBOUNDED PRECEDING AND 2 PRECEDING) AS b,
min(value) OVER (PARTITION BY config_id ORDER BY epoch ROWS BETWEEN 1 PRECEDING AND CURRENT ROW) AS r FROM curves)
SELECT config_id, min(epoch) AS stop_epoch FROM w WHERE b IS NOT NULL AND r > b - 0.9 GROUP BY config_id""")
def c13(spark, sf_dir):
    return P.plateau(curves(spark), 2, 0.9)


@query("wn1_rank_per_epoch", f"WITH {CURVES_SQL} SELECT config_id, epoch, rank() OVER w AS r, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM curves WINDOW w AS (PARTITION BY epoch ORDER BY value, config_id)")
def wn1(spark, sf_dir):
    from pyspark.sql import Window

    w = Window.partitionBy("epoch").orderBy("value", "config_id")
    return curves(spark).select("config_id", "epoch", F.rank().over(w).cast("long").alias("r"), F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))
