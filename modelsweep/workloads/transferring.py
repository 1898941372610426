"""Staged feature transfer against its baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from modelsweep.operators import transfer as T
from modelsweep.registry import query
from modelsweep.sources import catalog

TRUNK = T.Trunk(64, (16, 8, 4))
LAYERS = [1, 2, 3]


def weight_sql(layer: int, i: str, j: str) -> str:
    return f"(((31 * {i} + 17 * {j} + 7 * {layer}) % 13 - 6) / 32.0)"


_LAYERS_SQL = f"""WITH f0 AS (SELECT vec_id AS row_id, i, embedding[i + 1]::double AS v FROM embeddings, range(64) t(i)),
f1 AS (SELECT row_id, j AS i, greatest(sum(v * {weight_sql(1, 'i', 'j')}), 0) AS v FROM f0, range(16) t(j) GROUP BY ALL),
f2 AS (SELECT row_id, j AS i, greatest(sum(v * {weight_sql(2, 'i', 'j')}), 0) AS v FROM f1, range(8) t(j) GROUP BY ALL),
f3 AS (SELECT row_id, j AS i, greatest(sum(v * {weight_sql(3, 'i', 'j')}), 0) AS v FROM f2, range(4) t(j) GROUP BY ALL)"""
FEATURES_SQL = _LAYERS_SQL + " SELECT 1 AS layer, row_id, round(sum(v), 4) AS total FROM f1 GROUP BY row_id UNION ALL SELECT 2, row_id, round(sum(v), 4) FROM f2 GROUP BY row_id UNION ALL SELECT 3, row_id, round(sum(v), 4) FROM f3 GROUP BY row_id"


def _total(df):
    return df.select("row_id", F.round(F.aggregate("features", F.lit(0.0), lambda s, v: s + v), 4).alias("total"))


def _features(spark, sf_dir, plan):
    """A row a layer and embedding: the sum of its features (the stand-in for a trained head; what it sees is what heads see)."""
    got = plan(catalog.embeddings_sign(spark, sf_dir), TRUNK, LAYERS, lambda view: catalog.materialise(_total(view), "head"))
    out = None
    for n, df in got.items():
        part = df.select(F.lit(n).alias("layer"), "row_id", "total")
        out = part if out is None else out.unionByName(part)
    return out


@query("d02_repeated", FEATURES_SQL)
def d02(spark, sf_dir):
    return _features(spark, sf_dir, T.plan_repeated)


@query("d03_all_at_once", FEATURES_SQL)
def d03(spark, sf_dir):
    return _features(spark, sf_dir, T.plan_all_at_once)


@query("d04_staged", FEATURES_SQL)
def d04(spark, sf_dir):
    return _features(spark, sf_dir, T.plan_staged)


@query("d01_trunk_layer", _LAYERS_SQL + " SELECT row_id, list(round(v, 4) ORDER BY i) AS features FROM f1 GROUP BY row_id")
def d01(spark, sf_dir):
    return T.segment(catalog.embeddings_sign(spark, sf_dir), TRUNK, 0, 1).select("row_id", F.transform("features", lambda v: F.round(v, 4)).alias("features"))


@query("d06_pool", "SELECT vec_id AS row_id, list(round(m, 5) ORDER BY g) AS pooled FROM (SELECT vec_id, i // 8 AS g, avg(embedding[i + 1]::double) AS m FROM embeddings, range(64) t(i) GROUP BY ALL) GROUP BY vec_id")
def d06(spark, sf_dir):
    # a mean below zero that rounds to zero keeps its sign, as in SQL; Spark's round drops it
    rounded = lambda v: F.when((v < 0) & (v > -0.000005), F.lit(-0.0)).otherwise(F.round(v, 5))
    return catalog.embeddings_sign(spark, sf_dir).select("row_id", F.transform(T.pool("features", 8), rounded).alias("pooled"))


@query("d07_stitch", "SELECT vec_id AS row_id, 128 AS width, round(list_sum(list_transform(embedding, lambda x: x::double)), 4) AS mean_sum FROM embeddings")
def d07(spark, sf_dir):
    t = catalog.embeddings_sign(spark, sf_dir).select("row_id", F.col("features").alias("a"), F.col("features").alias("b"))
    return t.select("row_id", F.size(T.stitch(["a", "b"], "concat")).alias("width"), F.round(F.aggregate(T.stitch(["a", "b"], "mean"), F.lit(0.0), lambda s, v: s + v), 4).alias("mean_sum"))


@query("d08_heads_over_layers")
def d08(spark, sf_dir):
    """Three heads on each layer, which rotate over the shards of the layer's view: validation loss of every layer and head."""
    from modelsweep.operators import rotation, shards

    heads = [{"config_id": i, "arch": a, "lr": lr, "batch_size": 32} for i, (a, lr) in enumerate([("logistic", 0.5), ("logistic", 0.1), ("mlp8", 0.1)])]

    def train(view):
        rows = shards.split(view)
        return rotation.fit(shards.assign(rows.where("NOT is_valid"), 2), 2, heads, 2, validation=rows.where("is_valid")).validation

    got = T.plan_staged(catalog.embeddings_sign(spark, sf_dir), TRUNK, LAYERS, train)
    return spark.createDataFrame([(n, heads[c]["arch"], heads[c]["lr"], round(v, 4)) for n, losses in got.items() for c, e, v in losses if e == 1], "layer int, head string, lr double, loss double")


@query("w_ft_measured")
def w_ft_measured(spark, sf_dir):
    """Three layers of a trunk that costs something, a head on each, by every plan: seconds, multiplications a row, and bytes of the
    features against those of the input."""
    import time

    trunk, layers = T.Trunk(64, (1536, 1536, 1536, 768)), [2, 3, 4]
    rows = catalog.materialise(catalog.embeddings_sign(spark, sf_dir), "images")
    work, out = T.flops(trunk, layers), []
    for name, plan in (("repeated", T.plan_repeated), ("all at once", T.plan_all_at_once), ("staged", T.plan_staged)):
        began = time.perf_counter()
        # what a head's training reads: every feature, once
        got = plan(rows, trunk, layers, lambda view: view.agg(F.sum(F.aggregate("features", F.lit(0.0), lambda s, v: s + v)).alias("s"), F.sum(F.size("features")).alias("n")).first())
        out.append((name, time.perf_counter() - began, work[name], max(r["n"] for r in got.values()) / rows.agg(F.sum(F.size("features"))).first()[0]))
    return spark.createDataFrame(out, "plan string, seconds double, work long, blow_up double")


@query("d10_text_features", """WITH w AS (SELECT conv_id, turn, unnest(list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')) AS w FROM conversations)
SELECT conv_id, turn, (('0x'||substr(md5(w),1,8))::bigint % 16)::int AS slot, count(*)::double AS n FROM w GROUP BY ALL""")
def d10(spark, sf_dir):
    t = T.text_features(catalog.table(spark, sf_dir, "conversations").select("conv_id", "turn", "text"), "text", 16)
    return t.select("conv_id", "turn", F.posexplode("features").alias("slot", "n")).where("n > 0")


@query("d10_text_ngrams", """WITH w AS (SELECT conv_id, turn, list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '') AS w FROM conversations),
g AS (SELECT conv_id, turn, unnest(w) AS w FROM w UNION ALL SELECT conv_id, turn, w[i] || ' ' || w[i + 1] FROM (SELECT conv_id, turn, w, unnest(range(1, len(w))) AS i FROM w))
SELECT conv_id, turn, (('0x'||substr(md5(w),1,8))::bigint % 16)::int AS slot, count(*)::double AS n FROM g GROUP BY ALL""")
def d10n(spark, sf_dir):
    """Words and pairs of words."""
    t = T.text_features(catalog.table(spark, sf_dir, "conversations").select("conv_id", "turn", "text"), "text", 16, ngrams=2)
    return t.select("conv_id", "turn", F.posexplode("features").alias("slot", "n")).where("n > 0")


@query("d01_conv_layer", """WITH p AS (SELECT vec_id AS row_id, r, c, o, dr * 3 + dc AS i, embedding[(r + dr) * 8 + c + dc + 1]::double AS v FROM embeddings, range(6) a(r), range(6) b(c), range(3) d(dr), range(3) e(dc), range(2) f(o)),
z AS (SELECT row_id, r, c, o, greatest(sum(v * (((31 * i + 17 * o + 7) % 13 - 6) / 32.0)), 0) AS v FROM p GROUP BY ALL)
SELECT row_id, count(*)::int AS width, round(sum(v), 4) AS total FROM z GROUP BY row_id""")
def d01c(spark, sf_dir):
    """One convolution of the 8 x 8 images, two maps."""
    t = T.segment(catalog.embeddings_sign(spark, sf_dir), T.ConvTrunk(8, (2, 2)), 0, 1)
    return t.select("row_id", F.size("features").alias("width"), F.round(F.aggregate("features", F.lit(0.0), lambda s, v: s + v), 4).alias("total"))


@query("m11_redundant_compute", "SELECT * FROM (VALUES ('repeated', 1024 + 1024 + 128 + 1024 + 128 + 32), ('staged', 1024 + 128 + 32), ('all at once', 1024 + 128 + 32)) t(plan, work)")
def m11(spark, sf_dir):
    return spark.createDataFrame(list(T.flops(TRUNK, LAYERS).items()), "plan string, work int")


@query("m12_feature_blow_up", "SELECT doc_id AS row_id, round(16 * 8.0 / octet_length(encode(text)), 6) AS ratio FROM documents WHERE text <> ''")
def m12(spark, sf_dir):
    """Bytes of the first trunk layer's features against those of the text, document by document."""
    docs = catalog.table(spark, sf_dir, "documents").where("text <> ''").select(F.col("doc_id").alias("row_id"), F.octet_length("text").cast("double").alias("label"), "text")
    layer = T.segment(T.text_features(docs, "text", 32), T.Trunk(32, (16,)), 0, 1)
    return layer.select("row_id", F.round(F.size("features") * 8.0 / F.col("label"), 6).alias("ratio"))
