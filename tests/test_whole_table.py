"""The stale-gradient simulation takes every row of its table."""

import numpy as np
import pytest

from modelsweep.functions import learners
from modelsweep.operators import baselines, shards
from modelsweep.workloads import more

C = {"config_id": 0, "arch": "logistic", "lr": 0.5, "batch_size": 10}


@pytest.fixture(scope="module")
def data(spark):
    x = np.random.default_rng(3).normal(size=(2537, 4))
    return spark.createDataFrame([(i, r.tolist(), float(r[0] > 0)) for i, r in enumerate(x)], "row_id long, features array<double>, label double")


@pytest.mark.parametrize("p, seed", [(1, None), (2, None), (2, 3), (3, 4)])
def test_stream_equals_blocks(data, p, seed):
    dealt = shards.assign(data, p)
    rows = dealt.orderBy("shard", "pos").toPandas()
    blocks = [(np.array(g.features.tolist()), g.label.to_numpy()) for _, g in rows.groupby("shard")]
    assert baselines.step_async_stream(dealt, p, C, 2, seed) == baselines.step_async(blocks, C, 2, seed)


def test_bl7_reads_every_row(spark, data, monkeypatch):
    """Each training of the query makes as many steps as its table has mini-batches."""
    states = []
    for name in ("step_async_stream", "sequential_stream"):
        real = getattr(baselines, name)
        monkeypatch.setattr(baselines, name, lambda *a, real=real: states.append(real(*a)) or states[-1])
    monkeypatch.setattr(more.catalog, "embeddings_sign", lambda spark, sf_dir: data)
    assert tuple(more.bl7(spark, "").first()) == (True, True)
    assert [learners.load(s)["step"] for s in states] == [254] * 4
