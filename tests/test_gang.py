"""Gangs on fewer slots than shards."""

import numpy as np
import pytest

from modelsweep.functions import learners
from modelsweep.operators import baselines, shards

CONFIGS = [{"config_id": i, "arch": a, "lr": 0.1, "batch_size": 16, "seed": 1} for i, a in enumerate(("logistic", "mlp4"))]


def test_slots_are_those_of_the_session(spark):
    assert baselines.slots(spark) == 4


@pytest.mark.parametrize("n", [413, 5])  # 5: some shards are empty
def test_one_member_with_all_shards_steps_as_eight_do(spark, monkeypatch, n):
    x = np.random.default_rng(1).normal(size=(n, 3))
    rows = shards.assign(spark.createDataFrame([(i, r.tolist(), float(r[0] > 0)) for i, r in enumerate(x)], "row_id long, features array<double>, label double"), 8)
    monkeypatch.setattr(baselines, "slots", lambda spark: 1, raising=False)
    ring, central = baselines.step_sync_ring(rows, 8, CONFIGS, 2), baselines.step_sync(rows, 8, CONFIGS, 2)
    assert sum(r[4] for r in ring.log) == n * len(CONFIGS) * 2
    for c in (0, 1):
        one, two = learners.load(ring.states[c]), learners.load(central.states[c])
        assert one["step"] == two["step"]
        assert all(np.allclose(one["weights"][k], two["weights"][k], rtol=0, atol=1e-10) for k in one["weights"])


def test_central_sync_is_a_job_an_epoch_whatever_the_steps(spark):
    x = np.random.default_rng(2).normal(size=(600, 3))
    rows = shards.assign(spark.createDataFrame([(i, r.tolist(), float(r[0] > 0)) for i, r in enumerate(x)], "row_id long, features array<double>, label double"), 3)
    spark.sparkContext.setJobGroup("central", "central")
    try:
        run = baselines.step_sync(rows, 3, CONFIGS, 2)
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(run.log) == 2 * 2 * 13 and sum(r[4] for r in run.log) == 600 * 2 * 2
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup("central")) < 2 * 13  # those that deal the rows, and 2


def test_central_sync_starts_again_with_a_stage_that_runs_again(tmp_path):
    """A member of the first attempt is lost; the centre leaves it when a second attempt has begun, and takes that one's messages."""
    top, job = baselines.Box(str(tmp_path)), baselines.Future()
    top.post("begun-9", b"")
    first, check = baselines._begun(top, str(tmp_path), job)
    top.post("begun-11", b"")
    with pytest.raises(baselines._Again):
        list(baselines._centre(first, 1, {0: CONFIGS[0]}, {}, 2, check))
    second, check = baselines._begun(top, str(tmp_path), job)
    assert first.path.endswith("a9") and second.path.endswith("a11")
    job.set_exception(ValueError("failed"))
    with pytest.raises(ValueError, match="failed"):
        list(baselines._centre(second, 1, {0: CONFIGS[0]}, {}, 2, check))
