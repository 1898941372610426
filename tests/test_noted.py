"""Runs in which nothing depends on validation losses score the models of all epochs in one scan."""

import numpy as np
import pytest

from modelsweep.operators import baselines, rotation, shards

CONFIGS = [{"config_id": i, "arch": a, "lr": 0.3, "batch_size": 16, "seed": 1} for i, a in ((3, "logistic"), (8, "mlp4"))]
RUNS = {"rotation": rotation.fit, "waves": rotation.fit_waves, "replicated": baselines.task_parallel, "averaging": baselines.epoch_average, "central": baselines.step_sync}


@pytest.fixture(scope="module")
def rows(spark):
    x = np.random.default_rng(7).normal(size=(300, 3))
    frame = spark.createDataFrame([(i, r.tolist(), float(r[0] > 0)) for i, r in enumerate(x)], "row_id long, features array<double>, label double")
    return shards.assign(frame.where("row_id < 220"), 2).cache(), frame.where("row_id >= 220").cache()


@pytest.mark.parametrize("limit, scans", [(1 << 25, 1), (1, 3)])
@pytest.mark.parametrize("name", RUNS)
def test_all_epochs_are_scored_in_one_scan(rows, monkeypatch, name, limit, scans):
    train, valid = rows
    asked, real = [], rotation.validate
    monkeypatch.setattr(rotation, "SCORED_BYTES", limit, raising=False)
    monkeypatch.setattr(rotation, "validate", lambda *a: asked.append(a) or real(*a))
    run = RUNS[name](train, 2, CONFIGS, 3, validation=valid)
    assert len(asked) == scans
    assert [(c, e) for c, e, _ in run.validation] == [(c, e) for e in range(3) for c in (3, 8)]
    last = {r["config_id"]: r["loss"] for r in real(valid, run.states, CONFIGS).collect()}
    assert {c: v for c, e, v in run.validation if e == 2} == pytest.approx(last, abs=1e-12)


def test_losses_are_those_of_each_epoch(rows):
    train, valid = rows
    keep = lambda epoch, losses: (sorted(losses), [])
    for how in (rotation.fit, rotation.fit_waves):
        noted, each = how(train, 2, CONFIGS, 3, validation=valid), how(train, 2, CONFIGS, 3, procedure=keep, validation=valid)
        assert [r[:2] for r in noted.validation] == [r[:2] for r in each.validation]
        assert [r[2] for r in noted.validation] == pytest.approx([r[2] for r in each.validation], abs=1e-12)
        better = [how(train, 2, CONFIGS, 2, validation=valid, metric="accuracy", **x).validation for x in ({}, {"procedure": keep})]
        assert better[0] == better[1]
