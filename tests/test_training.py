"""Rotation is sequential SGD: equality, invariants, learners, faults, plan shape."""

import hashlib

import numpy as np
import pandas as pd
import pytest

from modelsweep.functions import learners as L
from modelsweep.operators import baselines, hybrids, rotation, shards
from modelsweep.plans import costs, schedule

CONFIGS = [{"config_id": i, "arch": a, "lr": 0.05, "batch_size": 7, "optimizer": o, "l2": 1e-3, "seed": 2} for i, (a, o) in enumerate([("linear", "sgd"), ("logistic", "momentum"), ("mlp5", "adam"), ("rnn3", "adagrad"), ("conv2", "sgd"), ("seq2", "sgd"), ("seqrnn2x3", "sgd")])]


@pytest.fixture(scope="module")
def rows(spark):
    rng = np.random.default_rng(0)
    x = rng.standard_normal((90, 16))
    return spark.createDataFrame(pd.DataFrame({"row_id": np.arange(90), "features": x.tolist(), "label": (x[:, 0] * x[:, 1] > 0).astype(float)})).cache()


@pytest.fixture(scope="module")
def placed(rows):
    return shards.assign(rows, 3).cache()


def digests(states):
    return {c: hashlib.sha256(p).hexdigest() for c, p in states.items()}


@pytest.mark.parametrize("config", CONFIGS, ids=lambda c: c["arch"])
def test_gradients(config):
    rng = np.random.default_rng(1)
    x, y = rng.standard_normal((9, 16)), rng.integers(0, 2, 9).astype(float)
    learner = L.build(config | {"l2": 0.0}, 16)
    w = {k: v + 0.1 * rng.standard_normal(v.shape) for k, v in learner.init(3).items()}
    g = learner.gradient(w, x, y)
    for k in w:
        for i in range(min(4, w[k].size)):
            up, down = ({**w, k: w[k] + s * 1e-6 * (np.arange(w[k].size) == i).reshape(w[k].shape)} for s in (1, -1))
            slope = (learner.loss(up, x, y).mean() - learner.loss(down, x, y).mean()) / 2e-6
            assert abs(slope - g[k].ravel()[i]) < 1e-5


def test_state_bytes_are_the_identity():
    payload, _ = L.run_pass(None, np.ones((5, 16)), np.ones(5), CONFIGS[2])
    assert L.dump(L.load(payload)) == payload
    with pytest.raises(ValueError):
        L.load(payload[:-3] + b"abc")


def test_adam_two_steps():
    state = {"weights": {"w": np.array([1.0])}, "slots": {}, "step": 0}
    for g in (0.5, -0.25):
        L.apply(state, {"w": np.array([g])}, {"lr": 0.1, "optimizer": "adam"})
    m, v, w = 0.0, 0.0, 1.0
    for t, g in ((1, 0.5), (2, -0.25)):
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w -= 0.1 * (m / (1 - 0.9**t)) / ((v / (1 - 0.999**t)) ** 0.5 + 1e-8)
    assert abs(state["weights"]["w"][0] - w) < 1e-12


def test_shards_are_balanced_and_whole(rows, placed):
    got = placed.toPandas()
    assert sorted(got.row_id) == list(range(90)) and set(got.groupby("shard").size()) == {30}
    assert all(sorted(g.pos) == list(range(30)) for _, g in got.groupby("shard"))


def test_rotation_equals_sequential_bit_for_bit(placed):
    one = rotation.fit_waves(placed, 3, CONFIGS, 2)
    assert digests(one.states) == digests(baselines.sequential(placed, 3, CONFIGS, 2).states)
    assert digests(one.states) == digests(rotation.fit_async(placed, 3, CONFIGS, 2, failures={(1, 0, 1)}).states)
    assert digests(one.states) == digests(baselines.remote_read(placed, 3, CONFIGS, 2).states)
    met = {(r[0], r[1], r[3]) for r in one.log}
    assert len(met) == len(one.log) == len(CONFIGS) * 2 * 3


def test_random_orders_replay(placed):
    for run in (rotation.fit_waves(placed, 3, CONFIGS, 1, schedule="random", seed=4), rotation.fit_async(placed, 3, CONFIGS, 1, order="random", seed=4)):
        assert digests(rotation.replay(placed, 3, CONFIGS, run.log).states) == digests(run.states)


def test_one_shard_makes_all_strategies_equal(rows):
    one = shards.assign(rows, 1)
    want = digests(baselines.sequential(one, 1, CONFIGS[:2], 1).states)
    assert digests(baselines.epoch_average(one, 1, CONFIGS[:2], 1).states) == want
    assert digests(baselines.step_sync(one, 1, CONFIGS[:2], 1).states) == want
    x, y = np.array(one.orderBy("pos").toPandas().features.tolist()), one.orderBy("pos").toPandas().label.to_numpy()
    assert hashlib.sha256(baselines.step_async([(x, y)], CONFIGS[1], 1, None)).hexdigest() == want[1]


def test_central_and_ring_agree(placed):
    one, two = baselines.step_sync(placed, 3, CONFIGS[:1], 1), baselines.step_sync_ring(placed, 3, CONFIGS[:1], 1)
    assert np.allclose(L.load(one.states[0])["weights"]["w"], L.load(two.states[0])["weights"]["w"], atol=1e-12)


def test_wave_moves_states_not_data(rows):
    """A wave has neither exchange nor sort; sharding deals whole rows by shard once."""
    data = rotation.place(shards.assign(rows, 3), 3)
    data.count()
    plan = rotation.wave_plan(data, {})._jdf.queryExecution().executedPlan().toString()
    lines = plan.splitlines()
    scan = next(i for i, x in enumerate(lines) if "InMemoryTableScan" in x)
    assert not any(n in x for x in lines[:scan] for n in ("Exchange", "Sort"))
    kept = [x for x in plan.split("== Initial Plan ==")[-1].splitlines() if "features" in x and " Exchange " in f" {x} "]
    assert sum("passthrough" in x for x in kept) <= 1 and plan.count("Exchange shufflepartitionidpassthrough") >= 1
    data.unpersist()


def test_payloads_stay_away_from_the_driver(spark, placed):
    """States of 2 MB each rotate under a result limit that they would break."""
    limit = spark.sparkContext._conf.get("spark.driver.maxResultSize", "1g")
    run = rotation.fit(placed, 3, [{"config_id": 0, "arch": "mlp16000", "lr": 0.01, "batch_size": 30}], 1)
    assert isinstance(run.states, rotation.States) and len(run.states[0]) > 1 << 21 and limit
    assert all(r[6] > 1 << 21 for r in run.log)


def test_a_pass_streams_over_blocks():
    rng = np.random.default_rng(3)
    x, y = rng.standard_normal((101, 16)), rng.integers(0, 2, 101).astype(float)
    for c in CONFIGS:
        one = L.Pass(None, c)
        for i in range(0, 101, 9):
            one.feed(x[i : i + 9], y[i : i + 9])
        assert one.finish() == (*L.run_pass(None, x, y, c), 101)


def test_row_filters_choose_the_rows_of_a_configuration(rows):
    c = {"config_id": 0, "arch": "logistic", "lr": 0.1, "batch_size": 5}
    one = shards.assign(rows, 2)
    got = rotation.fit(one, 2, [c, c | {"config_id": 1, "row_filter": "label > 0.5"}], 1)
    part = one.where("label > 0.5").orderBy("shard", "pos").toPandas()
    payload = None
    for s in (1, 0):
        own = part[part["shard"] == s]
        payload, _ = L.run_pass(payload, np.array(own.features.tolist()), own.label.to_numpy(), c | {"config_id": 1, "row_filter": "label > 0.5"})
    assert got.states[1] == payload and got.states[1] != got.states[0]
    assert {r["config_id"]: r["rows"] for r in rotation.validate(rows, got.states, [c, c | {"config_id": 1, "row_filter": "label > 0.5"}]).collect()}[1] == len(part)


def test_procedures_see_validation_losses(placed, rows):
    seen = []

    def note(epoch, losses):
        seen.append(losses)
        return sorted(losses), []

    got = rotation.fit(placed, 3, CONFIGS[:2], 2, procedure=note, validation=rows)
    want = {r["config_id"]: r["loss"] for r in rotation.validate(rows, got.states, CONFIGS[:2]).collect()}
    assert seen[-1] == want and [(c, e) for c, e, _ in got.validation] == [(0, 0), (1, 0), (0, 1), (1, 1)]


def test_team_rotation_keeps_every_worker_busy(placed):
    c = [CONFIGS[0] | {"batch_size": 10}]
    run = hybrids.team_rotation(placed, 3, c, 1)
    assert sorted(r[3] for r in run.log) == [0, 1, 2]
    assert np.allclose(L.load(run.states[0])["weights"]["w"], L.load(baselines.step_sync(placed, 3, c, 1).states[0])["weights"]["w"], atol=1e-12)


def test_parameter_server_with_one_worker_is_sequential(rows, placed):
    one = shards.assign(rows, 1)
    c = CONFIGS[1]
    payload, counts = baselines.parameter_server(one, 1, c, 1)
    assert np.allclose(L.load(payload)["weights"]["w"], L.load(baselines.sequential(one, 1, [c], 1).states[1])["weights"]["w"], atol=1e-12)
    assert counts["steps"] == 13 and counts["stale"] == 0
    _, many = baselines.parameter_server(placed, 3, c, 2)
    assert many["steps"] == 2 * 3 * 5


def test_shards_of_few_rows(spark):
    few = spark.createDataFrame([(i, [1.0, float(i)], 1.0) for i in range(2)], "row_id long, features array<double>, label double")
    assert shards.assign(few, 4).count() == 2
    assert {r["shard"] for r in shards.assign(few, 4).collect()} == {0, 2}
    got = rotation.fit(shards.assign(few, 4), 4, [CONFIGS[0]], 2)
    assert sum(r[4] for r in got.log) == 4
    assert shards.assign(few.where("false"), 3).count() == 0
    assert len(rotation.fit(shards.assign(few.where("false"), 3), 3, [CONFIGS[0]], 1).states) == 0


def test_fused_models_equal_separate_ones(rows):
    one = shards.assign(rows, 3)
    configs = [{"config_id": i, "arch": "linear", "lr": lr, "batch_size": 30} for i, lr in enumerate([0.01, 0.1])]
    fused = hybrids.fused(one, 3, configs, 1)
    for i, c in enumerate(configs):
        w = None
        for s in baselines.visiting_order(0, 1, 3):
            part = one.where(f"shard = {s}").orderBy("pos").toPandas()
            w, _ = L.run_pass(w, np.array(part.features.tolist()), part.label.to_numpy(), c)
        assert np.allclose(L.load(fused[i])["weights"]["w"], L.load(w)["weights"]["w"])


def test_two_stage_gradient_is_the_whole_one():
    c = {"config_id": 0, "arch": "mlp4x3", "lr": 0.1, "batch_size": 5}
    x, y = np.arange(30.0).reshape(5, 6) / 30, np.arange(5) % 2.0
    w = L.build(c, 6).init(1)
    low, high = hybrids.layer_split(w, 1)
    assert {*low} == {"w0", "b0"} and {*low, *high} == {*w}
    g, crossing = hybrids.split_gradient(c, w, 1, x, y)
    whole = L.build(c, 6).gradient(w, x, y)
    assert crossing == 2 * 5 * 4 and all(np.allclose(g[k], whole[k]) for k in w)


def test_mutants_of_a_schedule_are_caught(spark):
    good = schedule.cyclic(np.ones((3, 3)))
    assert {r["n"] for r in schedule.violations(schedule.frame(spark, good), 3, 3).collect()} == {0}
    bad = good[:-1] + [(0, 0, 0, 0.5, 1.5)]
    assert sum(r["n"] for r in schedule.violations(schedule.frame(spark, bad), 3, 3).collect()) >= 3


def test_worked_cost_values(spark):
    got = {r["strategy"]: r for r in costs.predict(spark.createDataFrame([(16, 8, 10, 0.1, 900.0, 8_000_000, 200, 3.0)], "k int, p int, e int, m double, d double, n long, b int, c double")).collect()}
    near = lambda a, b: abs(a - b) < 1e-6 * max(1, b)
    assert near(got["rotation"]["network_gb"], 128) and near(got["epoch averaging"]["network_gb"], 256)
    assert near(got["task parallel remote"]["network_gb"], 144_000) and near(got["task parallel replicated"]["storage_gb"], 7200)
    assert near(got["step sync central"]["network_gb"] / got["rotation"]["network_gb"], 10_000)


@pytest.mark.parametrize("k,p", [(1, 1), (2, 5), (5, 2), (4, 4)])
def test_dense_schedules_keep_the_bound(k, p):
    t = schedule.times(k, p, 3)
    for passes in (schedule.random_dense(t, 1), schedule.longest_first(t), schedule.cyclic(t)):
        assert len(passes) == k * p
        assert schedule.makespan(passes) >= schedule.lower_bound(t) - 1e-9
    assert schedule.makespan(schedule.random_dense(t, 1)) <= 2 * schedule.lower_bound(t) + 1e-9


def test_convergence_rotation_beats_averaging(spark):
    """On a target that needs a hidden layer, averaging once an epoch lags behind sequential SGD."""
    from modelsweep.sources import catalog

    rows = shards.assign(catalog.embeddings_xor(spark, "/root/testdata/sf0.01"), 8)
    config = [{"config_id": 0, "arch": "mlp32", "lr": 0.2, "batch_size": 16, "seed": 2}]
    one = rotation.fit_waves(rows, 8, config, 4).metrics[-1][2]
    two = baselines.epoch_average(rows, 8, config, 4).metrics[-1][2]
    assert one < two
