import numpy as np
import pandas as pd

from modelsweep import meta
from modelsweep.api import Backend, Search, Store
from modelsweep.search import procedures as P


def data(spark, n=80):
    x = np.random.default_rng(0).standard_normal((n, 3))
    return spark.createDataFrame(pd.DataFrame({"row_id": range(n), "features": x.tolist(), "label": (x @ [1.0, 2.0, -1.0] + 0.5).tolist()}))


def test_four_steps_find_the_best_and_log_all(spark, tmp_path):
    store = f"file://{tmp_path}/runs"
    best = Search(Backend(spark, 2), Store(store), lambda c: c | {"arch": "linear"}, {"lr": [0.001, 0.1], "batch_size": [8]}, epochs=2).fit(data(spark))
    assert best.config["lr"] == 0.1
    assert spark.read.parquet(f"{store}/passes").count() == 2 * 2 * 2
    board = meta.leaderboard(spark.read.parquet(f"{store}/metrics"))
    assert board.where("rank = 1").first()["config_id"] == best.config["config_id"]


def test_halving_kills_and_spares(spark, tmp_path):
    space = {"lr": [0.0001, 0.001, 0.05], "batch_size": [8]}
    full = Search(Backend(spark, 2), Store(f"file://{tmp_path}/a"), lambda c: c | {"arch": "linear"}, space, epochs=2).fit(data(spark))
    cut = Search(Backend(spark, 2), Store(f"file://{tmp_path}/b"), lambda c: c | {"arch": "linear"}, space, epochs=2, procedure=P.Halving(3)).fit(data(spark))
    assert cut.config == full.config and spark.read.parquet(f"{tmp_path}/b/passes").count() == 3 * 2 + 2


def test_hyperband_shares_one_loop():
    configs = [{"config_id": i} for i in range(9 + 5 + 3)]
    band, live, epochs = P.Hyperband(configs, 9, 3), {c["config_id"]: float(c["config_id"]) for c in configs}, 0
    while live and epochs < 9:
        keep, _ = band(epochs, live)
        live, epochs = {c: live[c] for c in keep}, epochs + 1
    assert epochs <= 9 and len(live) <= 3


def test_density_ratio_moves_to_the_good_region():
    tpe = P.DensityRatio({"lr": (1e-4, 1.0)}, seed=1)
    history = [({"lr": lr}, abs(np.log10(lr) + 2)) for lr in np.logspace(-4, 0, 20)]
    assert all(1e-3 < c["lr"] < 1e-1 for c in tpe.propose(history))


def test_asha_promotes_without_waiting():
    asha = P.Asha(eta=2, rungs=2)
    asha.report(0, 0, 1.0)
    assert asha.promote() == []
    asha.report(1, 0, 2.0)
    assert asha.promote() == [(0, 1)] and asha.promote() == []


def test_architectures_are_drawn_by_hash():
    assert P.arch_random([1, 2], [8, 16], 4, 3) == P.arch_random([1, 2], [8, 16], 4, 3)
    assert all(a.startswith("mlp") for a in P.arch_random([1, 2], [8, 16], 4, 3))


def test_metric_is_honoured_and_killed_models_do_not_win(spark, tmp_path):
    x = np.random.default_rng(1).standard_normal((120, 3))
    rows = spark.createDataFrame(pd.DataFrame({"row_id": range(120), "features": x.tolist(), "label": (x[:, 0] > 0).astype(float)}))
    space = {"lr": [0.0, 0.5], "batch_size": [8]}
    for metric in ("loss", "accuracy"):
        got = Search(Backend(spark, 2), Store(f"file://{tmp_path}/{metric}"), lambda c: c | {"arch": "logistic"}, space, epochs=2, metric=metric).fit(rows)
        assert got.config["lr"] == 0.5
    keep_worst = lambda epoch, losses: ([max(losses, key=losses.get)], [])
    assert Search(Backend(spark, 2), Store(f"file://{tmp_path}/k"), lambda c: c | {"arch": "logistic"}, space, epochs=2, procedure=keep_worst).fit(rows).config["lr"] == 0.0
    try:
        Search(Backend(spark, 2), Store("x"), dict, space, 1, metric="beauty")
        raise AssertionError
    except ValueError:
        pass


def test_placements_find_the_same(spark, tmp_path):
    space = {"lr": [0.001, 0.1], "batch_size": [8]}
    best = {p: Search(Backend(spark, 2, p), Store(f"file://{tmp_path}/{p}"), lambda c: c | {"arch": "linear"}, space, epochs=2).fit(data(spark)) for p in ("spark", "waves", "files", "auto")}
    assert len({b.payload for b in best.values()}) == 1
    team = Search(Backend(spark, 4, "auto"), Store(f"file://{tmp_path}/team"), lambda c: c | {"arch": "linear"}, space, epochs=2).fit(data(spark))
    many = Search(Backend(spark, 1, "auto"), Store(f"file://{tmp_path}/many"), lambda c: c | {"arch": "linear"}, {"lr": [0.01 * i for i in range(1, 9)], "batch_size": [8]}, epochs=2).fit(data(spark))
    assert team.config["lr"] == 0.1 and many.config["lr"] > 0.03


def test_evolution_and_density_search_add_configurations():
    first = [{"config_id": i, "arch": a, "lr": 0.1, "batch_size": 4} for i, a in enumerate(["mlp8", "mlp16x8", "mlp32"])]
    keep, add = P.Evolution(first, [4, 8, 16], 2).next(0, {0: 0.3, 1: 0.1, 2: float("nan")})
    assert keep == [1, 0] and [c["config_id"] for c in add] == [3, 4] and all(c["arch"] != "mlp32" and c["arch"].startswith("mlp") for c in add)
    search = P.DensityRatio({"lr": ("log", 0.001, 1.0), "batch_size": ("choice", [4, 8])}, 0.5, 2, 0, {"arch": "mlp8"}, first, keep=1, generations=2)
    keep, add = search.next(0, {0: 0.3, 1: 0.1, 2: 0.2})
    assert keep == [1] and len(add) == 2 and all(0.001 <= c["lr"] <= 1 and c["batch_size"] in (4, 8) and c["arch"] == "mlp8" for c in add)
    assert search.next(1, {1: 0.1, 3: 0.2, 4: 0.3})[1] == []


def test_asha_runs_without_a_barrier(spark):
    from modelsweep.operators import rotation, shards

    dealt = shards.assign(data(spark), 2)
    configs = [{"config_id": i, "arch": "linear", "lr": 0.001 * 3**i, "batch_size": 8} for i in range(6)]
    run = rotation.fit(dealt, 2, configs, 3, procedure=P.Asha(3, 2), validation=data(spark))
    done = {c: 1 + max(e for x, e, _ in run.validation if x == c) for c in range(6)}
    first = sorted((v, c) for c, e, v in run.validation if e == 0)
    assert all(done[c] == 3 for _, c in first[:2]) and set(done.values()) <= {1, 3}
