"""Per-step exchanges: rounds that models share, the ring over connected pairs of sockets, and the bytes of a state."""

import io
import socket
import threading
import zlib

import numpy as np
import pytest

from modelsweep.functions import learners as L
from modelsweep.operators import baselines, exchange, shards


def test_rounds_are_the_steps_of_each_batch_size_in_the_order_of_their_rows():
    for sizes, rows in (([16], 40), ([16, 32], 97), ([3, 7], 22), ([5], 0), ([8], 3)):
        rounds = list(baselines._rounds(sizes, rows))
        for b in sizes:
            assert [step for due in rounds for size, step in due if size == b] == list(range(-(-rows // b)))
        ends = [{min((step + 1) * b, rows) for b, step in due} for due in rounds]
        assert all(len(e) == 1 for e in ends) and [min(e) for e in ends] == sorted({min(e) for e in ends})


def test_models_of_two_batch_sizes_step_centrally_as_each_does_alone(spark):
    x = np.random.default_rng(5).normal(size=(203, 3))
    rows = shards.assign(spark.createDataFrame([(i, r.tolist(), float(r[0] > 0)) for i, r in enumerate(x)], "row_id long, features array<double>, label double"), 3)
    configs = [{"config_id": i, "arch": "mlp4", "lr": 0.1, "batch_size": b, "seed": 1} for i, b in enumerate((16, 10, 32))]
    spark.sparkContext.setJobGroup("rounds", "rounds")
    try:
        run = baselines.step_sync(rows, 3, configs, 1)
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    alone = [baselines.step_sync(rows, 3, [c], 1) for c in configs]
    assert [run.states[c] for c in range(3)] == [one.states[c] for c, one in enumerate(alone)]
    assert sorted(run.log) == sorted(r for one in alone for r in one.log)


def _pairs(n):
    """A ring of n members, each linked to the next by a connected pair."""
    links, rings = [socket.socketpair() for _ in range(n)], []
    for i in range(n):
        ring = exchange.Ring.__new__(exchange.Ring)
        ring.size, ring.rank, ring.sent, ring.right, ring.left = n, i, 0, links[i][0], links[i - 1][1]
        for s in (ring.right, ring.left):
            s.setblocking(False)
        rings.append(ring)
    return rings


def _all(rings, work):
    out = [None] * len(rings)
    threads = [threading.Thread(target=lambda i=i: out.__setitem__(i, work(rings[i], i)), daemon=True) for i in range(len(rings))]
    for t in threads:
        t.start()
    for t in threads:
        t.join(60)
    for r in rings:
        r.close()
    return out


@pytest.mark.parametrize("size", [1, 3, 1000, 2_000_000])  # 1: empty chunks; the last: chunks that no buffer takes whole
def test_ring_adds_up(size):
    x = np.random.default_rng(1).normal(size=(4, size))
    rings = _pairs(4)
    for got, most in _all(rings, lambda ring, i: (ring.add_up(x[i]), ring.most(i * 10))):
        assert np.allclose(got, x.sum(0), rtol=0, atol=1e-12) and most == 30
    assert sum(r.sent for r in rings) == 8 * (6 * size + 4 * 6 + 2 * 4 * 3)


def test_models_that_step_together_go_round_once_and_step_as_each_does_alone():
    rng = np.random.default_rng(2)
    x, y = rng.normal(size=(4, 8, 5)), rng.integers(0, 2, (4, 8)).astype(float)
    configs = [{"config_id": i, "arch": a, "lr": 0.5, "batch_size": 8, "optimizer": "adam"} for i, a in enumerate(("logistic", "mlp3", "mlp4x2"))]
    models = lambda own: [(L.build(c, 5), L.start(c, 5), c) for c in own]
    turns = []

    def work(own):
        def run(ring, i):
            held, real = models(own), ring.add_up
            ring.add_up = lambda v: turns.append(len(own)) or real(v)
            n = 8 if i else 0  # the first member has no row
            for _ in range(3):
                baselines.gang_step(ring, held, [(x[i][:n], y[i][:n])] * len(own))
            return [s["weights"] for _, s, _ in held]

        return run

    together = _all(_pairs(4), work(configs))
    assert turns == [3] * 4 * 3
    for j, c in enumerate(configs):
        for one, many in zip(_all(_pairs(4), work([c])), together, strict=True):
            assert all(np.allclose(one[0][k], many[j][k], rtol=0, atol=1e-12) for k in one[0])


def test_chunks_leave_at_once(monkeypatch):
    """No listening and no connection: what the ring asks of its sockets."""

    class Fake:
        def __init__(self):
            self.asked = []

        def setsockopt(self, *what):
            self.asked.append(what)

        setblocking = settimeout = lambda self, x: None
        getsockname, close = lambda self: ("here", 1), lambda self: None

        def accept(self):
            self.link = Fake()
            return self.link, None

    class Gang:
        getTaskInfos = staticmethod(lambda: [1, 2])
        allGather = staticmethod(lambda said: [said, "0,1,there,2"])

    listening, right = Fake(), Fake()
    monkeypatch.setattr(exchange.socket, "create_server", lambda at: listening)
    monkeypatch.setattr(exchange.socket, "create_connection", lambda at, timeout: right)
    exchange.Ring(Gang, 0, 0)
    want = (socket.IPPROTO_TCP, socket.TCP_NODELAY, 1)
    assert want in right.asked and want in listening.link.asked


def test_large_models_step_alone(monkeypatch):
    monkeypatch.setattr(baselines, "TOGETHER_BYTES", 8 * 50)
    models = [(None, {"config_id": i, "arch": a, "batch_size": 4}, 5) for i, a in enumerate(("logistic", "logistic", "mlp30", "logistic"))]
    assert list(baselines._together(models)) == [[0, 1], [2], [3]]


def test_states_of_earlier_versions_are_read():
    w = {"w0": np.arange(6.0).reshape(2, 3), "b": np.array([0.5])}
    np.savez(out := io.BytesIO(), **{"w_" + k: v for k, v in w.items()}, s_one_w0=w["w0"] + 1, step=7)
    got = L.load(b"MS1" + zlib.crc32(out.getvalue()).to_bytes(4, "little") + out.getvalue())
    again = L.load(L.dump(got))
    for one in (got, again):
        assert one["step"] == 7 and np.array_equal(one["weights"]["w0"], w["w0"]) and np.array_equal(one["slots"]["one"]["w0"], w["w0"] + 1)
    assert again["weights"]["w0"].flags.writeable and list(again["weights"]) == list(got["weights"])
