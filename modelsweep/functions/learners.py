"""Learners behind one contract, and training states as bytes.

A learner needs sequential batches only: init(config) -> weights, loss_and_gradient(weights, x, y), predict(weights, x). States
hold weights, optimizer slots and the step count; dump and load are the identity on all of them.
"""

from __future__ import annotations

import functools
import io
import json
import math
import struct
import zlib

import numpy as np

Weights = dict[str, np.ndarray]


_HEAD = struct.Struct("<qI")


def dump(state: dict) -> bytes:
    """MS2, a checksum, the step, and the arrays' places (slot or none, name, type, shape) before their bytes."""
    named = [("", k, np.asarray(v)) for k, v in state["weights"].items()] + [(n, k, np.asarray(v)) for n, slot in state["slots"].items() for k, v in slot.items()]
    places = json.dumps([(n, k, v.dtype.str, v.shape) for n, k, v in named]).encode()
    raw = b"".join([_HEAD.pack(state["step"], len(places)), places, *(v.tobytes() for _, _, v in named)])
    return b"MS2" + zlib.crc32(raw).to_bytes(4, "little") + raw


@functools.lru_cache(1024)
def _places(text: bytes) -> list[tuple]:
    """(slot or none, name, type, shape, bytes) of a payload's arrays."""
    return [(n, k, np.dtype(kind), tuple(shape), np.dtype(kind).itemsize * math.prod(shape)) for n, k, kind, shape in json.loads(text)]


def load(payload: bytes) -> dict:
    raw = payload[7:]
    if payload[:3] not in (b"MS1", b"MS2") or zlib.crc32(raw).to_bytes(4, "little") != payload[3:7]:
        raise ValueError("not a state, or a damaged one")
    state: dict = {"weights": {}, "slots": {}, "step": 0}
    if payload[:3] == b"MS2":
        state["step"], size = _HEAD.unpack_from(raw)
        at = _HEAD.size + size
        for name, k, kind, shape, n in _places(raw[_HEAD.size : at]):
            (state["slots"].setdefault(name, {}) if name else state["weights"])[k] = np.ndarray(shape, kind, raw, at).copy()
            at += n
        return state
    # as earlier versions wrote it
    with np.load(io.BytesIO(raw)) as x:
        for k in x.files:
            if k == "step":
                state["step"] = int(x[k])
            elif k.startswith("w_"):
                state["weights"][k[2:]] = x[k]
            else:
                _, name, key = k.split("_", 2)
                state["slots"].setdefault(name, {})[key] = x[k]
    return state


def _sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


class LinearLSQ:
    def __init__(self, n_in: int, l2: float = 0.0):
        self.n, self.l2 = n_in, l2

    def init(self, seed: int) -> Weights:
        return {"w": np.zeros(self.n), "b": np.zeros(1)}

    def scores(self, w: Weights, x: np.ndarray) -> np.ndarray:
        return x @ w["w"] + w["b"][0]

    predict = scores

    def loss(self, w: Weights, x, y) -> np.ndarray:
        return 0.5 * (self.scores(w, x) - y) ** 2

    def gradient(self, w: Weights, x, y) -> Weights:
        e = self.scores(w, x) - y
        return {"w": x.T @ e / len(y) + self.l2 * w["w"], "b": np.array([e.mean()])}


class Logistic(LinearLSQ):
    """Binary cross-entropy."""

    def predict(self, w, x):
        return _sigmoid(self.scores(w, x))

    def loss(self, w, x, y):
        z = self.scores(w, x)
        return np.logaddexp(0, z) - y * z

    def gradient(self, w, x, y):
        e = _sigmoid(self.scores(w, x)) - y
        return {"w": x.T @ e / len(y) + self.l2 * w["w"], "b": np.array([e.mean()])}


class FusedLSQ(LinearLSQ):
    """Linear least squares for several rates in one tensor: a row of weights a rate. Rates are part of the gradient, so lr is 1."""

    def __init__(self, n_in: int, rates: list[float], l2: float = 0.0):
        super().__init__(n_in, l2)
        self.rates = np.array(rates, float)[:, None]

    def init(self, seed):
        return {"w": np.zeros((len(self.rates), self.n)), "b": np.zeros((len(self.rates), 1))}

    def scores(self, w, x):
        return x @ w["w"].T + w["b"].T

    predict = scores

    def loss(self, w, x, y):
        return (0.5 * (self.scores(w, x) - y[:, None]) ** 2).mean(1)

    def gradient(self, w, x, y):
        e = (self.scores(w, x) - y[:, None]).T
        return {"w": self.rates * (e @ x / len(y) + self.l2 * w["w"]), "b": self.rates * e.mean(1, keepdims=True)}


class MLP:
    """Dense layers with ReLU or tanh; one sigmoid output, or a softmax over n_out classes."""

    def __init__(self, n_in: int, widths: tuple[int, ...], n_out: int = 1, l2: float = 0.0, act: str = "relu"):
        self.sizes, self.l2, self.act, self.n_out = (n_in, *widths, n_out), l2, act, n_out

    def init(self, seed: int) -> Weights:
        rng = np.random.Generator(np.random.Philox(seed))
        out = {}
        for i, (a, b) in enumerate(zip(self.sizes[:-1], self.sizes[1:], strict=True)):
            out[f"w{i}"] = rng.standard_normal((a, b)) * np.sqrt(2 / a)
            out[f"b{i}"] = np.zeros(b)
        return out

    def _forward(self, w, x):
        acts = [x]
        last = len(self.sizes) - 2
        for i in range(last + 1):
            z = acts[-1] @ w[f"w{i}"] + w[f"b{i}"]
            acts.append(z if i == last else np.maximum(z, 0) if self.act == "relu" else np.tanh(z))
        return acts

    def scores(self, w, x):
        return self._forward(w, x)[-1]

    def predict(self, w, x):
        z = self.scores(w, x)
        if self.n_out == 1:
            return _sigmoid(z[:, 0])
        p = np.exp(z - z.max(1, keepdims=True))
        return p / p.sum(1, keepdims=True)

    def loss(self, w, x, y):
        z = self.scores(w, x)
        if self.n_out == 1:
            return np.logaddexp(0, z[:, 0]) - y * z[:, 0]
        z = z - z.max(1, keepdims=True)
        return np.log(np.exp(z).sum(1)) - z[np.arange(len(y)), y.astype(int)]

    def gradient(self, w, x, y):
        acts = self._forward(w, x)
        if self.n_out == 1:
            d = (_sigmoid(acts[-1][:, 0]) - y)[:, None] / len(y)
        else:
            d = self.predict(w, x)
            d[np.arange(len(y)), y.astype(int)] -= 1
            d /= len(y)
        out = {}
        for i in range(len(self.sizes) - 2, -1, -1):
            out[f"w{i}"] = acts[i].T @ d + self.l2 * w[f"w{i}"]
            out[f"b{i}"] = d.sum(0)
            if i:
                d = (d @ w[f"w{i}"].T) * ((acts[i] > 0) if self.act == "relu" else 1 - acts[i] ** 2)
        return out


class Softmax(MLP):
    def __init__(self, n_in: int, n_out: int, l2: float = 0.0):
        super().__init__(n_in, (), n_out, l2)


class Conv2D(MLP):
    """One 3x3 convolution over a square image with ReLU, then a dense output."""

    def __init__(self, side: int, filters: int, n_out: int = 1, l2: float = 0.0):
        self.side, self.f = side, filters
        super().__init__((side - 2) ** 2 * filters, (), n_out, l2)

    def init(self, seed):
        rng = np.random.Generator(np.random.Philox(seed))
        return {"k": rng.standard_normal((9, self.f)) / 3} | super().init(seed + 1)

    def _patches(self, x):
        img = x.reshape(-1, self.side, self.side)
        return np.lib.stride_tricks.sliding_window_view(img, (3, 3), (1, 2)).reshape(len(img), -1, 9)

    def _features(self, w, x):
        p = self._patches(x)
        return p, np.maximum(p @ w["k"], 0)

    def scores(self, w, x):
        return super().scores(w, self._features(w, x)[1].reshape(len(x), -1))

    def gradient(self, w, x, y):
        p, f = self._features(w, x)
        flat = f.reshape(len(x), -1)
        out = super().gradient(w, flat, y)
        z = super().scores(w, flat)
        if self.n_out == 1:
            d = (_sigmoid(z[:, 0]) - y)[:, None] / len(y)
        else:
            d = super().predict(w, flat)
            d[np.arange(len(y)), y.astype(int)] -= 1
            d /= len(y)
        back = (d @ w["w0"].T).reshape(f.shape) * (f > 0)
        out["k"] = np.einsum("npk,npf->kf", p, back) + self.l2 * w["k"]
        return out

    def predict(self, w, x):
        z = self.scores(w, x)
        if self.n_out == 1:
            return _sigmoid(z[:, 0])
        p = np.exp(z - z.max(1, keepdims=True))
        return p / p.sum(1, keepdims=True)


class Conv1D(Conv2D):
    """A width-3 convolution over the features in order, with ReLU, then a dense output."""

    def __init__(self, n_in: int, filters: int, n_out: int = 1, l2: float = 0.0):
        self.f = filters
        MLP.__init__(self, (n_in - 2) * filters, (), n_out, l2)

    def init(self, seed):
        rng = np.random.Generator(np.random.Philox(seed))
        return {"k": rng.standard_normal((3, self.f)) / np.sqrt(3)} | MLP.init(self, seed + 1)

    def _patches(self, x):
        return np.lib.stride_tricks.sliding_window_view(x, 3, 1)


class SimpleRNN:
    """tanh recurrence over equal chunks of the features, sigmoid output."""

    def __init__(self, n_in: int, chunk: int, hidden: int, l2: float = 0.0):
        self.n, self.chunk, self.h, self.l2 = n_in, chunk, hidden, l2

    def init(self, seed):
        rng = np.random.Generator(np.random.Philox(seed))
        return {"u": rng.standard_normal((self.chunk, self.h)) / np.sqrt(self.chunk), "r": rng.standard_normal((self.h, self.h)) / np.sqrt(self.h), "c": np.zeros(self.h), "v": rng.standard_normal(self.h) / np.sqrt(self.h), "b": np.zeros(1)}

    def _steps(self, w, x):
        return x.reshape(len(x), -1, self.chunk)

    def _states(self, w, steps):
        hs = [np.zeros((len(steps), self.h))]
        for t in range(steps.shape[1]):
            hs.append(np.tanh(steps[:, t] @ w["u"] + hs[-1] @ w["r"] + w["c"]))
        return hs

    def scores(self, w, x):
        return self._states(w, self._steps(w, x))[-1] @ w["v"] + w["b"][0]

    def predict(self, w, x):
        return _sigmoid(self.scores(w, x))

    def loss(self, w, x, y):
        z = self.scores(w, x)
        return np.logaddexp(0, z) - y * z

    def _back(self, w, steps, y) -> tuple[Weights, np.ndarray]:
        """The recurrence's gradients and those of its inputs."""
        hs = self._states(w, steps)
        e = (_sigmoid(hs[-1] @ w["v"] + w["b"][0]) - y) / len(y)
        out = {k: self.l2 * w[k] if k in "urv" else np.zeros_like(w[k]) for k in "urcvb"}
        out["v"] = out["v"] + hs[-1].T @ e
        out["b"] = np.array([e.sum()])
        d, below = np.outer(e, w["v"]), np.zeros_like(steps)
        for t in range(steps.shape[1] - 1, -1, -1):
            d = d * (1 - hs[t + 1] ** 2)
            out["u"], out["r"], out["c"] = out["u"] + steps[:, t].T @ d, out["r"] + hs[t].T @ d, out["c"] + d.sum(0)
            below[:, t] = d @ w["u"].T
            d = d @ w["r"].T
        return out, below

    def gradient(self, w, x, y):
        return self._back(w, self._steps(w, x), y)[0]


class ConvRNN(SimpleRNN):
    """A width-3 convolution with ReLU whose outputs, place by place, feed the recurrence."""

    def __init__(self, n_in: int, filters: int, hidden: int, l2: float = 0.0):
        super().__init__(n_in, filters, hidden, l2)

    def init(self, seed):
        rng = np.random.Generator(np.random.Philox(seed + 7))
        return super().init(seed) | {"k": rng.standard_normal((3, self.chunk)) / np.sqrt(3)}

    def _steps(self, w, x):
        return np.maximum(np.lib.stride_tricks.sliding_window_view(x, 3, 1) @ w["k"], 0)

    def gradient(self, w, x, y):
        steps = self._steps(w, x)
        out, below = self._back(w, steps, y)
        out["k"] = np.einsum("npk,npf->kf", np.lib.stride_tricks.sliding_window_view(x, 3, 1), below * (steps > 0)) + self.l2 * w["k"]
        return out


def build(config: dict, n_in: int):
    """The learner a configuration names: arch linear, fused (with rates), logistic, softmax<k>, mlp<width>[x<width>], conv<filters>
    (square images), seq<filters> (series), rnn<hidden> or seqrnn<filters>x<hidden>."""
    arch, l2 = config.get("arch", "linear"), float(config.get("l2", 0.0))
    if arch == "linear":
        return LinearLSQ(n_in, l2)
    if arch == "logistic":
        return Logistic(n_in, l2)
    if arch == "fused":
        return FusedLSQ(n_in, config["rates"], l2)
    if arch.startswith("softmax"):
        return Softmax(n_in, int(arch[7:]), l2)
    if arch.startswith("mlp"):
        return MLP(n_in, tuple(int(v) for v in arch[3:].split("x")), 1, l2)
    if arch.startswith("conv"):
        return Conv2D(int(round(n_in**0.5)), int(arch[4:]), 1, l2)
    if arch.startswith("seqrnn"):
        return ConvRNN(n_in, *(int(v) for v in arch[6:].split("x")), l2)
    if arch.startswith("seq"):
        return Conv1D(n_in, int(arch[3:]), 1, l2)
    if arch.startswith("rnn"):
        return SimpleRNN(n_in, 8 if n_in % 8 == 0 else 1, int(arch[3:]), l2)
    raise ValueError(f"no learner named {arch}")


def start(config: dict, n_in: int) -> dict:
    return {"weights": build(config, n_in).init(1000 * int(config.get("seed", 0)) + int(config["config_id"])), "slots": {}, "step": 0}


def apply(state: dict, grad: Weights, config: dict) -> None:
    """One optimizer step in place: sgd, momentum, adagrad or adam, with optional clipping and decay."""
    lr = float(config["lr"]) / (1 + float(config.get("decay", 0.0)) * state["step"])
    if clip := float(config.get("clip", 0.0)):
        norm = np.sqrt(sum(float((g**2).sum()) for g in grad.values()))
        if norm > clip:
            grad = {k: g * (clip / norm) for k, g in grad.items()}
    state["step"] += 1
    kind, slots = config.get("optimizer", "sgd"), state["slots"]
    for k, g in grad.items():
        w = state["weights"][k]
        if kind == "sgd":
            state["weights"][k] = w - lr * g
            continue
        one = slots.setdefault("one", {})
        if kind == "momentum":
            one[k] = 0.9 * one.get(k, np.zeros_like(g)) + g
            state["weights"][k] = w - lr * one[k]
        elif kind == "adagrad":
            one[k] = one.get(k, np.zeros_like(g)) + g**2
            state["weights"][k] = w - lr * g / (np.sqrt(one[k]) + 1e-8)
        elif kind == "adam":
            two = slots.setdefault("two", {})
            one[k] = 0.9 * one.get(k, np.zeros_like(g)) + 0.1 * g
            two[k] = 0.999 * two.get(k, np.zeros_like(g)) + 0.001 * g**2
            t = state["step"]
            state["weights"][k] = w - lr * (one[k] / (1 - 0.9**t)) / (np.sqrt(two[k] / (1 - 0.999**t)) + 1e-8)
        else:
            raise ValueError(kind)


def meaning(config: dict, y: np.ndarray) -> np.ndarray:
    """Labels as a configuration means them: with `positive` those of that class against all others."""
    return y if config.get("positive") is None else (y == float(config["positive"])).astype(float)


class Pass:
    """One shard pass over a stream of blocks of rows: restore, train in batches of batch_size, save. Holds less than a batch of rows
    beside the block at hand, so a shard may have any size."""

    def __init__(self, payload: bytes | None, config: dict):
        self.config, self.size, self.mask = config, int(config["batch_size"]), config.get("mask")
        self.state = load(payload) if payload is not None else None
        self.learner, self.held, self.losses, self.rows = None, None, [], 0

    def _step(self, x: np.ndarray, y: np.ndarray) -> None:
        self.losses.append(float(self.learner.loss(self.state["weights"], x, y).mean()))
        apply(self.state, self.learner.gradient(self.state["weights"], x, y), self.config)
        self.rows += len(y)

    def feed(self, x: np.ndarray, y: np.ndarray) -> None:
        if self.mask:
            x = x[:, self.mask]
        y = meaning(self.config, y)
        if self.learner is None:
            self.state = self.state or start(self.config, x.shape[1])
            self.learner = build(self.config, x.shape[1])
        if self.held is not None:
            x, y = np.concatenate([self.held[0], x]), np.concatenate([self.held[1], y])
        whole = len(y) // self.size * self.size
        for i in range(0, whole, self.size):
            self._step(x[i : i + self.size], y[i : i + self.size])
        self.held = (x[whole:].copy(), y[whole:].copy()) if whole < len(y) else None

    def finish(self) -> tuple[bytes | None, float, int]:
        """(payload, mean loss before each step, rows); the payload is None if there was neither a state nor a row."""
        if self.held is not None:
            self._step(*self.held)
            self.held = None
        return dump(self.state) if self.state else None, float(np.mean(self.losses)) if self.losses else 0.0, self.rows


def run_pass(payload: bytes | None, x: np.ndarray, y: np.ndarray, config: dict) -> tuple[bytes, float]:
    """A pass over rows that are all at hand. Returns the payload and the mean loss before each step."""
    p = Pass(payload, config)
    p.feed(x, y)
    return p.finish()[:2]


def average(payloads: list[bytes], rows: list[int]) -> bytes:
    """States averaged by rows: weights and slots alike."""
    states, total = [load(p) for p in payloads], sum(rows)
    mean = lambda get: sum(get(s) * (n / total) for s, n in zip(states, rows, strict=True))
    out = {"weights": {k: mean(lambda s, k=k: s["weights"][k]) for k in states[0]["weights"]}, "slots": {n: {k: mean(lambda s, n=n, k=k: s["slots"][n][k]) for k in slot} for n, slot in states[0]["slots"].items()}, "step": max(s["step"] for s in states)}
    return dump(out)
