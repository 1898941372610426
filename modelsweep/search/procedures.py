"""Search procedures. Each gives a set of configurations to run one more epoch and may kill or add at epoch ends.

Uniform draws come from md5, so every engine draws the same.
"""

from __future__ import annotations

import hashlib
import math
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def grid(spark: SparkSession, space: dict[str, list]) -> DataFrame:
    """All combinations; config_id counts them in the order of the names."""
    parts = [spark.createDataFrame([(i, v) for i, v in enumerate(values)], f"_i_{n} int, `{n}` {'double' if isinstance(values[0], float) else 'string' if isinstance(values[0], str) else 'long'}") for n, values in sorted(space.items())]
    ident, stride = F.lit(0), 1
    for n in sorted(space, reverse=True):
        ident = ident + F.col(f"_i_{n}") * stride
        stride *= len(space[n])
    return reduce(lambda a, b: a.crossJoin(b), parts).select(ident.cast("int").alias("config_id"), *sorted(space))


def uniform(seed: int, i: int, name: str) -> float:
    return int(hashlib.md5(f"{seed}:{i}:{name}".encode()).hexdigest()[:8], 16) / 2**32


def random(spark: SparkSession, space: dict[str, tuple], n: int, seed: int = 0) -> DataFrame:
    """n draws. space: name -> ("uniform" | "log", low, high), ("int", low, high) or ("choice", values)."""
    out = spark.range(n).select(F.col("id").cast("int").alias("config_id"))
    for name, (kind, *args) in sorted(space.items()):
        u = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("config_id").cast("string"), F.lit(f":{name}"))), 1, 8), 16, 10).cast("double") / 2.0**32
        if kind == "uniform":
            v = F.lit(args[0]) + u * (args[1] - args[0])
        elif kind == "log":
            v = F.exp(F.lit(math.log(args[0])) + u * (math.log(args[1]) - math.log(args[0])))
        elif kind == "int":
            v = (F.lit(args[0]) + F.floor(u * (args[1] - args[0] + 1))).cast("long")
        else:
            v = F.element_at(F.array(*map(F.lit, args[0])), F.floor(u * len(args[0])).cast("int") + 1)
        out = out.withColumn(name, v)
    return out


def halving(metrics: DataFrame, eta: int, rungs: int) -> DataFrame:
    """metrics (config_id, epoch, value), lower is better -> (rung, config_id): the survivors that run rung's epoch."""
    alive = metrics.select("config_id").distinct()
    n = alive.count()
    out = alive.select(F.lit(0).alias("rung"), "config_id")
    for r in range(1, rungs):
        keep = n // eta**r
        ranked = metrics.where(F.col("epoch") == r - 1).join(alive, "config_id", "left_semi").withColumn("rank", F.row_number().over(Window.partitionBy("epoch").orderBy("value", "config_id")))
        alive = ranked.where(F.col("rank") <= keep).select("config_id")
        out = out.unionByName(alive.select(F.lit(r).alias("rung"), "config_id"))
    return out


def hyperband_brackets(spark: SparkSession, most: int, eta: int) -> DataFrame:
    """bracket, rung, n configurations, r epochs each."""
    s_max = int(math.log(most) / math.log(eta) + 1e-9)
    rows = []
    for s in range(s_max, -1, -1):
        n = -(-(s_max + 1) * eta**s // (s + 1))
        rows += [(s, i, n // eta**i, most // eta ** (s - i)) for i in range(s + 1)]
    return spark.createDataFrame(rows, "bracket int, rung int, n long, r long")


class Procedure:
    """next(epoch, losses) -> (ids to keep, configurations to add)."""

    def next(self, epoch: int, losses: dict[int, float]) -> tuple[list[int], list[dict]]:
        return sorted(losses), []

    def __call__(self, epoch: int, losses: dict[int, float]) -> tuple[list[int], list[dict]]:
        return self.next(epoch, losses)


class Halving(Procedure):
    def __init__(self, eta: int = 3):
        self.eta = eta

    def next(self, epoch, losses):
        ranked = sorted(losses, key=lambda c: (math.inf if math.isnan(losses[c]) else losses[c], c))
        return ranked[: max(1, len(ranked) // self.eta)], []


class Hyperband(Procedure):
    """All brackets' live configurations share one rotation; each bracket halves by itself."""

    def __init__(self, configs: list[dict], most: int, eta: int = 3):
        self.eta, self.most = eta, most
        s_max = int(math.log(most) / math.log(eta) + 1e-9)
        self.ends: dict[int, list[int]] = {}
        ids = iter(sorted(int(c["config_id"]) for c in configs))
        self.of: dict[int, int] = {}
        for s in range(s_max, -1, -1):
            for _ in range(-(-(s_max + 1) * eta**s // (s + 1))):
                if (c := next(ids, None)) is not None:
                    self.of[c] = s
            self.ends[s] = [most // eta ** (s - i) for i in range(s + 1)]

    def next(self, epoch, losses):
        keep = []
        for s in set(self.of.values()):
            own = sorted((c for c in losses if self.of.get(c) == s), key=lambda c: (losses[c], c))
            if epoch + 1 in self.ends[s]:
                own = own[: len(own) // self.eta]
            keep += own
        return sorted(keep), []


class Asha(Procedure):
    """Asynchronous halving: a configuration moves up as soon as it is in the best 1/eta of those that reached its rung.

    Rung r ends after eta**r epochs of a configuration. `ended` works for engines without a barrier at epoch ends: it hears of one
    configuration at a time and says which may run their next epoch now. `next` is for those that stop at epoch ends."""

    def __init__(self, eta: int = 3, rungs: int = 3):
        self.eta, self.rungs = eta, rungs
        self.seen: list[dict[int, float]] = [{} for _ in range(rungs)]
        self.moved: list[set[int]] = [set() for _ in range(rungs)]

    def report(self, config: int, rung: int, loss: float) -> None:
        self.seen[rung][config] = math.inf if math.isnan(loss) else loss

    def promote(self) -> list[tuple[int, int]]:
        """(config, next rung) that may move up now, highest rungs first."""
        out = []
        for r in range(self.rungs - 2, -1, -1):
            ranked = sorted(self.seen[r], key=lambda c: (self.seen[r][c], c))
            for c in ranked[: len(ranked) // self.eta]:
                if c not in self.moved[r]:
                    self.moved[r].add(c)
                    out.append((c, r + 1))
        return out

    def ended(self, config: int, epoch: int, loss: float) -> list[int]:
        """A configuration has ended its epoch (from 0): those that run one more epoch now."""
        rung = next((r for r in range(self.rungs) if epoch + 1 <= self.eta**r), self.rungs)
        if rung == self.rungs:
            return []
        if epoch + 1 < self.eta**rung:
            return [config]  # on its way to the rung's end
        self.report(config, rung, loss)
        return [c for c, _ in self.promote()]

    def next(self, epoch, losses):
        for c, v in losses.items():
            self.report(c, min(epoch, self.rungs - 1), v)
        return sorted({c for c, _ in self.promote()}), []


class DensityRatio(Procedure):
    """Tree-structured density ratio: new points where good configurations are dense and bad ones are not.

    space: name -> (low, high) on a log scale, ("uniform", low, high), ("int", low, high) or ("choice", values). As a procedure it
    runs a generation an epoch: all that have run are history, the best `keep` stay, and `batch` proposals join; base gives new
    configurations what the space does not."""

    def __init__(self, space: dict[str, tuple], gamma: float = 0.25, batch: int = 4, seed: int = 0, base: dict | None = None, configs: list[dict] = (), keep: int = 1, generations: int | None = None):
        self.space = {n: s if isinstance(s[0], str) else ("log", *s) for n, s in space.items()}
        self.gamma, self.batch, self.rng, self.base, self.keep, self.generations = gamma, batch, np.random.default_rng(seed), base or {}, keep, generations
        self.known = {int(c["config_id"]): c for c in configs}
        self.history: dict[int, float] = {}

    def split(self, history: list[tuple[dict, float]]) -> tuple[list[dict], list[dict]]:
        ranked = sorted(history, key=lambda h: h[1])
        n = max(1, int(math.ceil(self.gamma * len(ranked))))
        return [h[0] for h in ranked[:n]], [h[0] for h in ranked[n:]]

    def _choice(self, name: str, values: list, good: list[dict], bad: list[dict]):
        share = lambda x: np.array([1 + sum(c[name] == v for c in x) for v in values]) / (len(x) + len(values))
        draws = self.rng.choice(len(values), 24, p=share(good))
        return values[draws[np.argmax(share(good)[draws] / share(bad)[draws])]]

    def _number(self, name: str, kind: str, lo: float, hi: float, good: list[dict], bad: list[dict]):
        there, back = (np.log, np.exp) if kind == "log" else (lambda v: np.asarray(v, float), lambda v: v)
        low, high = float(there(lo)), float(there(hi))
        g, b = (there([c[name] for c in x]) if x else np.array([(low + high) / 2]) for x in (good, bad))
        width = max(1e-3 * (high - low), (high - low) / max(2, len(g) + 1))
        draws = np.clip(self.rng.choice(g, 24) + width * self.rng.standard_normal(24), low, high)
        density = lambda x, at: np.exp(-0.5 * ((at[:, None] - x[None, :]) / width) ** 2).mean(1) + 1e-12
        best = float(back(draws[np.argmax(density(g, draws) / density(b, draws))]))
        return int(round(best)) if kind == "int" else best

    def propose(self, history: list[tuple[dict, float]]) -> list[dict]:
        good, bad = self.split(history)
        return [{n: self._choice(n, list(s[1]), good, bad) if s[0] == "choice" else self._number(n, s[0], s[1], s[2], good, bad) for n, s in self.space.items()} for _ in range(self.batch)]

    def next(self, epoch, losses):
        self.history |= {c: math.inf if math.isnan(v) else v for c, v in losses.items()}
        ranked = sorted(losses, key=lambda c: (self.history[c], c))
        add = []
        if self.generations is None or epoch + 1 < self.generations:
            first = max(self.known) + 1
            add = [self.base | point | {"config_id": first + i} for i, point in enumerate(self.propose([(self.known[c], v) for c, v in self.history.items()]))]
            self.known |= {c["config_id"]: c for c in add}
        return ranked[: self.keep], add


class Evolution(Procedure):
    """Architecture search by mutation: at an epoch's end the better half of the dense architectures stays, and each of the best
    `children` of them gets a child with one layer wider, narrower, added or taken away. Draws come from md5."""

    def __init__(self, configs: list[dict], widths: list[int], children: int = 2, seed: int = 0):
        self.known, self.widths, self.children, self.seed = {int(c["config_id"]): c for c in configs}, sorted(widths), children, seed

    def mutate(self, arch: str, i: int) -> str:
        sizes = [int(v) for v in arch.removeprefix("mlp").split("x")]
        kind, at = int(uniform(self.seed, i, "kind") * 4), int(uniform(self.seed, i, "at") * len(sizes))
        near = min(range(len(self.widths)), key=lambda k: abs(self.widths[k] - sizes[at]))
        if kind < 2:
            sizes[at] = self.widths[min(max(near + (1 if kind else -1), 0), len(self.widths) - 1)]
        elif kind == 2 or len(sizes) == 1:
            sizes.insert(at, self.widths[int(uniform(self.seed, i, "width") * len(self.widths))])
        else:
            del sizes[at]
        return "mlp" + "x".join(map(str, sizes))

    def next(self, epoch, losses):
        ranked = sorted(losses, key=lambda c: (math.inf if math.isnan(losses[c]) else losses[c], c))
        keep = ranked[: max(1, -(-len(ranked) // 2))]
        add = []
        for c in keep[: self.children]:
            ident = max(self.known) + 1
            self.known[ident] = self.known[c] | {"config_id": ident, "arch": self.mutate(self.known[c]["arch"], ident)}
            add.append(self.known[ident])
        return keep, add


def plateau(metrics: DataFrame, patience: int, tol: float) -> DataFrame:
    """config_id, stop_epoch: the first epoch whose loss has not beaten the best before the last `patience` epochs by tol."""
    w = Window.partitionBy("config_id").orderBy("epoch")
    before = F.min("value").over(w.rowsBetween(Window.unboundedPreceding, -patience))
    recent = F.min("value").over(w.rowsBetween(-patience + 1, 0))
    return metrics.withColumn("flat", before.isNotNull() & (recent > before - tol)).where("flat").groupBy("config_id").agg(F.min("epoch").alias("stop_epoch"))


def next_configs(live: DataFrame, kill: DataFrame, add: DataFrame) -> DataFrame:
    """The algebra of an epoch's end: survivors and additions."""
    return live.join(kill, "config_id", "left_anti").unionByName(add)


def arch_random(depths: list[int], widths: list[int], n: int, seed: int = 0) -> list[str]:
    """Names of n drawn dense architectures."""
    out = []
    for i in range(n):
        depth = depths[int(uniform(seed, i, "depth") * len(depths))]
        out.append("mlp" + "x".join(str(widths[int(uniform(seed, i, f"width{d}") * len(widths))]) for d in range(depth)))
    return out


def subset_configs(base: list[dict], masks: list[list[int]], filters: list[str]) -> list[dict]:
    """Each configuration on each feature mask and row filter; one scan serves all."""
    return [c | {"config_id": i, "mask": m, "row_filter": f} for i, (c, m, f) in enumerate((c, m, f) for c in base for m in masks for f in filters)]
