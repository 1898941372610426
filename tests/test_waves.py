"""b07_random_waves: what its passes take and what its bound says come from the table's pass times."""

import numpy as np
import pytest

from modelsweep import registry
from modelsweep.plans import schedule
from modelsweep.workloads import scheduling
from tests.test_oracles import SF


def test_a_wave_starts_when_the_longest_pass_of_the_last_has_ended():
    t = np.array([[1.0, 5.0], [2.0, 3.0]])
    assert schedule.in_waves(t, [[(0, 0), (1, 1)], [], [(0, 1), (1, 0)]]) == [(0, 0, 0, 0.0, 1.0), (1, 1, 1, 0.0, 3.0), (0, 1, 1, 3.0, 8.0), (1, 0, 0, 3.0, 5.0)]


@pytest.mark.parametrize("seed", range(5))
def test_waves_of_any_times_end_within_the_bound(seed):
    for k, p, _ in scheduling.INSTANCES:
        t = np.random.default_rng(seed).pareto(0.5, (k, p)) + 1e-3
        span, bound = schedule.makespan(schedule.in_waves(t, schedule.random_waves(k, p, seed))), schedule.lower_bound(t)
        assert bound * (1 - 1e-9) <= span <= min(k, p) * bound * (1 + 1e-9)


@pytest.mark.parametrize("bad", [lambda bound: 1000 * bound, lambda bound: bound / 1000], ids=["ends before", "ends after"])
def test_b07_says_when_a_schedule_breaks_its_bound(spark, monkeypatch, bad):
    real = schedule.lower_bound
    monkeypatch.setattr(schedule, "lower_bound", lambda t: bad(real(t)))
    assert registry.QUERIES["b07_random_waves"](spark, SF).first()["within_bound"] is False


def test_b07_gives_its_passes_the_times_of_the_table(spark, monkeypatch):
    made, real = [], scheduling._summary
    monkeypatch.setattr(scheduling, "_summary", lambda spark, make, *a, **b: real(spark, lambda t, seed: made.append((t, make(t, seed))) or made[-1][1], *a, **b))
    registry.QUERIES["b07_random_waves"](spark, SF).collect()
    assert len(made) == len(scheduling.INSTANCES)
    assert all(b - a == pytest.approx(t[c, s]) for t, passes in made for c, s, _, a, b in passes)
