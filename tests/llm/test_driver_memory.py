"""What the driver's Python holds while it learns from a sample."""

import tracemalloc

import numpy as np

from modelsweep.llm import language_id as L


def test_language_fit_holds_vectors_of_one_language_at_a_time():
    """Beside its sample (19 MB of counts here) the fit holds less than two languages' vectors (10 MB each), not everyone's."""
    rng = np.random.default_rng(5)
    tf = (rng.random((L.SAMPLE_ROWS, L.DIM), np.float32) < 0.05).astype("<u2")
    langs = np.array(["de", "en", "es", "fr"])[np.arange(len(tf)) % 4]
    windows = [bytes(rng.integers(97, 123, 64, np.uint8)) for _ in range(len(tf))]
    tracemalloc.start()
    L.Model(tf, langs, windows)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 35e6
