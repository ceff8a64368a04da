import numpy as np
import pytest

from spectra.operators import methods
from spectra.plans import planner

from .test_transforms import noise, points, vector


@pytest.mark.parametrize("name,options", [("four_step", {}), ("four_step", {"sign": 1, "scale": True}), ("two_pass", {}), ("two_pass", {"scratch": "dataset"})])
def test_a_factor_is_added_where_rows_do_not_fit(spark, monkeypatch, name, options):
    monkeypatch.setattr(planner, "TASK_BYTES", 32 * 32 * 16)
    used, real = [], methods.multi_step
    monkeypatch.setattr(methods, "multi_step", lambda p, n, factors, *rest: used.append(factors) or real(p, n, factors, *rest))
    z = noise(1024)
    got = vector(getattr(methods, name)(points(spark, z), 1024, **options))
    assert np.abs(got - (np.fft.ifft(z) if options.get("scale") else np.fft.fft(z))).max() < 1e-9
    assert len(used) == 1 and len(used[0]) > 2 and max(used[0]) <= 16


def test_two_factors_where_rows_fit(spark, monkeypatch):
    monkeypatch.setattr(methods, "multi_step", None)
    z = noise(64)
    assert np.abs(vector(methods.four_step(points(spark, z), 64)) - np.fft.fft(z)).max() < 1e-9
