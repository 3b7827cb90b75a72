"""Arrays of estimates against the column expressions; sample tables against enumeration; both without nested arrays in the plan."""

import numpy as np
import pytest

from cooccur.operators import estimate, montecarlo, tables
from cooccur.plans.registry import Setup

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def setup(spark):
    return Setup(spark, SF, top=20)


def test_arrays_equal_columns(setup):
    methods = ["ind", "mf", "mle", "mle_s", "mle_approx", "mle_approx_s"]
    rows = estimate.estimate(setup.samples, methods, shape="wide").toPandas()
    found = montecarlo.estimate_arrays(*(rows[c].to_numpy().astype(float) for c in ("n", "nx", "ny", "s11", "fx", "fy", "D")))
    for method in methods:
        assert np.allclose(found[method], rows[method].to_numpy().astype(float), atol=1e-4), method


def test_sample_tables_equal_enumeration(setup):
    merged = {(r.x, r.y): (r.n, r.nx, r.ny, r.s11) for r in setup.samples.collect()}
    horizons = setup.samples.select("x", "y", "fx", "fy", "n")
    by_hand = {(r.x, r.y): (r.n, r.nx, r.ny, r.s11) for r in tables.sample_tables_enumerated(setup.post, horizons, setup.size).collect()}
    assert merged == by_hand and len(merged) == 190


def test_large_errors(spark, setup):
    freq = setup.vocab
    samples = montecarlo.replicate_tables(setup.universe, setup.inc, freq, setup.size, [7], [0.1], 5)
    wanted = {r.method: r.mae for r in montecarlo.normalized_mae(montecarlo.estimates(samples, ["ind", "mf", "mle"]), setup.exact).collect()}
    found = {r.method: r.error / r.truth for r in montecarlo.large_errors(samples, setup.exact).collect()}
    assert all(found[m] == pytest.approx(v, rel=1e-6) for m, v in wanted.items())
