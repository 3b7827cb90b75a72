"""The size of op4's fingerprints."""

import pytest

cws = pytest.importorskip("cooccur.llm.cws")


def test_fingerprints_have_at_least_32_samples():
    assert cws.SAMPLES >= 32
