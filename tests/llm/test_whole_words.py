"""Every character of a word counts in the toxicity model."""

import numpy as np
import pytest

pytest.importorskip("cooccur.llm.toxicity")
from cooccur.llm import toxicity  # noqa: E402


def test_what_differs_after_the_twelfth_character_is_scored():
    rows = [(f"fundamentalen{k % 7}abcd schlechtwort", 1) for k in range(60)] + [(f"fundamentalen{k % 7}abcd gutesding", 0) for k in range(60)]
    model = toxicity.fit(rows)
    first, second = model.words(["unvergleichlichschlechtwort", "unvergleichlichgutesding"])
    assert first != second
    both = toxicity.fit([("unvergleichlichschlechtwort wort", 1), ("unvergleichlichgutesding wort", 0)] * 40)
    bad, good = both.scores(["unvergleichlichschlechtwort wort", "unvergleichlichgutesding wort"])
    assert bad > 0.5 > good


def test_each_character_has_a_gram():
    words = ["short", "x" * 5000, "unvergleichlich"]
    ends, before, owner = toxicity._prefixes(words)
    assert len(ends) == len(before) == sum(len(w) + 1 for w in words)
    assert np.bincount(owner).tolist() == [len(w) + 1 for w in words] and (ends != 0).all()
