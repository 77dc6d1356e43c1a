import numpy as np
import pytest

from keyrun.llm import toxicity


@pytest.mark.parametrize("step", [1, 3, 64, 1 << 18])
def test_slice_sums_equal_plain_sums(step):
    rng = np.random.default_rng(7)
    count = rng.integers(0, 6, 50)
    number = np.repeat(np.arange(50), count)
    index, value = rng.integers(0, 20, len(number)).astype(np.int32), rng.normal(size=20)
    found, begin = toxicity._begins(count)
    got = np.zeros(50)
    got[found] = toxicity._slice_sums(value, index, begin, step)
    assert np.allclose(got, np.bincount(number, value[index], 50))


def test_index_keeps_frequent_terms_and_seeds_in_order():
    texts = ["alpha beta", "alpha beta idiot", "alpha", "alpha gamma", ""]
    model = toxicity.Model()
    rows = model._index(texts)
    assert model.names == sorted({"w:alpha", "p:alph", "w:idiot"})
    known = set(model.names)
    assert [{model.names[i] for i in r} for r in rows] == [toxicity.terms(t) & known for t in texts]


@pytest.mark.parametrize("texts", [["", "", ""], ["...", "", "1 2 3"], ["word"] * 3])
def test_fit_on_texts_without_usable_terms(texts):
    model = toxicity.Model().fit(texts, [0, 1, 0])
    assert 0 <= model.score("anything") <= 1
