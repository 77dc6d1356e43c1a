"""Windows whose least gram order is 0."""

import numpy as np
import pytest

bwt = pytest.importorskip("keyrun.llm.bwt")
zstandard = pytest.importorskip("zstandard")


def test_windows_of_order_zero_stay(monkeypatch):
    data = bytes(range(32, 127)) * 2
    zero = lambda x, *a: np.zeros(len(x), np.uint64) + np.uint64(7)
    monkeypatch.setattr(bwt, "mix", zero)  # the upper half of every gram hash is 0
    b = bwt.Block([1], [len(data)], zstandard.ZstdCompressor().compress(data), set())
    b.anchors()
    assert len(b.window) == len(data) - bwt.WINDOW + 1 and len(b.place)
