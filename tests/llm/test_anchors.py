"""Anchors of short texts: the places of the windows' least hashes without a sorted search."""

import numpy as np
import pytest

from inferguard.llm import suffix_dedup as s


@pytest.mark.parametrize("size, letters", [(199, 4), (200, 4), (201, 1), (700, 1), (1500, 2), (5000, 200)])
def test_anchors_without_sorting(monkeypatch, size, letters):
    data = np.random.default_rng(size).integers(0, letters, size).astype(np.uint8)
    h, width = s.gram_hashes(data), s.LENGTH - s.GRAM + 1
    windows = range(max(0, size - s.LENGTH + 1))
    at = [w + int(np.argmin(h[w : w + width])) for w in windows]
    cut = [w for w in windows if w == 0 or at[w] != at[w - 1]]

    def sorts(*_):
        raise AssertionError("sorted search")

    monkeypatch.setattr(np, "isin", sorts)
    keys, first, many = s.anchors_of(data)
    assert first.tolist() == cut and keys.tolist() == [int(h[at[w]].view(np.int64)) for w in cut]
    assert many.tolist() == np.diff([*cut, len(windows)]).tolist()
