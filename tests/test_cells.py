"""Nearest neighbours by cells of the plane, against all distances."""

import numpy as np
import pytest

from meetpoint.sources.networks import _Cells


@pytest.mark.parametrize("n,spread", [(1, 5), (3, 4), (300, 6), (500, 900), (200, 1)])
def test_nearest_by_cells(n, spread):
    draw = np.random.default_rng(n)
    v, x, y = draw.permutation(n), *(draw.integers(-spread, spread, (2, n)) ** 3)  # dense in the middle, with equal places
    cells = _Cells(v, x, y)
    for i in range(0, n, 7):
        d2 = (x - x[i]) ** 2 + (y - y[i]) ** 2
        by = [k for k in np.lexsort((v, d2)) if k != i][:4]
        assert cells.nearest(int(v[i]), int(x[i]), int(y[i]), 4) == [(int(v[k]), int(d2[k])) for k in by]
