import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from relmend.functions import pdf
from relmend.operators.models import Histogram, gaussian_model

masses = st.lists(st.floats(0.01, 1), min_size=1, max_size=12)
pdfs = st.tuples(st.integers(-50, 50), masses).map(lambda x: pdf.normalize((x[0], np.array(x[1]))))


@given(pdfs, st.integers(-30, 30))
def test_shift_and_mirror_undo_themselves(p, a):
    assert pdf.shift(pdf.shift(p, a), -a)[0] == p[0]
    back = pdf.mirror(pdf.mirror(p))
    assert back[0] == p[0] and np.allclose(back[1], p[1])
    assert pdf.mean(pdf.mirror(p)) == pytest.approx(-pdf.mean(p))


@given(pdfs, pdfs)
def test_convolution_adds_means_and_variances(p, q):
    c = pdf.convolve(p, q)
    assert c[1].sum() == pytest.approx(1) and pdf.mean(c) == pytest.approx(pdf.mean(p) + pdf.mean(q), abs=1e-9)
    assert pdf.sd(c) ** 2 == pytest.approx(pdf.sd(p) ** 2 + pdf.sd(q) ** 2, abs=1e-6)
    assert pdf.convolve(pdf.point(5), q)[0] == pdf.shift(q, 5)[0]


@given(st.lists(pdfs, min_size=1, max_size=5))
@settings(deadline=None)
def test_votes_do_not_depend_on_order(parts):
    a, b = pdf.vote(parts), pdf.vote(parts[::-1])
    assert a[0] == b[0] and np.allclose(a[1], b[1])
    same = pdf.vote([parts[0]] * 3)
    assert np.allclose(same[1], parts[0][1])
    assert sum(float(r[1].sum()) for r in pdf.regions(a)) == pytest.approx(1)


@given(pdfs, pdfs)
def test_divergence(p, q):
    assert pdf.js(p, q) == pytest.approx(pdf.js(q, p)) and 0 <= pdf.js(p, q) <= 1
    assert pdf.js(p, p) == pytest.approx(0, abs=1e-12) and pdf.js(p, pdf.shift(p, 100)) == pytest.approx(1)


@given(pdfs)
def test_intervals_grow_with_their_level(p):
    for method in ("equal", "shortest"):
        a, b = pdf.interval(p, 0.5, method), pdf.interval(p, 0.99, method)
        assert p[0] <= b[0] and b[1] <= p[0] + len(p[1]) - 1
        assert method == "shortest" or b[0] <= a[0] and a[1] <= b[1]
    t = pdf.trim(p)
    assert t[1].sum() == pytest.approx(1) and t[0] >= p[0]


def test_points_and_gaussians():
    assert pdf.interval(pdf.point(7)) == (7, 7)
    assert pdf.gauss_js((1, 2), (1, 2)) == 0 and 0 < pdf.gauss_js((0, 1), (1, 1)) < pdf.gauss_js((0, 1), (5, 1)) <= 1
    assert pdf.gauss_add((1, 3), (2, 4)) == (3, 5)
    g = pdf.gauss_to_hist(10, 3)
    assert pdf.mean(g) == pytest.approx(10, abs=0.01) and pdf.sd(g) == pytest.approx(3, abs=0.02)
    skewed = Histogram(0, np.array([0.7, 0.1, 0.1, 0.05, 0.05]))
    assert pdf.js((0, skewed.mass), (0, gaussian_model(skewed).mass)) > 0.01


def test_elections():
    a, b, c = (10, np.full(4, 0.25)), (12, np.full(4, 0.25)), (30, np.full(2, 0.5))
    region = pdf.normalize(pdf.elect(pdf.vote([a, b, c])))
    assert region[0] == 10 and np.allclose(region[1], [0.125, 0.125, 0.25, 0.25, 0.125, 0.125])
    assert pdf.elect(pdf.vote([(1, np.full(2, 0.5)), (10, np.array([0.25, 0.5, 0.25]))]))[0] == 1
    assert pdf.elect(pdf.vote([(1, np.full(2, 0.5)), (10, np.full(2, 0.5))]))[0] == 1
    assert len(pdf.product([a, b])[1]) == 6
