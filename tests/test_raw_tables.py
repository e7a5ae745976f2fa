import pickle
import time

import numpy as np

from relmend.baseline.tables import FLOOR, BayesNet
from relmend.operators.models import Histogram


def _net(values, share):
    h = Histogram(0, np.ones(1))
    return BayesNet(h, h, kind="raw", raw_both=(values, share))


def _axes(rnd, most):
    """Ranges or single values along three dimensions."""
    out = []
    for i in range(3):
        lo = int(rnd.integers(0, most))
        shape = [1, 1, 1]
        shape[i] = -1
        out.append(np.arange(lo, lo + int(rnd.choice([1, 1, 4, 9]))).reshape(shape))
    return out


def test_counts_in_any_order_match_a_look_at_every_row():
    rnd = np.random.default_rng(7)
    values = np.unique(rnd.integers(0, 14, (900, 3)), axis=0)
    share = rnd.random(len(values))
    order = rnd.permutation(len(values))
    nets = [_net(values, share), _net(values[order], share[order]), pickle.loads(pickle.dumps(_net(values[order], share[order]))), _net(values[:0], share[:0])]
    table = {tuple(v): p for v, p in zip(values.tolist(), share, strict=True)}
    for _ in range(300):
        axes = _axes(rnd, 14)
        want = np.array([[[FLOOR + table.get((x, y, z), 0.0) for z in axes[2].ravel()] for y in axes[1].ravel()] for x in axes[0].ravel()])
        for net in nets[:3]:
            assert np.array_equal(net.counted(net.raw_both, *axes), want)
        assert (nets[3].counted(nets[3].raw_both, *axes) == FLOOR).all()


def test_a_look_up_does_not_read_the_whole_table():
    n = 2_000_000
    x = np.arange(n)
    net = _net(np.column_stack([x // 500, x // 20 % 25, x % 20]), np.full(n, 0.5))
    one = lambda v: np.array(v).reshape(1, 1, 1)
    net.counted(net.raw_both, one(0), one(0), one(0))
    began = time.process_time()
    for i in range(400):
        assert net.counted(net.raw_both, one(i), one(i % 25), np.arange(20).reshape(1, 1, -1)).sum() > 9
    assert time.process_time() - began < 1.0
