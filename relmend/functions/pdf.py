"""Distributions over whole-number bins in compact form: the lowest bin and an array of masses."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np

LEVEL, DUST, DIGITS = 0.99, 1e-12, 9
Z99 = 2.5758293035489004
Pdf = tuple[int, np.ndarray]


def point(v: int) -> Pdf:
    return int(v), np.ones(1)


def shift(p: Pdf, v: int) -> Pdf:
    return p[0] + int(v), p[1]


def mirror(p: Pdf) -> Pdf:
    return -(p[0] + len(p[1]) - 1), p[1][::-1]


def convolve(p: Pdf, q: Pdf) -> Pdf:
    return p[0] + q[0], np.convolve(p[1], q[1])


def normalize(p: Pdf) -> Pdf:
    total = p[1].sum()
    return p if total <= 0 else (p[0], p[1] / total)


def mean(p: Pdf) -> float:
    return float((np.arange(p[0], p[0] + len(p[1])) * p[1]).sum())


def sd(p: Pdf) -> float:
    x = np.arange(len(p[1]))
    return float(np.sqrt((p[1] * (x - (x * p[1]).sum()) ** 2).sum()))


def interval(p: Pdf, level: float = LEVEL, method: str = "equal") -> tuple[int, int]:
    """Equal tails: the lowest bins where the running mass, to 9 digits, reaches each tail's border. ``shortest``: the narrowest run of bins that holds the level."""
    if len(p[1]) == 1:
        return p[0], p[0]
    cdf = np.round(np.cumsum(p[1]), DIGITS)
    if method == "equal":
        tail = round((1 - level) / 2, DIGITS)
        return p[0] + int((cdf >= tail).argmax()), p[0] + int((cdf >= round(1 - tail, DIGITS)).argmax())
    before = np.concatenate([[0.0], cdf])
    ends = np.searchsorted(cdf, np.round(before[:-1] + level, DIGITS))
    widths = np.where(ends < len(cdf), ends - np.arange(len(cdf)), len(cdf) + 1)
    first = int(widths.argmin())
    return p[0] + first, p[0] + min(int(ends[first]), len(cdf) - 1)


def trim(p: Pdf, level: float = LEVEL, method: str = "equal") -> Pdf:
    lo, hi = interval(p, level, method)
    return normalize((lo, p[1][lo - p[0] : hi - p[0] + 1]))


def regions(p: Pdf) -> list[Pdf]:
    """Runs of bins with positive mass; a zero bin parts them."""
    has = np.zeros(len(p[1]) + 2, bool)
    np.greater(p[1], 0, out=has[1:-1])
    edges = np.flatnonzero(has[1:] != has[:-1])
    return [(p[0] + int(a), p[1][a:b]) for a, b in zip(edges[::2], edges[1::2], strict=True)]


def elect(p: Pdf) -> Pdf:
    """The region of most mass; ties, to 9 digits, go to the smaller variance (6 digits), then to the lower bin."""
    found = regions(p)
    if len(found) == 1:
        return found[0]
    rank = lambda r: (-round(float(r[1].sum()), DIGITS), round(sd(normalize(r)) ** 2, 6), r[0])
    return min(found, key=rank)


def add(parts: Sequence[Pdf], weights: Sequence[float] | None = None) -> Pdf:
    """Weighted sum on the union of the bins."""
    lo, hi = min(p[0] for p in parts), max(p[0] + len(p[1]) for p in parts)
    out = np.zeros(hi - lo)
    for i, p in enumerate(parts):
        out[p[0] - lo : p[0] - lo + len(p[1])] += p[1] if weights is None else weights[i] * p[1]
    return lo, out


def vote(parts: Sequence[Pdf], weights: Sequence[float] | None = None) -> Pdf:
    return normalize(add(parts, weights))


def product(parts: Sequence[Pdf], floor: float = 1e-9) -> Pdf:
    """Bin-wise product by logarithms, with a small floor so that one message alone does not forbid a bin that others hold."""
    lo, hi = min(p[0] for p in parts), max(p[0] + len(p[1]) for p in parts)
    logs = np.zeros(hi - lo)
    for p in parts:
        row = np.full(hi - lo, np.log(floor))
        row[p[0] - lo : p[0] - lo + len(p[1])] = np.log(np.maximum(p[1], floor))
        logs += row
    mass = np.exp(logs - logs.max())
    mass[mass < DUST] = 0
    return normalize((lo, mass))


def js(p: Pdf, q: Pdf) -> float:
    """Jensen-Shannon divergence to base 2, from 0 for equal to 1 for disjoint."""
    lo, m = add([p, q])
    out = 0.0
    for a in (p, q):
        x, y = a[1], m[a[0] - lo : a[0] - lo + len(a[1])] / 2
        on = x > 0
        out += 0.5 * float((x[on] * np.log2(x[on] / y[on])).sum())
    return min(1.0, max(0.0, out))


def gauss_to_hist(mu: float, sigma: float, step: int = 1) -> Pdf:
    """A Gaussian on whole-number bins within four deviations."""
    lo, hi = int(np.floor((mu - 4 * sigma) / step)), int(np.ceil((mu + 4 * sigma) / step))
    x = np.arange(lo, hi + 1) * step
    return lo, (lambda m: m / m.sum())(np.exp(-0.5 * ((x - mu) / max(sigma, 1e-9)) ** 2))


def gauss_add(a: tuple[float, float], b: tuple[float, float]) -> tuple[float, float]:
    return a[0] + b[0], float(np.hypot(a[1], b[1]))


def gauss_interval(mu: float, sigma: float) -> tuple[float, float]:
    return mu - Z99 * sigma, mu + Z99 * sigma


def gauss_js(a: tuple[float, float], b: tuple[float, float], cells: int = 64) -> float:
    """Both Gaussians on the same equal cells over the union of four deviations."""
    if a == b:
        return 0.0
    lo, hi = min(m - 4 * s for m, s in (a, b)), max(m + 4 * s for m, s in (a, b))
    x = np.linspace(lo, hi, cells)
    p, q = ((lambda d: d / max(d.sum(), 1e-300))(np.exp(-0.5 * ((x - m) / max(s, 1e-9)) ** 2)) for m, s in (a, b))
    return js((0, p), (0, q))
