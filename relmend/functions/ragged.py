"""The same algebra on many distributions at once, with NumPy: known values through difference models, laid end to end."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from relmend.functions.pdf import DIGITS, Pdf

TAIL = 0.005


@dataclass(frozen=True)
class Found:
    """Of each variable the elected region and its share, and the interval of equal tails with mean and deviation."""

    region_lo: np.ndarray
    region_hi: np.ndarray
    region_mass: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    mean: np.ndarray
    sd: np.ndarray


def _starts(sorted_ids: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], sorted_ids[1:] != sorted_ids[:-1]]))


def _ranges(first: np.ndarray, length: np.ndarray) -> np.ndarray:
    """first[0], first[0] + 1, .. (length[0] of them), first[1], .."""
    before = np.cumsum(length) - length
    return np.repeat(first - before, length) + np.arange(int(length.sum()))


def votes(owner: np.ndarray, value: np.ndarray, model: np.ndarray, models: list[Pdf]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(owner, bin, votes, runs) of the bins that messages reach, in order of owner and bin; ``runs``: where bins stop following each other.

    Messages that overlap or touch share a run of cells, so bins far apart cost nothing between them. Owners count from 0.
    """
    lows, widths = np.array([m[0] for m in models]), np.array([len(m[1]) for m in models])
    first = value + lows[model]
    order = np.lexsort((first, owner))
    owner, model, first = owner[order], model[order], first[order]
    low = int(first.min())
    span = int((first + widths[model]).max()) - low + 2
    reach = np.maximum.accumulate(owner * span + (first - low) + widths[model])  # one beyond the highest bin so far
    fresh = np.concatenate([[True], owner[1:] * span + (first[1:] - low) > reach[:-1]])
    run = np.cumsum(fresh) - 1
    opens = np.flatnonzero(fresh)
    lo, own = first[opens], owner[opens]
    length = reach[np.append(opens[1:], len(owner)) - 1] - own * span + low - lo
    start = np.cumsum(length) - length
    mass = np.zeros(int(length.sum()))
    at = start[run] + first - lo[run]
    for m, (_, p) in enumerate(models):
        rows = np.flatnonzero(model == m)
        if len(rows):
            cells = (at[rows][:, None] + np.arange(len(p))).ravel()
            mass += np.bincount(cells, np.broadcast_to(p, (len(rows), len(p))).ravel(), len(mass))
    owners, bins = np.repeat(own, length), _ranges(lo, length)
    on = np.flatnonzero(mass > 0)
    owners, bins, mass = owners[on], bins[on], mass[on]
    return owners, bins, mass, np.flatnonzero(np.concatenate([[True], (bins[1:] != bins[:-1] + 1) | (owners[1:] != owners[:-1])]))


def first_round(owner: np.ndarray, value: np.ndarray, model: np.ndarray, models: list[Pdf]) -> Found:
    """What each owner (0, 1, .., none left out) expects of its messages: vote, election and cut as in :mod:`pdf` and :mod:`longform`.

    A message that is its owner's only one says what its model says of 0, moved by its value, so each model is worked out once.
    """
    single = np.bincount(owner)[owner] == 1
    if not single.any():
        return pooled(owner, value, model, models)
    used, kind = np.unique(model[single], return_inverse=True)
    alone = pooled(np.arange(len(used)), np.zeros(len(used), np.int64), used, models)
    rest, place = np.unique(owner[~single], return_inverse=True)
    several = pooled(place, value[~single], model[~single], models) if len(rest) else None
    out = {}
    for field, moves in (("region_lo", 1), ("region_hi", 1), ("region_mass", 0), ("lo", 1), ("hi", 1), ("mean", 1), ("sd", 0)):
        x = getattr(alone, field)[kind] + moves * value[single]
        out[field] = np.empty(len(rest) + len(x), x.dtype)
        out[field][owner[single]] = x
        if several is not None:
            out[field][rest] = getattr(several, field)
    return Found(**out)


def pooled(owner: np.ndarray, value: np.ndarray, model: np.ndarray, models: list[Pdf]) -> Found:
    """:func:`first_round` bin by bin."""
    owners, bins, mass, runs = votes(owner, value, model, models)
    own = _starts(owners)
    mass = mass / np.repeat(np.add.reduceat(mass, own), np.diff(np.append(own, len(mass))))
    length = np.diff(np.append(runs, len(mass)))
    lo = bins[runs]
    off = bins - np.repeat(lo, length)
    share, s1, s2 = (np.add.reduceat(x, runs) for x in (mass, mass * off, mass * off * off))
    spread = np.round(s2 / share - (s1 / share) ** 2, 6)
    best = np.lexsort((lo, spread, -np.round(share, DIGITS), owners[runs]))
    best = best[_starts(owners[runs][best])]
    cells = _ranges(runs[best], length[best])
    part = np.repeat(np.arange(len(best)), length[best])
    heads = _starts(part)
    m = mass[cells] / share[best][part]
    total = np.cumsum(m)
    cdf = np.round(total - (total[heads] - m[heads])[part], DIGITS)
    before = np.concatenate([[0.0], cdf[:-1]])
    before[heads] = 0.0
    left = np.flatnonzero((cdf >= TAIL) & (before < round(1 - TAIL, DIGITS)))
    part, b, m = part[left], bins[cells[left]], m[left]
    heads = _starts(part)
    m = m / np.add.reduceat(m, heads)[part]
    low = b[heads]
    off = b - low[part]
    mean = np.add.reduceat(m * off, heads)
    sd = np.sqrt(np.maximum(0.0, np.add.reduceat(m * off * off, heads) - mean * mean))
    return Found(lo[best], lo[best] + length[best] - 1, share[best], low, b[np.append(heads[1:], len(b)) - 1], low + mean, sd)
