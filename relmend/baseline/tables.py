"""Conditional tables of the exact network: raw counts, or shrunk to differences."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.operators.models import Histogram, collect_histogram, histogram, kin_differences, learn_cpd, learn_shift
from relmend.plans.template import Template

FLOOR = 1e-6
#: Combinations of values, a row each, and the last one's share among those of the same values before it.
Counts = tuple[np.ndarray, np.ndarray]


def no_counts(width: int) -> Counts:
    return np.zeros((0, width), np.int64), np.zeros(0)


def collect_counts(rows: DataFrame, *columns: str) -> Counts:
    """A (columns.., p) table as arrays, in order."""
    found = rows.select(*[F.col(c).cast("long") for c in columns], F.col("p").cast("double")).toPandas()
    return in_order(found[list(columns)].to_numpy(np.int64).reshape(-1, len(columns)), found["p"].to_numpy(float))


def in_order(values: np.ndarray, share: np.ndarray) -> Counts:
    """The same rows by first value, then by second and so on, each column in one piece of memory; a table that is so already is only looked at."""
    later = np.zeros(max(0, len(values) - 1), bool)
    for i in range(values.shape[1] - 1, -1, -1):
        later = (values[1:, i] < values[:-1, i]) | (values[1:, i] == values[:-1, i]) & later
    if later.any():
        order = np.lexsort(values.T[::-1])
        values, share = values[order], share[order]
    return np.asfortranarray(values), share


def between(table: Counts, lows: list[int], highs: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Rows of an ordered table within the ranges: by halving up to the first range of several values, by comparing in what that leaves."""
    values, share = table
    a, b = 0, len(values)
    for i, (lo, hi) in enumerate(zip(lows, highs, strict=True)):
        column = values[a:b, i]
        a, b = a + int(np.searchsorted(column, lo)), a + int(np.searchsorted(column, hi, "right"))
        if lo != hi:
            break
    rest = values[a:b]
    inside = np.ones(len(rest), bool)
    for j in range(i + 1, values.shape[1]):
        inside &= (rest[:, j] >= lows[j]) & (rest[:, j] <= highs[j])
    return rest[inside], share[a:b][inside]


@dataclass
class BayesNet:
    """P(begin), P(begin | ancestors' begins) and P(end | begin), over differences (``shrunk``) or single values (``raw``)."""

    age: Histogram
    gen: Histogram
    pair: dict[tuple[int, int], float] = field(default_factory=dict)
    prior: Histogram | None = None
    raw_age: Counts = field(default_factory=lambda: no_counts(2))
    raw_gen: Counts = field(default_factory=lambda: no_counts(2))
    raw_both: Counts = field(default_factory=lambda: no_counts(3))
    kind: str = "shrunk"
    two_parents: str = "pairs"
    floor: float = FLOOR

    def __post_init__(self) -> None:
        self._ordered: dict[int, tuple[Counts, Counts]] = {}
        self._z: dict[int, float] = {}
        for (d1, d2), p in self.pair.items():
            self._z[d2 - d1] = self._z.get(d2 - d1, 0.0) + p

    def at(self, h: Histogram, d: np.ndarray) -> np.ndarray:
        inside = (d >= h.lo) & (d <= h.hi)
        return np.where(inside, h.mass[np.clip(d - h.lo, 0, len(h.mass) - 1)], 0.0) + self.floor * inside

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_ordered": {}}

    def end_given_begin(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        if self.kind == "raw":
            return self.counted(self.raw_age, begin, end)
        return self.at(self.age, end - begin) + self.floor

    def begin_given_one(self, above: np.ndarray, begin: np.ndarray) -> np.ndarray:
        if self.kind == "raw":
            return self.counted(self.raw_gen, above, begin)
        return self.at(self.gen, begin - above) + self.floor

    def counted(self, table: Counts, *axes: np.ndarray) -> np.ndarray:
        """A table of single values over axes of consecutive values, each along a dimension of its own; what was never seen has the floor."""
        if id(table) not in self._ordered:
            self._ordered[id(table)] = table, in_order(*table)
        lows, highs = [int(a.min()) for a in axes], [int(a.max()) for a in axes]
        out = np.full(np.broadcast_shapes(*(a.shape for a in axes)), self.floor)
        values, share = between(self._ordered[id(table)][1], lows, highs)
        at = [np.zeros(len(values), int) for _ in out.shape]
        for i, axis in enumerate(axes):
            if axis.size > 1:
                at[int(np.argmax(axis.shape))] = values[:, i] - lows[i]
        out[tuple(at)] += share
        return out

    def begin_given_two(self, one: np.ndarray, two: np.ndarray, begin: np.ndarray) -> np.ndarray:
        if self.kind == "raw" and self.two_parents != "product":
            return self.counted(self.raw_both, one, two, begin)
        if self.two_parents == "product" or not self.pair:
            return self.begin_given_one(one, begin) * self.begin_given_one(two, begin)
        d1, d2 = np.broadcast_arrays(begin - one, begin - two)
        n1, n2 = [self.gen.hi - self.gen.lo + 1] * 2
        if not hasattr(self, "_grid"):
            self._grid = np.zeros((n1, n2))
            for (a, b), p in self.pair.items():
                self._grid[a - self.gen.lo, b - self.gen.lo] = p / self._z[b - a]
        inside = (d1 >= self.gen.lo) & (d1 <= self.gen.hi) & (d2 >= self.gen.lo) & (d2 <= self.gen.hi)
        found = self._grid[np.clip(d1 - self.gen.lo, 0, n1 - 1), np.clip(d2 - self.gen.lo, 0, n2 - 1)]
        return np.where(inside, found, 0.0) + self.floor

    def begin(self, begin: np.ndarray) -> np.ndarray:
        return np.ones(len(begin)) if self.prior is None else self.at(self.prior, begin) + self.floor


def learn_network(template: Template, entity: DataFrame, kin: DataFrame, kind: str = "shrunk", two_parents: str = "pairs") -> BayesNet:
    """Tables from known values: of a root its begins' counts, of a child with both ancestors counts of all three (raw) or of the two differences.

    The exact method has no cyclic templates: an error. Raw tables are for data that fit a task's memory.
    """
    if template.is_cyclic() or template.linear:
        raise ValueError("exact inference needs a template without cycles")
    age_edge, gen_edge = (next(e for e in template.edges if (e.via is None) == own) for own in (True, False))
    diffs = kin_differences(entity, kin, gen_edge.dst, gen_edge.src, gen_edge.via).where(F.col("diff").between(*gen_edge.bounds))
    age = collect_histogram(learn_shift(entity, age_edge.dst, age_edge.src, age_edge.bounds))
    gen = collect_histogram(diffs.groupBy(F.col("diff").alias("bin")).agg(F.count("*").alias("n")))
    below = entity.select("eid", F.col("born").alias("c")).where("c is not null")
    above = entity.select(F.col("eid").alias("kin_eid"), F.col("born").alias("p")).where("p is not null")
    known = kin.join(below, "eid").join(above, "kin_eid")
    both = known.groupBy("eid").pivot("role", ["P1", "P2"]).agg(F.first(F.col("c") - F.col("p"))).where(F.col("P1").between(*gen_edge.bounds) & F.col("P2").between(*gen_edge.bounds))
    pairs = both.groupBy("P1", "P2").agg(F.count("*").alias("n")).collect()
    total = max(1, sum(r.n for r in pairs))
    prior = collect_histogram(histogram(entity, F.col("born")))
    net = BayesNet(age, gen, {(r.P1, r.P2): r.n / total for r in pairs}, prior, kind=kind, two_parents=two_parents)
    if kind == "raw":
        triples = known.groupBy("eid").pivot("role", ["P1", "P2"]).agg(F.first("p")).where("P1 is not null and P2 is not null").join(below, "eid")
        net.raw_age = collect_counts(learn_cpd(entity, "died", ("born",)), "born", "died")
        net.raw_gen = collect_counts(learn_cpd(known.select("p", "c").withColumnRenamed("p", "above"), "c", ("above",)), "above", "c")
        net.raw_both = collect_counts(learn_cpd(triples, "c", ("P1", "P2")), "P1", "P2", "c")
    return net
