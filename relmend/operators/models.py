"""Component models learned from known values: difference histograms, value tables, linear coefficients."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from relmend.functions.pdf import Pdf
from relmend.plans.template import CpdEdge, LinearModel, ShiftEdge, Template

#: Rows of a value table that may go to every task: 32 bytes each.
TABLE_ROWS = 1_000_000


@dataclass(frozen=True)
class Histogram:
    """Probability of the whole numbers lo, lo + 1, ..; small enough to send to every task."""

    lo: int
    mass: np.ndarray

    @property
    def hi(self) -> int:
        return self.lo + len(self.mass) - 1


@dataclass(frozen=True)
class ValueTable:
    """Shares of the known pairs: for each start value its end values (``down``), for each end value its start values (``up``)."""

    down: dict[int, tuple[np.ndarray, np.ndarray]]
    up: dict[int, tuple[np.ndarray, np.ndarray]]

    @classmethod
    def of(cls, pairs: list[tuple[int, int, int]]) -> ValueTable:
        """From (start, end, count) rows."""

        def side(key: int, other: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
            rows = sorted((p[key], p[other], p[2]) for p in pairs)
            out = {}
            for given, group in itertools.groupby(rows, key=lambda r: r[0]):
                values, counts = np.array([r[1:] for r in group], dtype=np.int64).T
                out[given] = values, counts / counts.sum()
            return out

        return cls(side(0, 1), side(1, 0))

    def apply(self, evidence: Pdf, sign: int) -> Pdf | None:
        """What evidence at one end says of the other; values that no known pair has say nothing, and None comes of nothing."""
        table = self.down if sign > 0 else self.up
        rows = [(m, *table[v]) for v, m in enumerate(evidence[1].tolist(), int(evidence[0])) if m > 0 and v in table]
        if not rows:
            return None
        lo, hi = min(int(v[0]) for _, v, _ in rows), max(int(v[-1]) for _, v, _ in rows)
        mass = np.zeros(hi - lo + 1)
        for m, values, shares in rows:
            mass[values - lo] += m * shares
        return lo, mass / mass.sum()


Component = Histogram | ValueTable


def histogram(df: DataFrame, value: Column, by: tuple[str, ...] = (), bounds: tuple[int, int] | None = None, step: int = 1) -> DataFrame:
    """(by.., bin, n, p): counts of whole-number bins of a value, null left out, and their share within ``by``."""
    rows = df.select(*by, (F.floor(value / step) * step).cast("long").alias("bin")).where("bin is not null")
    if bounds is not None:
        rows = rows.where(F.col("bin").between(*bounds))
    counts = rows.groupBy(*by, "bin").agg(F.count("*").alias("n"))
    return counts.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy(*by)))


def learn_shift(df: DataFrame, child: str, parent: str, bounds: tuple[int, int] | None = None) -> DataFrame:
    """Difference of two attributes of a tuple."""
    return histogram(df, F.col(child) - F.col(parent), bounds=bounds)


def kin_pairs(entity: DataFrame, kin: DataFrame, child: str, parent: str, roles: tuple[str, ...] | None = None) -> DataFrame:
    """(role, p, c) of each link whose two values are known. Nulls leave before the joins."""
    below = entity.select("eid", F.col(child).alias("c")).where("c is not null")
    above = entity.select(F.col("eid").alias("kin_eid"), F.col(parent).alias("p")).where("p is not null")
    links = kin if roles is None else kin.where(F.col("role").isin(*roles))
    return links.join(below, "eid").join(above, "kin_eid").select("role", "p", "c")


def kin_differences(entity: DataFrame, kin: DataFrame, child: str, parent: str, roles: tuple[str, ...] | None = None) -> DataFrame:
    """(role, diff) of each link whose two values are known."""
    return kin_pairs(entity, kin, child, parent, roles).select("role", (F.col("c") - F.col("p")).alias("diff"))


def learn_shift_via(entity: DataFrame, kin: DataFrame, roles: tuple[str, ...], child: str, parent: str, bounds: tuple[int, int] | None = None, pool_roles: bool = True) -> DataFrame:
    """Difference of linked tuples' attributes, of all roles together or of each."""
    return histogram(kin_differences(entity, kin, child, parent, roles), F.col("diff"), () if pool_roles else ("role",), bounds)


def collect_histogram(rows: DataFrame) -> Histogram:
    """A (bin, n) table as an array; its bins are bounded by the learning range."""
    found = rows.select("bin", "n").orderBy("bin").collect()
    if not found:
        return Histogram(0, np.zeros(0))
    mass = np.zeros(found[-1].bin - found[0].bin + 1)
    for r in found:
        mass[r.bin - found[0].bin] = r.n
    return Histogram(found[0].bin, mass / mass.sum())


def learn_table(entity: DataFrame, kin: DataFrame | None, edge: CpdEdge, most: int = TABLE_ROWS) -> ValueTable:
    """The value table of an edge from all known pairs. More than ``most`` distinct pairs are an error: use a shift edge, whose size does not grow with the values."""
    if edge.via is None:
        known = entity.select(F.col(edge.src).cast("long").alias("p"), F.col(edge.dst).cast("long").alias("c")).where("p is not null and c is not null")
    else:
        known = kin_pairs(entity, kin, edge.dst, edge.src, edge.via).select(F.col("p").cast("long").alias("p"), F.col("c").cast("long").alias("c"))
    if edge.bounds is not None:
        known = known.where((F.col("c") - F.col("p")).between(*edge.bounds))
    rows = known.groupBy("p", "c").agg(F.count("*").alias("n")).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"the value table of {edge.id} has more than {most} rows")
    return ValueTable.of([tuple(r) for r in rows])


def learn(template: Template, entity: DataFrame, kin: DataFrame | None) -> list[Component]:
    """The histogram of each shift edge, then the table of each table edge, in the template's order."""
    out: list[Component] = []
    for e in template.edges:
        rows = learn_shift(entity, e.dst, e.src, e.bounds) if e.via is None else learn_shift_via(entity, kin, e.via, e.dst, e.src, e.bounds)
        out.append(collect_histogram(rows))
    return out + [learn_table(entity, kin, e) for e in template.tables]


def per_role(template: Template) -> Template:
    """The same template with one edge, and so one model, for each role."""
    edges = [ShiftEdge(f"{e.id}:{r}", e.src, e.dst, (r,), e.bounds) for e in template.edges if e.via for r in e.via]
    return Template(template.variables, tuple(e for e in template.edges if not e.via) + tuple(edges), template.linear, template.tables)


def model_rows(spark, template: Template, models: list[Component]) -> DataFrame:
    """(edge_id, sign, given, values, mass): a row for a histogram (sign 0, its lowest bin given), a row a given value and direction for a table."""
    rows = []
    for e, m in zip(template.components, models, strict=True):
        if isinstance(m, Histogram):
            rows.append((e.id, 0, m.lo, None, [float(x) for x in m.mass]))
        else:
            rows += [(e.id, sign, given, values.tolist(), shares.tolist()) for sign, side in ((1, m.down), (-1, m.up)) for given, (values, shares) in side.items()]
    return spark.createDataFrame(rows, "edge_id string, sign int, given long, values array<long>, mass array<double>")


def save_models(spark, template: Template, models: list[Component], path: str) -> None:
    model_rows(spark, template, models).coalesce(1).write.mode("overwrite").parquet(path)


def load_models(spark, template: Template, path: str) -> list[Component]:
    found: dict[str, Component] = {e.id: ValueTable({}, {}) for e in template.tables}
    for r in spark.read.parquet(path).collect():
        if r.sign == 0:
            found[r.edge_id] = Histogram(r.given, np.array(r.mass))
        else:
            (found[r.edge_id].down if r.sign > 0 else found[r.edge_id].up)[r.given] = np.array(r["values"], dtype=np.int64), np.array(r.mass)
    return [found[e.id] for e in template.components]


def moments(hist: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by.., mean, sd, n) of a (bin, n) table, from whole sums."""
    s = hist.groupBy(*by).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("bin")).alias("s1"), F.sum(F.col("n") * F.col("bin") * F.col("bin")).alias("s2"))
    mean = F.col("s1") / F.col("n")
    return s.select(*by, mean.alias("mean"), F.sqrt(F.greatest(F.lit(0.0), F.col("s2") / F.col("n") - mean * mean)).alias("sd"), F.col("n"))


def gaussian_model(hist: Histogram) -> Histogram:
    """The normal curve of a histogram's mean and deviation on the same bins, normalised."""
    x = np.arange(hist.lo, hist.hi + 1)
    mean = float((x * hist.mass).sum())
    sd = max(1e-9, float(np.sqrt((hist.mass * (x - mean) ** 2).sum())))
    mass = np.exp(-0.5 * ((x - mean) / sd) ** 2)
    return Histogram(hist.lo, mass / mass.sum())


def learn_cpd(df: DataFrame, child: str, parents: tuple[str, ...]) -> DataFrame:
    """(parents.., child, n, p): counts of known combinations, normalised for each combination of parents; without parents a prior."""
    known = df.select(*parents, child).where(" and ".join(f"{c} is not null" for c in (*parents, child)))
    counts = known.groupBy(*parents, child).agg(F.count("*").alias("n"))
    return counts.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy(*parents)))


def cpd_shrunk(df: DataFrame, child: str, parent: str) -> DataFrame:
    """(parent, child, p) on the known combinations, the probability being that of the difference in all records."""
    known = df.select(parent, child).where(f"{parent} is not null and {child} is not null")
    diffs = learn_shift(known, child, parent).select(F.col("bin").alias("d"), "p")
    return known.distinct().withColumn("d", F.col(child) - F.col(parent)).join(diffs, "d").select(parent, child, "p")


def pseudo_loglik(values: DataFrame, hist: DataFrame, diff: Column) -> DataFrame:
    """(loglik, n): the logarithm of a local model's probability summed over the pairs it was learned from."""
    d = values.select(diff.cast("long").alias("bin")).where("bin is not null").groupBy("bin").agg(F.count("*").alias("k"))
    return d.join(hist.select("bin", "p"), "bin").agg(F.sum(F.col("k") * F.log("p")).alias("loglik"), F.sum("k").alias("n"))


@dataclass(frozen=True)
class Linear:
    """A regression for one set of regressors: intercept first, then coefficients in the order of ``terms``."""

    target: str
    terms: tuple[str, ...]
    coefficients: tuple[float, ...]
    sd: float
    n: int
    r2: float
    means: tuple[float, ...] = ()


def features(model: LinearModel) -> tuple[str, ...]:
    return (*(f"own_{a}" for a in model.own), *(f"nbr_{a}" for a in model.neighbors))


def neighbor_average(values: DataFrame, links: DataFrame, attributes: tuple[str, ...], aggregate: str = "avg") -> DataFrame:
    """(nid, nbr_a.., k): each node's neighbours' attributes aggregated, nulls skipped; nodes without neighbours have nulls and k 0."""
    agg = {"avg": F.avg, "min": F.min, "max": F.max, "median": F.median, "count": F.count}[aggregate]
    src = values.select(F.col("nid").alias("src_nid"), *attributes)
    found = links.join(src, "src_nid").groupBy(F.col("dst_nid").alias("nid")).agg(*[agg(a).alias(f"nbr_{a}") for a in attributes], F.count("*").alias("k"))
    return values.select("nid").join(found, "nid", "left").withColumn("k", F.coalesce("k", F.lit(0)))


def training_rows(values: DataFrame, links: DataFrame, model: LinearModel, fraction: float | None = None, seed: int = 3) -> DataFrame:
    """Target and regressors of each node (nulls kept); with ``fraction`` a sample by the key's hash."""
    from relmend.functions.keys import PRIME, uhash

    rows = values if fraction is None else values.where(uhash(F.col("nid"), seed) < fraction * PRIME)
    around = neighbor_average(values, links, model.neighbors, model.aggregate).drop("k")
    return rows.join(around, "nid").select("nid", F.col(model.target).alias("y"), *[F.col(a).alias(f"own_{a}") for a in model.own], *[f"nbr_{a}" for a in model.neighbors])


def linear_moments(rows: DataFrame, terms: tuple[str, ...]) -> DataFrame:
    """One row: sums of products of 1, the terms and y over rows without a null. One pass, partial sums in every task."""
    whole = rows.where(" and ".join(f"{c} is not null" for c in (*terms, "y")))
    columns = {"one": F.lit(1.0), **{t: F.col(t) for t in terms}, "y": F.col("y")}
    return whole.agg(*[F.coalesce(F.sum(columns[a] * columns[b]), F.lit(0.0)).alias(f"{a}__{b}") for a, b in itertools.combinations_with_replacement(columns, 2)])


def fit_linear(rows: DataFrame, target: str, terms: tuple[str, ...], submodels: bool = True) -> dict[tuple[str, ...], Linear]:
    """Least squares for the terms, and for every subset of them, all from one row of moments."""
    sums = linear_moments(rows, terms).first().asDict()
    names = ("one", *terms, "y")
    at = lambda a, b: sums[f"{a}__{b}"] if f"{a}__{b}" in sums else sums[f"{b}__{a}"]
    gram = np.array([[at(a, b) for b in names] for a in names])
    out = {}
    for size in range(len(terms), -1 if submodels else len(terms) - 1, -1):
        for chosen in itertools.combinations(range(1, len(terms) + 1), size):
            cols = [0, *chosen]
            x, y, n = gram[np.ix_(cols, cols)], gram[cols, -1], gram[0, 0]
            if n == 0:
                continue
            scale = np.sqrt(np.maximum(np.diag(x), 1e-300))
            scaled = x / np.outer(scale, scale)
            if np.linalg.matrix_rank(scaled, tol=1e-10) < len(cols):
                scaled = scaled + 1e-12 * np.eye(len(cols))
            beta = np.linalg.lstsq(scaled, y / scale, rcond=None)[0] / scale
            rss = max(0.0, float(gram[-1, -1] - beta @ y))
            tss = max(1e-300, float(gram[-1, -1] - gram[0, -1] ** 2 / n))
            out[tuple(terms[c - 1] for c in chosen)] = Linear(target, tuple(terms[c - 1] for c in chosen), tuple(beta.tolist()), float(np.sqrt(rss / max(1, n - len(cols)))), int(n), 1 - rss / tss, tuple((gram[0, list(chosen)] / n).tolist()))
    return out


def suggest_edges(df: DataFrame, attributes: tuple[str, ...]) -> DataFrame:
    """(a, b, corr, entropy, bins): for each pair of attributes how linear it is, and how concentrated its difference is."""
    out = None
    for a, b in itertools.combinations(attributes, 2):
        known = df.where(F.col(a).isNotNull() & F.col(b).isNotNull())
        h = histogram(known, F.col(b) - F.col(a)).agg(F.sum(-F.col("p") * F.log2("p")).alias("entropy"), F.count("*").alias("bins"))
        row = known.agg(F.corr(F.col(a).cast("double"), F.col(b).cast("double")).alias("corr")).crossJoin(h).select(F.lit(a).alias("a"), F.lit(b).alias("b"), "corr", "entropy", "bins")
        out = row if out is None else out.unionByName(row)
    return out
