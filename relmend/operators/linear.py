"""Rounds over linear models: neighbours are aggregated first, then one dot product gives a Gaussian; only the divergence of two Gaussians is worked out in Arrow batches."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from relmend.functions.pdf import Z99
from relmend.operators.models import Linear, features, fit_linear, neighbor_average, training_rows
from relmend.plans.template import Template
from relmend.scratch import keep

CELLS = 64


@dataclass
class LinearResult:
    """values: nid, and for each attribute a its known value (a), what is held now (a_mean, a_sd), a_suspect and a_round."""

    values: DataFrame
    history: list[dict]
    models: dict[str, dict[tuple[str, ...], Linear]]


def learn_linear(template: Template, values: DataFrame, links: DataFrame, fraction: float | None = None) -> dict[str, dict[tuple[str, ...], Linear]]:
    """Each target's regression and its sub-models, from known values alone."""
    return {m.target: fit_linear(training_rows(values, links, m, fraction), m.target, features(m)) for m in template.linear}


def chosen_models(models: dict[tuple[str, ...], Linear], terms: tuple[str, ...], policy: str = "submodel", without: tuple[str, ...] = ()) -> list[Linear | None]:
    """The model for each set of regressors at hand (bit i for ``terms[i]``): ``submodel`` takes the largest that all exist, ``wait`` only the full one, ``mean`` the full one
    for any set, to be given the averages of what is missing.

    A prediction from the intercept alone is no evidence, so that set has no model.
    """
    usable = tuple(t for t in terms if t not in without)
    out: list[Linear | None] = []
    for bits in range(2 ** len(terms)):
        there = [t for i, t in enumerate(terms) if bits >> i & 1 and t in usable]
        if policy == "mean":
            out.append(models.get(usable) if there else None)
            continue
        sizes = range(len(there), 0, -1) if policy == "submodel" else [len(usable)] if len(there) == len(usable) else []
        fits = [c for size in sizes for c in reversed(list(itertools.combinations(there, size))) if c and c in models]
        out.append(models[fits[0]] if fits else None)
    return out


def weighted(model: Linear, terms: tuple[str, ...], bits: int) -> list[float]:
    """Intercept, then a weight for each of ``terms`` at hand; one that is not adds its average to the intercept instead."""
    out = [model.coefficients[0], *[0.0] * len(terms)]
    for i, t in enumerate(terms):
        if t in model.terms:
            k = model.terms.index(t)
            if bits >> i & 1:
                out[1 + i] = model.coefficients[1 + k]
            else:
                out[0] += model.coefficients[1 + k] * model.means[k]
    return out


def predict(rows: DataFrame, models: dict[tuple[str, ...], Linear], inputs: dict[str, Column], mean: str, sd: str, policy: str = "submodel", without: tuple[str, ...] = ()) -> DataFrame:
    """``rows`` with columns ``mean`` and ``sd``: the prediction by the model of the regressors at hand, null where there is none.

    The models are one literal table, read at the number that the present regressors make; no branch repeats an expression.
    """
    terms = tuple(inputs)
    table = chosen_models(models, terms, policy, without)
    none = F.lit(None).cast("array<double>")
    weights = [none if m is None else F.array(F.lit(m.sd), *map(F.lit, weighted(m, terms, bits))) for bits, m in enumerate(table)]
    named = rows.withColumns({f"{mean}_{t}": c for t, c in inputs.items()})
    at = sum((F.when(F.col(f"{mean}_{t}").isNotNull(), 1 << i).otherwise(0) for i, t in enumerate(terms)), F.lit(0))
    held = named.withColumn(f"{mean}_w", F.get(F.array(*weights), at))
    value = sum((F.get(f"{mean}_w", F.lit(2 + i)) * F.coalesce(F.col(f"{mean}_{t}"), F.lit(0.0)) for i, t in enumerate(terms)), F.get(f"{mean}_w", F.lit(1)))
    return held.withColumns({mean: value, sd: F.get(f"{mean}_w", F.lit(0))}).drop(f"{mean}_w", *[f"{mean}_{t}" for t in terms])


def divergences(m1: np.ndarray, s1: np.ndarray, m2: np.ndarray, s2: np.ndarray) -> np.ndarray:
    """Divergence of two Gaussians a row, on 64 equal cells over the union of four deviations; equal ones give 0."""
    lo, hi = np.minimum(m1 - 4 * s1, m2 - 4 * s2), np.maximum(m1 + 4 * s1, m2 + 4 * s2)
    at = lo[:, None] + (hi - lo)[:, None] * np.arange(CELLS) / (CELLS - 1)
    p, q = (np.exp(-0.5 * ((at - m[:, None]) / np.maximum(s, 1e-9)[:, None]) ** 2) for m, s in ((m1, s1), (m2, s2)))
    p, q = (d / np.maximum(d.sum(axis=1), 1e-300)[:, None] for d in (p, q))
    half = (p + q) / 2
    term = lambda a: np.where(a > 0, a * np.log2(np.divide(a, half, out=np.ones_like(a), where=a > 0)), 0.0)
    return np.where((m1 == m2) & (s1 == s2), 0.0, (term(p) + term(q)).sum(axis=1) / 2)


@F.pandas_udf(DoubleType())
def gaussian_js(m1: pd.Series, s1: pd.Series, m2: pd.Series, s2: pd.Series) -> pd.Series:
    """:func:`divergences` of whole Arrow batches, a few thousand rows at a time; null where an input is."""
    columns = [x.to_numpy(float, na_value=np.nan) for x in (m1, s1, m2, s2)]
    parts = [divergences(*(c[i : i + 4096] for c in columns)) for i in range(0, len(m1), 4096)]
    return pd.Series(np.concatenate(parts) if parts else np.zeros(0))


def step(values: DataFrame, links: DataFrame, template: Template, models: dict, number: int, threshold: float = 0.05, clean: bool = True, policy: str = "submodel", feedback: bool = True) -> DataFrame:
    """One synchronous round over all attributes.

    With ``feedback`` an own attribute that is itself inferred is worked out again without the target before it is used.
    """
    averaged = tuple(dict.fromkeys(a for m in template.linear for a in m.neighbors))
    held = values.select("nid", *[F.col(f"{a}_mean").alias(a) for a in averaged])
    rows = values.join(neighbor_average(held, links, averaged).drop("k"), "nid")
    given = lambda a: F.when(F.col(a).isNotNull() & ~F.col(f"{a}_suspect"), F.col(a))
    by_target = {m.target: m for m in template.linear}
    for m in template.linear:
        own = {}
        for a in m.own:
            other = F.col(f"{a}_mean")
            if feedback:
                other = F.lit(None).cast("double")
                if a in by_target:
                    back = {f"own_{o}": F.col(f"{o}_mean") for o in by_target[a].own} | {f"nbr_{o}": F.col(f"nbr_{o}") for o in by_target[a].neighbors}
                    rows = predict(rows, models[a], back, f"{m.target}_from_{a}", f"{m.target}_from_{a}_sd", "submodel", without=(f"own_{m.target}",))
                    other = F.col(f"{m.target}_from_{a}")
            own[f"own_{a}"] = F.coalesce(given(a), other)
        rows = predict(rows, models[m.target], own | {f"nbr_{a}": F.col(f"nbr_{a}") for a in m.neighbors}, f"{m.target}_pm", f"{m.target}_ps", policy)
    rows = rows.withColumns({f"{m.target}_js": gaussian_js(*(F.col(f"{m.target}_{x}") for x in ("mean", "sd", "pm", "ps"))) for m in template.linear})
    new = {}
    for m in template.linear:
        a = m.target
        pm, ps, cm, known, suspect = F.col(f"{a}_pm"), F.col(f"{a}_ps"), F.col(f"{a}_mean"), F.col(a), F.col(f"{a}_suspect")
        fits = F.abs(known - pm) <= F.lit(Z99) * ps
        moved = cm.isNull() | (F.col(f"{a}_js") > threshold)
        act = (
            F.when(pm.isNull(), "keep").when(known.isNull(), F.when(moved, "take").otherwise("keep")).when(F.lit(not clean), "keep")
            .when(~suspect, F.when(fits, "keep").otherwise("flag")).when(fits, "restore").when(moved, "flag").otherwise("keep")
        )
        new |= {f"{a}_act": act}
    rows = rows.withColumns(new)
    out = {}
    for m in template.linear:
        a, act = m.target, F.col(f"{m.target}_act")
        taken = act.isin("take", "flag")
        out |= {
            f"{a}_mean": F.when(taken, F.col(f"{a}_pm")).when(act == "restore", F.col(a)).otherwise(F.col(f"{a}_mean")),
            f"{a}_sd": F.when(taken, F.col(f"{a}_ps")).when(act == "restore", 0.0).otherwise(F.col(f"{a}_sd")),
            f"{a}_suspect": F.when(act == "flag", True).when(act == "restore", False).otherwise(F.col(f"{a}_suspect")),
            f"{a}_round": F.when(act != "keep", number).otherwise(F.col(f"{a}_round")),
        }
    return rows.withColumns(out).select(*values.columns)


def run_linear(template: Template, values: DataFrame, links: DataFrame, models: dict | None = None, max_rounds: int = 10, tol: float = 0.001, fraction: float | None = None, **rules) -> LinearResult:
    """Rounds until at most ``tol`` of the values change. ``values`` has nid and the attributes, null where missing."""
    models = learn_linear(template, values, links, fraction) if models is None else models
    names = [m.target for m in template.linear]
    first = {c: e for a in names for c, e in ((f"{a}_mean", F.col(a)), (f"{a}_sd", F.when(F.col(a).isNotNull(), 0.0)), (f"{a}_suspect", F.lit(False)), (f"{a}_round", F.lit(0)))}
    now, history = keep(values.select("nid", *names).withColumns(first), "values"), []
    links = keep(links.select("src_nid", "dst_nid"), "links")
    n = now.count() * len(names)
    for number in range(1, max_rounds + 1):
        now = keep(step(now, links, template, models, number, **rules), "values")
        updates = now.agg(*[F.count_if(F.col(f"{a}_round") == number).alias(a) for a in names]).first()
        history.append({"round": number, "updates": sum(updates)})
        if sum(updates) <= tol * n:
            break
    return LinearResult(now, history, models)


def long_values(result: LinearResult) -> DataFrame:
    """(nid, attr, initial, mean, sd, suspect)."""
    names = list(result.models)
    rows = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("initial"), F.col(f"{a}_mean").alias("mean"), F.col(f"{a}_sd").alias("sd"), F.col(f"{a}_suspect").alias("suspect")) for a in names]))
    return result.values.select("nid", rows.alias("x")).select("nid", "x.*")


def impute_mean(values: DataFrame, attributes: tuple[str, ...]) -> DataFrame:
    """Missing values become the attribute's average over all known ones."""
    means = values.agg(*[F.avg(a).alias(f"_{a}") for a in attributes])
    return values.crossJoin(F.broadcast(means)).select("nid", *[F.coalesce(a, f"_{a}").alias(a) for a in attributes])  # one row on the right
