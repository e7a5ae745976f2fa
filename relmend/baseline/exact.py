"""Exact inference: Markov blankets of unobserved variables, each solved in one task by a junction tree."""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.baseline.tables import BayesNet
from relmend.operators.components import components

CELLS = 4_000_000
Factor = tuple[tuple[int, ...], np.ndarray]


def families(entity: DataFrame, kin: DataFrame) -> DataFrame:
    """A row per tuple: its begin and end and its two ancestors' begins, each with the variable's number (2 * eid, and 1 more for the end)."""
    born = entity.select(F.col("eid").alias("k"), F.col("born").alias("kb"))
    up = kin.groupBy("eid").pivot("role", ["P1", "P2"]).agg(F.min("kin_eid"))
    out = entity.select("eid", "born", "died").join(up, "eid", "left")
    for role in ("P1", "P2"):
        out = out.join(born.select(F.col("k").alias(role), F.col("kb").alias(f"{role}_born"), F.lit(True).alias(f"{role}_there")), role, "left")
    return out


def adjacency(family: DataFrame) -> DataFrame:
    """(src, dst): unobserved variables that are parent and child, or parents of one child; lone ones link to themselves."""
    open_ = lambda there, value, vid: F.when(there & value.isNull(), vid)
    p = {r: open_(F.coalesce(F.col(f"{r}_there"), F.lit(False)), F.col(f"{r}_born"), F.col(r) * 2) for r in ("P1", "P2")}
    b = F.when(F.col("born").isNull(), F.col("eid") * 2)
    d = F.when(F.col("died").isNull(), F.col("eid") * 2 + 1)
    pairs = F.array(*[F.struct(x.alias("src"), y.alias("dst")) for x, y in ((b, b), (d, d), (b, d), (p["P1"], b), (p["P2"], b), (p["P1"], p["P2"]))])
    return family.select(F.explode(pairs).alias("x")).select("x.*").where("src is not null and dst is not null").distinct()


def markov_blankets(family: DataFrame) -> DataFrame:
    """(vid, blanket_id): each unobserved variable is in exactly one blanket."""
    return components(adjacency(family)).select(F.col("node").alias("vid"), F.col("component").alias("blanket_id"))


def blanket_sizes(blankets: DataFrame) -> DataFrame:
    """(size, n_blankets)."""
    return blankets.groupBy("blanket_id").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("n_blankets"))


def blanket_factors(family: DataFrame, blankets: DataFrame) -> DataFrame:
    """Each blanket's factors: a tuple's begin given its ancestors, or its end given its begin, where one of them is unobserved."""
    seen = blankets.select(F.col("vid").alias("v"), "blanket_id")
    begin = F.array(F.when(F.col("born").isNull(), F.col("eid") * 2), *[F.when(F.col(f"{r}_there") & F.col(f"{r}_born").isNull(), F.col(r) * 2) for r in ("P1", "P2")])
    end = F.array(F.when(F.col("born").isNull(), F.col("eid") * 2), F.when(F.col("died").isNull(), F.col("eid") * 2 + 1))
    some = lambda a: F.element_at(F.filter(a, lambda x: x.isNotNull()), 1)
    columns = ["eid", "born", "died", "P1", "P2", "P1_born", "P2_born", "P1_there", "P2_there"]
    rows = family.select(F.lit("begin").alias("kind"), *columns, F.try_element_at(F.filter(begin, lambda x: x.isNotNull()), F.lit(1)).alias("v")).unionByName(family.select(F.lit("end").alias("kind"), *columns, F.try_element_at(F.filter(end, lambda x: x.isNotNull()), F.lit(1)).alias("v")))
    return rows.where("v is not null").join(seen, "v").drop("v")


def select_blankets(family: DataFrame, blankets: DataFrame, least: int = 5, inner: tuple[int, int] = (1080, 3240), n: int | None = None) -> DataFrame:
    """(blanket_id): those with enough unobserved variables whose observed border lies in the inner range: all, or the first ``n`` by hash."""
    sizes = blankets.groupBy("blanket_id").agg(F.count("*").alias("size")).where(F.col("size") >= least)
    observed = F.filter(F.array("born", "died", "P1_born", "P2_born"), lambda x: x.isNotNull())
    border = blanket_factors(family, blankets).select("blanket_id", F.forall(observed, lambda x: x.between(*inner)).alias("fine"))
    fine = border.groupBy("blanket_id").agg(F.min(F.col("fine").cast("int")).alias("fine")).where("fine = 1")
    out = sizes.join(fine, "blanket_id").select("blanket_id")
    return out if n is None else out.orderBy(F.xxhash64("blanket_id"), "blanket_id").limit(n)


def multiply(factors: list[Factor]) -> Factor:
    scope = tuple(sorted({v for s, _ in factors for v in s}))
    out = np.ones(())
    for s, t in factors:
        order = np.argsort(s)
        shape = [1] * len(scope)
        for axis in order:
            shape[scope.index(s[axis])] = t.shape[axis]
        out = out * np.transpose(t, order).reshape(shape)
    return scope, out


def marginal(factor: Factor, onto: tuple[int, ...]) -> Factor:
    scope, table = factor
    return tuple(v for v in scope if v in onto), table.sum(axis=tuple(i for i, v in enumerate(scope) if v not in onto))


def min_fill(scopes: list[tuple[int, ...]]) -> list[int]:
    """Elimination order: the variable next whose neighbours lack the fewest links."""
    near: dict[int, set[int]] = {}
    for s in scopes:
        for v in s:
            near.setdefault(v, set()).update(set(s) - {v})
    order = []
    while near:
        fill = lambda v: (sum(b not in near[a] for a, b in itertools.combinations(near[v], 2)), len(near[v]), v)
        v = min(near, key=fill)
        for a in near[v]:
            near[a] |= near[v] - {a}
            near[a].discard(v)
        del near[v]
        order.append(v)
    return order


def junction_tree(factors: list[Factor], cells: int = CELLS) -> tuple[dict[int, np.ndarray], int, str]:
    """Every variable's marginal by two passes over the tree of elimination cliques; the largest clique's cells; and a status."""
    order = min_fill([s for s, _ in factors])
    place = {v: i for i, v in enumerate(order)}
    size = {v: t.shape[i] for s, t in factors for i, v in enumerate(s)}
    buckets: list[list[Factor]] = [[] for _ in order]
    scopes: list[set[int]] = [set() for _ in order]
    for s, t in factors:
        i = min(place[v] for v in s)
        buckets[i].append((s, t / max(t.max(), 1e-300)))
        scopes[i] |= set(s)
    up: list[int | None] = [None] * len(order)
    for i, v in enumerate(order):
        rest = scopes[i] - {v}
        if rest:
            up[i] = min(place[w] for w in rest)
            scopes[up[i]] |= rest
    largest = max(int(np.prod([size[w] for w in s], dtype=float)) for s in scopes)
    if largest > cells:
        return {}, largest, "too_large"
    cliques: list[Factor] = []
    messages: list[Factor | None] = [None] * len(order)
    inbox: list[list[Factor]] = [[] for _ in order]
    for i, v in enumerate(order):
        cliques.append(multiply(buckets[i] + inbox[i]))
        if up[i] is not None:
            s, t = marginal(cliques[i], tuple(scopes[i] - {v}))
            if t.max() <= 0:
                return {}, largest, "zero_evidence"
            messages[i] = (s, t / t.max())
            inbox[up[i]].append(messages[i])
        elif cliques[i][1].sum() <= 0:
            return {}, largest, "zero_evidence"
    for i in range(len(order) - 1, -1, -1):
        if up[i] is not None:
            s, t = marginal(cliques[up[i]], messages[i][0])
            ratio = np.divide(t, messages[i][1], out=np.zeros_like(t), where=messages[i][1] > 0)
            belief = multiply([cliques[i], (s, ratio)])
            cliques[i] = belief[0], belief[1] / max(belief[1].max(), 1e-300)
    out = {}
    for i, v in enumerate(order):
        m = marginal(cliques[i], (v,))[1]
        out[v] = m / m.sum()
    return out, largest, "ok"


def eliminate(factors: list[Factor], target: int) -> np.ndarray:
    """One marginal by variable elimination."""
    rest = list(factors)
    for v in min_fill([s for s, _ in factors]):
        if v != target:
            scope, table = multiply([f for f in rest if v in f[0]])
            rest = [f for f in rest if v not in f[0]] + [marginal((scope, table), tuple(w for w in scope if w != v))]
    m = multiply(rest)[1]
    return m / m.sum()


def enumerate_all(factors: list[Factor]) -> dict[int, np.ndarray]:
    """Every marginal from the full joint table, for tiny networks."""
    scope, table = multiply(factors)
    return {v: (lambda m: m / m.sum())(marginal((scope, table), (v,))[1]) for v in scope}


def polytree(factors: list[Factor], rounds: int | None = None) -> dict[int, np.ndarray]:
    """Sum-product messages between variables and factors; exact where the factor graph has no cycle, else an error."""
    variables = {v: t.shape[i] for s, t in factors for i, v in enumerate(s)}
    n_links = sum(len(s) for s, _ in factors)
    parent = list(range(len(variables) + len(factors)))
    names = {v: i for i, v in enumerate(variables)}

    def find(x: int) -> int:
        while parent[x] != x:
            x = parent[x]
        return x

    for k, (s, _) in enumerate(factors):
        for v in s:
            a, b = find(names[v]), find(len(names) + k)
            if a == b:
                raise ValueError("the network is not a polytree")
            parent[a] = b
    to_factor = {(v, k): np.ones(variables[v]) for k, (s, _) in enumerate(factors) for v in s}
    to_variable = dict(to_factor)
    for _ in range(rounds or n_links):
        for k, (s, t) in enumerate(factors):
            for v in s:
                m = marginal(multiply([(s, t), *(((w,), to_factor[w, k]) for w in s if w != v)]), (v,))[1]
                to_variable[v, k] = m / m.sum()
        for v, k in to_factor:
            out = np.ones(variables[v])
            for j, (s, _) in enumerate(factors):
                if j != k and v in s:
                    out = out * to_variable[v, j]
            to_factor[v, k] = out / out.sum()
    return {v: (lambda m: m / m.sum())(np.prod([to_variable[v, k] for k, (s, _) in enumerate(factors) if v in s], axis=0)) for v in variables}


def domains(rows: list, net: BayesNet, whole: tuple[int, int]) -> dict[int, tuple[int, int]]:
    """Each unobserved variable's range from the observed border and the learning ranges, narrowed until nothing changes."""
    out: dict[int, list[int]] = {}
    links = []
    for r in rows:
        b = (r.eid * 2, r.born)
        pairs = [(b, (r.eid * 2 + 1, r.died), net.age)] if r.kind == "end" else [((getattr(r, p) * 2, getattr(r, f"{p}_born")), b, net.gen) for p in ("P1", "P2") if getattr(r, f"{p}_there") is True]
        links += pairs
        for vid, value in [b, *(x for p in pairs for x in p[:2])]:
            if value is None:
                out.setdefault(vid, [*whole])
    for _ in range(len(out) + 2):
        before = {k: tuple(v) for k, v in out.items()}
        for (a, av), (b, bv), h in links:
            alo, ahi = (av, av) if av is not None else out[a]
            blo, bhi = (bv, bv) if bv is not None else out[b]
            if bv is None and max(blo, alo + h.lo) <= min(bhi, ahi + h.hi):
                out[b] = [max(blo, alo + h.lo), min(bhi, ahi + h.hi)]
            if av is None and max(alo, blo - h.hi) <= min(ahi, bhi - h.lo):
                out[a] = [max(alo, blo - h.hi), min(ahi, bhi - h.lo)]
        if before == {k: tuple(v) for k, v in out.items()}:
            break
    return {k: (v[0], v[1]) for k, v in out.items()}


def build_factors(rows: list, net: BayesNet, whole: tuple[int, int]) -> tuple[list[Factor], dict[int, int]]:
    """Tables over the variables' ranges, and each variable's lowest bin."""
    ranges = domains(rows, net, whole)
    axis = lambda vid, value: np.arange(ranges[vid][0], ranges[vid][1] + 1) if value is None else np.array([value])
    out: list[Factor] = []
    for r in rows:
        named = [(r.eid * 2, r.born)]
        if r.kind == "end":
            named.append((r.eid * 2 + 1, r.died))
            table = net.end_given_begin(axis(*named[0])[:, None], axis(*named[1])[None, :])
        else:
            ups = [(getattr(r, p) * 2, getattr(r, f"{p}_born")) for p in ("P1", "P2") if getattr(r, f"{p}_there") is True]
            named += ups
            c = axis(*named[0])
            if not ups:
                table = net.begin(c)
            elif len(ups) == 1:
                table = net.begin_given_one(axis(*ups[0])[None, :], c[:, None])
            else:
                table = net.begin_given_two(axis(*ups[0])[None, :, None], axis(*ups[1])[None, None, :], c[:, None, None])
        free = [i for i, (_, value) in enumerate(named) if value is None]
        if free:
            shape = [table.shape[i] for i in free]
            out.append((tuple(named[i][0] for i in free), table.reshape(shape)))
    return out, {v: lo for v, (lo, _) in ranges.items()}


def exact_posteriors(factors: DataFrame, net: BayesNet, whole: tuple[int, int] = (0, 4319), method: str = "junction", cells: int = CELLS) -> DataFrame:
    """(blanket_id, vid, lo, mass, mean, sd, cells, status) of each unobserved variable; a blanket beyond the cell budget has a status and no result.

    A blanket's rows are its factors, a few a variable; the budget is checked before tables of cliques are made.
    """
    schema = "blanket_id long, vid long, lo long, mass array<double>, mean double, sd double, cells long, status string"

    def solve(group: pd.DataFrame) -> pd.DataFrame:
        blanket = int(group["blanket_id"].iloc[0])
        rows = [r for r in group.astype(object).where(group.notna(), None).itertuples(index=False)]
        rows = [r._replace(**{c: int(getattr(r, c)) if getattr(r, c) is not None else None for c in ("eid", "born", "died", "P1", "P2", "P1_born", "P2_born")}, P1_there=bool(r.P1_there), P2_there=bool(r.P2_there)) for r in rows]
        rows.sort(key=lambda r: (r.kind, r.eid))
        built, lows = build_factors(rows, net, whole)
        if sum(t.size for _, t in built) > 4 * cells:
            found, largest, status = {}, sum(t.size for _, t in built), "too_large"
        elif method == "junction":
            found, largest, status = junction_tree(built, cells)
        elif method == "polytree":
            found, largest, status = polytree(built), 0, "ok"
        elif method == "eliminate":
            found, largest, status = {v: eliminate(built, v) for v in lows}, 0, "ok"
        else:
            found, largest, status = enumerate_all(built), 0, "ok"
        out = []
        for v, lo in sorted(lows.items()):
            m = found.get(v)
            x = None if m is None else np.arange(lo, lo + len(m))
            mu = None if m is None else float((x * m).sum())
            out.append((blanket, v, lo, None if m is None else m.tolist(), mu, None if m is None else float(np.sqrt(max(0.0, (m * x * x).sum() - mu * mu))), largest, status))
        return pd.DataFrame(out, columns=[c.split()[0] for c in schema.split(", ")])

    return factors.groupBy("blanket_id").applyInPandas(solve, schema)


def as_variables(posteriors: DataFrame) -> DataFrame:
    """Posteriors in the shape that the measures take."""
    return posteriors.where("status = 'ok'").select(F.floor(F.col("vid") / 2).cast("long").alias("nid"), F.when(F.col("vid") % 2 == 0, "born").otherwise("died").alias("attr"), F.lit(None).cast("long").alias("initial"), "mean", "sd", F.col("lo").alias("low"), (F.col("lo") + F.size("mass") - 1).alias("high"), F.lit(False).alias("suspect"))


def statuses(posteriors: DataFrame) -> DataFrame:
    """(status, n_blankets, largest): how many blankets ended how, and their largest clique."""
    return posteriors.groupBy("blanket_id", "status").agg(F.max("cells").alias("cells")).groupBy("status").agg(F.count("*").alias("n_blankets"), F.max("cells").alias("largest"))


