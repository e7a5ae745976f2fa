"""Named queries over the given tables: one for each method, variant, baseline, measure and workload."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relmend.baseline import exact
from relmend.baseline.tables import learn_network
from relmend.functions import longform
from relmend.functions.keys import PRIME, uhash
from relmend.operators import alter, engine, first_round, linear, measures, models
from relmend.operators.rounds import Rules
from relmend.operators.simulate import Population, simulate_population
from relmend.plans.graph import build_variables, check_links, links_from_roles
from relmend.plans.template import CpdEdge, Template
from relmend.scratch import keep
from relmend.sources import carriers
from relmend.sources.tables import read_table
from relmend.streaming import monitor

THIRD, CORRUPT = 1 / 3, 0.15
#: (missing, corrupt) shares of all readings: with a third missing, 0.4, 0.5 and 0.6 are 60, 75 and 90% of the known values.
SENSOR_LEVELS = ((0.1, 0.0), (THIRD, 0.15), (THIRD, 0.4), (THIRD, 0.5), (THIRD, 0.6))
Query = Callable[[SparkSession, str], DataFrame]


def _r(df: DataFrame, **digits: int) -> DataFrame:
    return df.withColumns({c: F.round(c, n) for c, n in digits.items()})


def altered(spark: SparkSession, folder: str, corrupt: float = CORRUPT, cleared: float = THIRD, kind: str = "uniform"):
    """(lineage, altered entity, truth)."""
    a = carriers.activity(spark, folder)
    entity = alter.corrupt_values(alter.clear_values(a.entity, cleared), corrupt, cleared, carriers.SLOTS, kind=kind)
    return a, entity, alter.truth(a.entity, entity)


def _hists(entity: DataFrame, a: carriers.Lineage) -> tuple[DataFrame, DataFrame]:
    age, gen = a.template.edges
    return models.learn_shift(entity, "died", "born", age.bounds), models.learn_shift_via(entity, a.kin, gen.via, "born", "born", gen.bounds)


def _clean(f: Callable[[carriers.Lineage], DataFrame]) -> Query:
    return lambda spark, folder: f(carriers.activity(spark, folder))


def _messages(spark: SparkSession, folder: str, corrupt: float = 0.0):
    a, entity, truth = altered(spark, folder, corrupt)
    entity = keep(entity, "entity")
    return a, entity, truth, first_round.messages(entity, a.kin, *_hists(entity, a))


def _begin_votes(spark: SparkSession, folder: str, weights: tuple[float, float] = (1.0, 1.0)) -> DataFrame:
    a, entity, _ = altered(spark, folder, 0.0)
    entity = keep(entity, "entity")
    return first_round.begin_votes(entity, a.kin, *_hists(entity, a), weights)


def _expected(spark: SparkSession, folder: str, corrupt: float = 0.0):
    """(what the first round expects of each variable, truth)."""
    a, entity, truth = altered(spark, folder, corrupt)
    entity = keep(entity, "entity")
    return first_round.by_variable(entity, a.kin, *models.learn(a.template, entity, a.kin)), truth


def _state(spark: SparkSession, folder: str):
    rows, truth = _expected(spark, folder, CORRUPT)
    return first_round.state(rows), truth


def _emitted(rows: DataFrame) -> DataFrame:
    return _r(rows.groupBy(F.col("nid").alias("dst_nid")).agg(F.min("bin").alias("lo"), F.max("bin").alias("hi"), F.count("*").alias("bins"), F.sum(F.col("mass") * F.col("bin")).alias("mean")), mean=6)


def emit_convolve_child(spark: SparkSession, folder: str) -> DataFrame:
    """A known end, mirrored to its begin's distribution and passed on to the first-role child."""
    a, entity, _ = altered(spark, folder, 0.0)
    age, gen = _hists(entity, a)
    back = age.select((-F.col("bin")).alias("bin"), F.col("p").alias("mass"))
    both = longform.convolve(back.withColumn("nid", F.lit(0)), gen).select(F.col("bin"), F.col("mass").alias("p"))
    above = entity.where("died is not null").select(F.col("eid").alias("kin_eid"), "died")
    to = a.kin.where("role = 'P1'").join(above, "kin_eid").select(F.col("eid").alias("nid"), "died")
    return _emitted(longform.emit_points(to, both, "died", 1))


def vote_start(spark: SparkSession, folder: str) -> DataFrame:
    return _r(_begin_votes(spark, folder), votes=6, highest=6, mean=6)


def weighted_vote(spark: SparkSession, folder: str) -> DataFrame:
    return _r(_begin_votes(spark, folder, (1.0, 3.0)).drop("votes"), highest=6, mean=6)


def hist_vs_normal(spark: SparkSession, folder: str) -> DataFrame:
    a = carriers.activity(spark, folder)
    h = keep(_hists(a.entity, a)[0].select("bin", F.col("p").alias("mass")), "hist")
    m = h.agg(F.sum(F.col("mass") * F.col("bin")).alias("mu"), F.sum(F.col("mass") * F.col("bin") * F.col("bin")).alias("s2"), F.min("bin").alias("lo"), F.max("bin").alias("hi"))
    z = (F.col("bin") - F.col("mu")) / F.sqrt(F.col("s2") - F.col("mu") * F.col("mu"))
    g = m.withColumn("bin", F.explode(F.sequence("lo", "hi"))).select("bin", F.exp(-0.5 * z * z).alias("e"))
    normal = g.select("bin", (F.col("e") / F.sum("e").over(Window.partitionBy())).alias("mass"))
    return _r(longform.js(h, normal).crossJoin(longform.total_variation(h, normal)), js=6, tv=6)


def hist_moments(spark: SparkSession, folder: str) -> DataFrame:
    a = carriers.activity(spark, folder)
    age, gen = _hists(a.entity, a)
    both = age.withColumn("edge_id", F.lit("age")).unionByName(gen.withColumn("edge_id", F.lit("gen")))
    return _r(models.moments(both, ("edge_id",)), mean=6, sd=6)


def bounded_hist_lineitem(spark: SparkSession, folder: str) -> DataFrame:
    items, orders = read_table(spark, folder, "lineitem").select("l_orderkey", "l_shipdate"), read_table(spark, folder, "orders").select("o_orderkey", "o_orderdate")
    days = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.datediff("l_shipdate", "o_orderdate").alias("d"))
    return _r(models.histogram(days, F.col("d"), bounds=(0, 94)), p=6)


def cpd_size(spark: SparkSession, folder: str) -> DataFrame:
    a = carriers.activity(spark, folder)
    known = a.entity.where("died is not null").select("born", "died").distinct().agg(F.count("*").alias("n_params")).select(F.lit("table").alias("model"), "n_params")
    return known.unionByName(_hists(a.entity, a)[0].agg(F.count("*").alias("n_params")).select(F.lit("histogram").alias("model"), "n_params"))


def js_between_models(spark: SparkSession, folder: str) -> DataFrame:
    a, entity, _ = altered(spark, folder, 0.0)
    age, gen = (h.select("bin", F.col("p").alias("mass")) for h in _hists(entity, a))
    return _r(longform.js(age, gen), js=6).select(F.lit("age-gen").alias("pair"), "js")


def repaired_wide(spark: SparkSession, folder: str) -> DataFrame:
    held = first_round.held(_state(spark, folder)[0])
    pick = lambda a, c: F.max(F.when(F.col("attr") == a, c))
    return held.groupBy(F.col("nid").alias("eid")).agg(pick("born", F.round("mean", 6)).alias("born"), pick("died", F.round("mean", 6)).alias("died"), F.bool_or((F.col("attr") == "born") & F.col("suspect")).alias("born_suspect"), F.bool_or((F.col("attr") == "died") & F.col("suspect")).alias("died_suspect"))


def _after_one(f: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
    def query(spark: SparkSession, folder: str) -> DataFrame:
        state, truth = _state(spark, folder)
        return f(first_round.held(state), truth)

    return query


def top_suspects(spark: SparkSession, folder: str) -> DataFrame:
    rows = _state(spark, folder)[0].where("suspect")
    far = F.round(F.abs(F.col("initial") - F.col("mean")) / F.greatest(F.col("sd"), F.lit(1e-9)), 4)
    return rows.select("nid", "attr", far.alias("distance")).orderBy(F.desc("distance"), "nid", "attr").limit(50)


def suspect_diff(spark: SparkSession, folder: str) -> DataFrame:
    state, truth = _state(spark, folder)
    return state.where("suspect").select("nid", "attr").subtract(truth.where("action = 'corrupt'").select("nid", "attr"))


def corrupt_levels(spark: SparkSession, folder: str) -> DataFrame:
    a, entity, _ = altered(spark, folder)
    rows = a.entity.join(entity.where("corrupt").select("eid"), "eid", "left_semi")
    parts = [rows.select(F.lit(k).alias("kind"), "eid", F.col("born").alias("before"), alter.wrong_value(F.col("born"), F.col("eid"), 101, carriers.SLOTS, k).cast("long").alias("after")) for k in ("uniform", "drop_digit", "swap_digits", "arbitrary")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


def clear_levels(spark: SparkSession, folder: str) -> DataFrame:
    u = read_table(spark, folder, "events").select(uhash(F.col("event_id"), alter.CLEAR_SALT).alias("u"))
    levels = F.explode(F.array(*[F.struct(F.lit(x).alias("level"), F.lit(x * PRIME).alias("most")) for x in (0.1, 0.2, THIRD, 0.5)])).alias("x")
    return u.select("u", levels).where("u < x.most").groupBy(F.col("x.level").alias("level")).agg(F.count("*").alias("n_cleared"))


def pseudo_loglik(spark: SparkSession, folder: str) -> DataFrame:
    a = carriers.activity(spark, folder)
    age, gen = _hists(a.entity, a)
    own = models.pseudo_loglik(a.entity, age, F.col("died") - F.col("born")).withColumn("edge_id", F.lit("age"))
    kin = models.pseudo_loglik(models.kin_differences(a.entity, a.kin, "born", "born"), gen, F.col("diff")).withColumn("edge_id", F.lit("gen"))
    return _r(own.unionByName(kin), loglik=4)


def order_cadence_hist(spark: SparkSession, folder: str) -> DataFrame:
    o = carriers.orders_cadence(spark, folder)
    return _r(models.learn_shift_via(o.entity, o.kin, ("P1", "P2"), "born", "born", o.template.edges[0].bounds), p=6)


def _blankets(spark: SparkSession, folder: str, corrupt: float = 0.0, cleared: float = THIRD):
    a, entity, truth = altered(spark, folder, corrupt, cleared)
    entity = keep(entity, "entity")
    family = keep(exact.families(entity, a.kin), "family")
    return a, entity, truth, family, keep(exact.markov_blankets(family), "blankets")


def _chosen(spark: SparkSession, folder: str, n: int | None = None, corrupt: float = 0.0, cleared: float = THIRD):
    """Factors of every qualifying blanket (or of the first ``n``), and the truth of their variables."""
    a, entity, truth, family, blankets = _blankets(spark, folder, corrupt, cleared)
    inner = (carriers.SLOTS // 4, 3 * carriers.SLOTS // 4)
    chosen = keep(exact.select_blankets(family, blankets, 5, inner, n), "chosen")
    factors = exact.blanket_factors(family, blankets.join(chosen, "blanket_id", "left_semi"))
    return a, entity, truth, factors


def exact_posteriors(spark: SparkSession, folder: str, kind: str = "shrunk") -> DataFrame:
    a, entity, _, factors = _chosen(spark, folder)
    out = exact.exact_posteriors(factors, learn_network(a.template, entity, a.kin, kind))
    return out.select("blanket_id", "vid", "lo", F.size("mass").alias("bins"), "mean", "sd", "cells", "status")


def compared(spark: SparkSession, folder: str, corrupt: float, cleared: float, kinds: tuple[str, ...], runs: dict[str, Rules]) -> DataFrame:
    """Error and spread of exact inference and of the rounds on the same cleared variables: those that every exact network solved."""
    a, entity, truth, factors = _chosen(spark, folder, None, corrupt, cleared)
    factors = keep(factors, "factors")
    solved = {k: keep(exact.exact_posteriors(factors, learn_network(a.template, entity, a.kin, k)), k) for k in kinds}
    found = {f"exact_{k}": exact.as_variables(rows) for k, rows in solved.items()}
    same = None
    for rows in found.values():
        ids = rows.select("nid", "attr")
        same = ids if same is None else same.join(ids, ["nid", "attr"])
    same = keep(same, "same")
    for name, rules in runs.items():
        found[name] = engine.run(a.template, entity, a.kin, rules=rules).variables
    lost = sum(rows.where("status <> 'ok'").select("blanket_id").distinct().count() for rows in solved.values())
    out = None
    for name, rows in found.items():
        e = measures.error(rows.join(same, ["nid", "attr"], "left_semi"), truth).withColumn("method", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out.withColumns({"cleared": F.lit(cleared), "corrupt": F.lit(corrupt), "unsolved_blankets": F.lit(lost)})


def method_comparison(spark: SparkSession, folder: str) -> DataFrame:
    """Mean absolute error and spread on the same cleared variables: rounds of messages, exact with shrunk tables, exact with raw ones."""
    return compared(spark, folder, 0.0, THIRD, ("shrunk", "raw"), {"rounds": Rules()})


def corrupt_comparison(spark: SparkSession, folder: str, levels: tuple[tuple[float, float], ...] = ((THIRD, CORRUPT),)) -> DataFrame:
    """Exact inference beside the rounds, with and without cleaning, where records are corrupt too."""
    out = None
    for cleared, corrupt in levels:
        e = compared(spark, folder, corrupt, cleared, ("shrunk",), {"rounds": Rules(), "rounds_no_cleaning": Rules(clean=False)})
        out = e if out is None else out.unionByName(e)
    return out


def suspects_after_5(spark: SparkSession, folder: str) -> DataFrame:
    a, entity, _ = altered(spark, folder)
    return engine.run(a.template, entity, a.kin, max_rounds=5, tol=0).variables.where("suspect").select("nid", "attr", "initial", "mean")


def _run(spark: SparkSession, folder: str, corrupt: float = CORRUPT, cleared: float = THIRD, rules: Rules = Rules(), **options):
    a, entity, truth = altered(spark, folder, corrupt, cleared)
    return engine.run(a.template, keep(entity, "entity"), a.kin, rules=rules, **options), truth


def convergence_history(spark: SparkSession, folder: str) -> DataFrame:
    return measures.history_rows(spark, _run(spark, folder)[0].history)


def detection_accuracy(spark: SparkSession, folder: str) -> DataFrame:
    return measures.detection(*(lambda x: (x[0].variables, x[1]))(_run(spark, folder)))


def cleaning_ablation(spark: SparkSession, folder: str) -> DataFrame:
    """Error with cleaning, and of a run that never doubts a known value."""
    out = None
    for name, rules in (("cleaning", Rules()), ("no_cleaning", Rules(clean=False))):
        result, truth = _run(spark, folder, rules=rules, max_rounds=6)
        e = measures.error(result.variables, truth).withColumn("run", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out


def pooling_variants(spark: SparkSession, folder: str) -> DataFrame:
    """Error of the sum vote, a weighted vote and the product of messages, on cleared data."""
    out = None
    for name, rules in (("sum", Rules()), ("weighted", Rules(weights=(1.0, 3.0))), ("product", Rules(pool="product"))):
        result, truth = _run(spark, folder, 0.0, rules=rules, max_rounds=5)
        e = measures.error(result.variables, truth).withColumn("pool", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out


def value_tables_vs_shift(spark: SparkSession, folder: str) -> DataFrame:
    """Error on cleared data when the end follows the begin by differences, and by a table of the known pairs; ancestors by differences in both."""
    a, entity, truth = altered(spark, folder, 0.0)
    entity = keep(entity, "entity")
    age, gen = a.template.edges
    table = Template(a.template.variables, (gen,), tables=(CpdEdge("age_table", age.src, age.dst, age.via, age.bounds),))
    out = None
    for name, template in (("shift", a.template), ("table", table)):
        e = measures.error(engine.run(template, entity, a.kin, max_rounds=6).variables, truth).withColumn("component", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out


def missing_policies(spark: SparkSession, folder: str) -> DataFrame:
    """Error of the linear rounds when a missing regressor picks a smaller regression, is waited for, or is given its average.

    Own attributes are not worked out without the target first: that alone fills nearly every gap. Whole readings are
    missing, so what waits for its own tuple is never filled.
    """
    grid = carriers.meters(spark, folder)
    out = None
    for policy in ("submodel", "wait", "mean"):
        result, _, truth = _sensor(spark, grid, policy=policy, feedback=False)
        e = measures.error(linear.long_values(result), truth).withColumn("policy", F.lit(policy))
        out = e if out is None else out.unionByName(e)
    return out


def level_sweep(spark: SparkSession, folder: str, levels=((0.1, 0.0), (THIRD, 0.0), (THIRD, 0.15), (0.5, 0.25))) -> DataFrame:
    """Error by level of missing and corrupt values."""
    out = None
    for cleared, corrupt in levels:
        result, truth = _run(spark, folder, corrupt, cleared, max_rounds=6)
        e = measures.error(result.variables, truth).withColumns({"cleared": F.lit(cleared), "corrupt": F.lit(corrupt)})
        out = e if out is None else out.unionByName(e)
    return out


def trusted_protocol(spark: SparkSession, folder: str) -> DataFrame:
    """Clean five rounds, trust what is known and unflagged, alter only there, and run again."""
    first, _ = _run(spark, folder, 0.05, 0.1, max_rounds=5, tol=0)
    a, noisy, _ = altered(spark, folder, 0.05, 0.1)
    trusted = keep(alter.trusted_subset(first.variables), "trusted")
    marked = noisy.drop("cleared", "corrupt").join(trusted.withColumn("ok", F.lit(True)), "eid", "left")
    gone = F.col("ok") & (uhash(F.col("eid"), 41) < THIRD * PRIME)
    again = marked.select("eid", F.coalesce(gone, F.lit(False)).alias("cleared"), F.when(~F.coalesce(gone, F.lit(False)), F.col("born")).alias("born"), F.when(~F.coalesce(gone, F.lit(False)), F.col("died")).alias("died"))
    again = keep(again, "entity")
    truth = alter.truth(noisy.select("eid", "born", "died").join(trusted, "eid", "left_semi"), again)
    return measures.error(engine.run(a.template, again, a.kin).variables, truth)


def _sensor(spark: SparkSession, grid: carriers.Grid, corrupt: float = 0.0, cleared: float = THIRD, rounds: int = 6, **rules):
    key, names = "nid", ("a1", "a2")
    grid = carriers.Grid(keep(grid.reading.select(key, *names), "reading"), keep(grid.links, "links"), grid.template)
    domain = grid.reading.agg(F.max("a1"), F.max("a2")).first()
    gone = alter.clear_values(grid.reading.select(key, *names), cleared, key, names)
    hit = (uhash(F.col(key), 23) < corrupt / (1 - cleared) * PRIME) & ~F.col("cleared")
    wrong = {a: F.when(hit & F.col(a).isNotNull(), uhash(F.col(key), s) / PRIME * top).otherwise(F.col(a)) for a, s, top in zip(names, (101, 103), domain, strict=True)}
    entity = keep(gone.withColumn("corrupt", hit).withColumns(wrong), "readings")
    truth = alter.truth(grid.reading.select(key, *names), entity, key, names)
    result = linear.run_linear(grid.template, entity, grid.links, max_rounds=rounds, **rules)
    imputed = linear.impute_mean(entity.select(key, *names), names)
    base = imputed.select(key, F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("mean")) for a in names])).alias("x")).select(key, "x.*").withColumn("sd", F.lit(0.0))
    return result, base, truth


def linear_mae(spark: SparkSession, folder: str) -> DataFrame:
    out = None
    for name, make in (("meters", carriers.meters), ("prices", carriers.price_strip), ("documents", carriers.document_measures)):
        result, base, truth = _sensor(spark, make(spark, folder))
        mine = measures.error(linear.long_values(result), truth).select("attr", "mae", "n")
        other = measures.error(base, truth).select("attr", F.col("mae").alias("baseline_mae"))
        e = mine.join(other, "attr").withColumn("carrier", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out


def sensor_levels(spark: SparkSession, folder: str) -> DataFrame:
    """Error of the meters by level of missing and corrupt values, beside the mean imputer's."""
    grid, out = carriers.meters(spark, folder), None
    for cleared, corrupt in SENSOR_LEVELS:
        result, base, truth = _sensor(spark, grid, corrupt, cleared)
        e = measures.error(linear.long_values(result), truth).select("attr", "mae", "sd", "n").join(measures.error(base, truth).select("attr", F.col("mae").alias("baseline_mae")), "attr").withColumns({"cleared": F.lit(cleared), "corrupt": F.lit(corrupt)})
        out = e if out is None else out.unionByName(e)
    return out


def linear_coefficients(spark: SparkSession, folder: str) -> DataFrame:
    g = carriers.meters(spark, folder)
    fitted = models_of(g)
    rows = [(t, term, float(c), m[terms].sd, m[terms].r2) for t, m in fitted.items() for terms in [max(m, key=len)] for term, c in zip(("one", *terms), m[terms].coefficients, strict=True)]
    return _r(spark.createDataFrame(rows, "target string, term string, coef double, sd double, r2 double"), coef=4, sd=4, r2=6)


def models_of(grid: carriers.Grid) -> dict:
    return linear.learn_linear(grid.template, keep(grid.reading, "reading"), grid.links)


def linear_moments(spark: SparkSession, folder: str) -> DataFrame:
    g = carriers.meters(spark, folder)
    m = g.template.linear[0]
    s = models.linear_moments(models.training_rows(g.reading, g.links, m), models.features(m))
    return s.select(F.col("one__one").alias("n"), F.round("one__y", 2).alias("sum_y"), F.round("y__y", 2).alias("sum_yy"), F.round("own_a2__y", 2).alias("sum_own_y"), F.round("nbr_a1__y", 2).alias("sum_nbr1_y"), F.round("nbr_a2__y", 2).alias("sum_nbr2_y"))


def linear_predictions(spark: SparkSession, folder: str) -> DataFrame:
    result, _, _ = _sensor(spark, carriers.meters(spark, folder), rounds=1)
    return _r(linear.long_values(result).select("nid", "attr", "mean", "sd", "suspect"), mean=3, sd=4)


def mean_imputer(spark: SparkSession, folder: str) -> DataFrame:
    reading = carriers.meter_readings(spark, folder)
    x = reading.select((uhash(F.col("nid"), 11) < THIRD * PRIME).alias("gone"), F.explode(F.array(F.struct(F.lit("a1").alias("attr"), F.col("a1").alias("v")), F.struct(F.lit("a2").alias("attr"), F.col("a2").alias("v")))).alias("x")).select("gone", "x.*")
    m = x.where("not gone").groupBy("attr").agg(F.avg("v").alias("mean"))
    return _r(x.where("gone").join(F.broadcast(m), "attr").groupBy("attr").agg(F.first("mean").alias("mean"), F.avg(F.abs(F.col("v") - F.col("mean"))).alias("mae")), mean=4, mae=4)


def neighbor_average(spark: SparkSession, folder: str) -> DataFrame:
    g = carriers.meters(spark, folder)
    return _r(models.neighbor_average(g.reading, g.links, ("a1", "a2")), nbr_a1=6, nbr_a2=6)


def price_strip_error(spark: SparkSession, folder: str) -> DataFrame:
    """Mean distance of a part from its neighbours' average, and from the average of all, in whole cents divided once."""
    g = carriers.price_strip(spark, folder)
    cents = g.reading.select("nid", *[F.round(F.col(a) * 100).cast("long").alias(a) for a in ("a1", "a2")])
    around = g.links.join(cents.withColumnRenamed("nid", "src_nid"), "src_nid").groupBy(F.col("dst_nid").alias("nid")).agg(F.sum("a1").alias("s1"), F.sum("a2").alias("s2"), F.count("*").alias("k"))
    whole = cents.agg(F.sum("a1").alias("t1"), F.sum("a2").alias("t2"), F.count("*").alias("n"))
    rows = cents.join(around, "nid").crossJoin(F.broadcast(whole))  # one row on the right
    # distances times k and 60 (the least common multiple of 1 to 6), and times n, are whole numbers
    each = F.explode(F.array(*[F.struct(F.lit(f"a{i}").alias("attr"), (F.abs(F.col(f"a{i}") * F.col("k") - F.col(f"s{i}")) * (60 / F.col("k"))).cast("long").alias("e"), F.abs(F.col(f"a{i}") * F.col("n") - F.col(f"t{i}")).cast("decimal(38,0)").alias("b"), "n") for i in (1, 2)])).alias("x")
    sums = rows.select(each).select("x.*").groupBy("attr").agg(F.sum("e").alias("e"), F.sum("b").alias("b"), F.count("*").alias("m"), F.first("n").alias("n"))
    share = lambda top, bottom: F.floor((top * 2 + bottom) / (bottom * 2)).cast("long") / F.lit(100.0)
    return sums.select("attr", share(F.col("e").cast("decimal(38,0)"), (F.col("m") * 60).cast("decimal(20,0)")).alias("mae"), share(F.col("b"), (F.col("m") * F.col("n")).cast("decimal(20,0)")).alias("baseline_mae"))


def _regressed(rows: DataFrame, pairs: dict[str, tuple[str, str]], slope: bool = True) -> DataFrame:
    out = None
    for name, (y, x) in pairs.items():
        e = rows.agg(*([F.round(F.regr_slope(y, x), 5).alias("slope")] if slope else []), F.round(F.regr_r2(y, x), 5).alias("r2")).withColumn("attr", F.lit(name))
        out = e if out is None else out.unionByName(e)
    return out


def doc_linear(spark: SparkSession, folder: str) -> DataFrame:
    rows = carriers.document_measures(spark, folder).reading
    return _regressed(rows, {"a1": ("a1", "a2"), "a2": ("a2", "a1")})


def negative_control(spark: SparkSession, folder: str) -> DataFrame:
    e = read_table(spark, folder, "events").select(F.col("value").alias("v"), F.from_json("props", "k double")["k"].alias("k"), F.hour("ts").cast("double").alias("h"), F.col("user_id").cast("double").alias("u"))
    return _regressed(e, {"props_k": ("v", "k"), "hour": ("v", "h"), "user": ("v", "u")}, slope=False)


def reply_length(spark: SparkSession, folder: str) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    rows = read_table(spark, folder, "conversations").select(F.length("text").cast("double").alias("y"), F.length(F.lag("text").over(w)).cast("double").alias("x")).where("x is not null and y is not null")
    return rows.agg(F.count("*").alias("n"), F.round(F.regr_slope("y", "x"), 5).alias("slope"), F.round(F.regr_intercept("y", "x"), 3).alias("intercept"), F.round(F.regr_r2("y", "x"), 5).alias("r2"))


def preclean_dedup(spark: SparkSession, folder: str) -> DataFrame:
    rows = read_table(spark, folder, "lineitem").withColumn("_q", F.col("l_quantity"))
    out = alter.preclean(rows, {"l_quantity": (1, 40)}, ("l_orderkey", "l_linenumber"), ("l_shipdate", "l_partkey", "l_suppkey", "l_extendedprice", "_q", "l_discount", "l_tax"))
    return out.select("l_orderkey", "l_linenumber", "l_quantity", "l_shipdate")


def sensor_preclean(spark: SparkSession, folder: str) -> DataFrame:
    """Impossible values planted in the meters, and what is left of them after cleaning."""
    planted = alter.plant_impossible(carriers.meter_readings(spark, folder))
    done = alter.preclean(planted, {"a1": (0, 1e5), "a2": (0, 1e7)}, ("epoch", "sensor"), ("nid",))
    return done.groupBy("planted").agg(F.count("*").alias("n"), F.count_if(F.col("a1").isNull() | F.col("a2").isNull()).alias("nulled"))


def session_gaps(spark: SparkSession, folder: str) -> DataFrame:
    return monitor.sessions(read_table(spark, folder, "events")).groupBy("user_id").agg(F.count("*").alias("n_sessions"))


def meter_windows(spark: SparkSession, folder: str) -> DataFrame:
    out = monitor.meter_windows(read_table(spark, folder, "events"))
    return _r(out.withColumn("start", F.col("start").cast("timestamp_ntz")), total=4)


def population_stats(spark: SparkSession, folder: str) -> DataFrame:
    entity, _ = simulate_population(read_table(spark, folder, "customer"), read_table(spark, folder, "nation"))
    return entity.groupBy((F.floor(F.col("born") / 100) * 100).alias("century")).agg(F.count("*").alias("n"), F.avg(F.col("died") - F.col("born")).alias("mean_end_age"))


def population_error(spark: SparkSession, folder: str) -> DataFrame:
    """The simulated population with a third cleared: error of the rounds, in years."""
    from relmend.plans.template import lineage

    entity, kin = simulate_population(read_table(spark, folder, "customer"), read_table(spark, folder, "nation"), Population())
    gone = keep(alter.clear_values(entity, THIRD), "entity")
    result = engine.run(lineage((0, 94), (18, 50)), gone, kin, max_rounds=6)
    return measures.error(result.variables, alter.truth(entity, gone))


def round2_state(spark: SparkSession, folder: str) -> DataFrame:
    """The known values after two rounds over corrupt data: what is flagged, and what the second round restores."""
    rows = _run(spark, folder, max_rounds=2, tol=0)[0].variables.where("initial is not null")
    return rows.select("nid", "attr", "initial", "suspect", "round")


def flagship(spark: SparkSession, folder: str) -> DataFrame:
    """A third cleared, 15% corrupt: filled, flagged and repaired lives."""
    return engine.repaired(_run(spark, folder)[0])


def role_models(spark: SparkSession, folder: str) -> DataFrame:
    """Detection with one ancestor model for each role."""
    a, entity, truth = altered(spark, folder)
    return measures.detection(engine.run(models.per_role(a.template), keep(entity, "entity"), a.kin, max_rounds=6).variables, truth)


def link_suggestions(spark: SparkSession, folder: str) -> DataFrame:
    a = carriers.activity(spark, folder)
    return _r(models.suggest_edges(a.entity, ("eid", "born", "died")), corr=6, entropy=6)


QUERIES: dict[str, Query] = {
    "missing_profile": _clean(lambda a: measures.profile_missing(a.entity)),
    "end_age_hist": _clean(lambda a: _r(_hists(a.entity, a)[0], p=6)),
    "parent_age_hist": _clean(lambda a: _r(_hists(a.entity, a)[1], p=6)),
    "parent_age_by_role": _clean(lambda a: _r(models.learn_shift_via(a.entity, a.kin, ("P1", "P2"), "born", "born", a.template.edges[1].bounds, pool_roles=False), p=6)),
    "bounded_hist_lineitem": bounded_hist_lineitem,
    "hist_moments": hist_moments,
    "hist_vs_normal": hist_vs_normal,
    "node_table": _clean(lambda a: build_variables(a.entity, "eid", ("born", "died"))),
    "explicit_links": _clean(lambda a: links_from_roles(a.kin, ("P1", "P2"))),
    "locality_links": lambda spark, folder: carriers.meters(spark, folder).links,
    "packed_keys": lambda spark, folder: carriers.meter_readings(spark, folder).select("nid", "sensor", "epoch"),
    "link_check": _clean(lambda a: check_links(a.entity, a.kin)),
    "raw_cpd": _clean(lambda a: _r(models.learn_cpd(a.entity, "died", ("born",)), p=6)),
    "prior_cpd": _clean(lambda a: _r(models.learn_cpd(a.entity, "born", ()), p=6)),
    "shrunk_cpd": _clean(lambda a: _r(models.cpd_shrunk(a.entity, "died", "born"), p=6)),
    "cpd_size": cpd_size,
    "emit_shift_end": lambda s, f: _emitted(_messages(s, f)[3].where("attr = 'died'")),
    "emit_mirror_start": lambda s, f: _emitted(_messages(s, f)[3].where("attr = 'born' and edge = 'age'")),
    "emit_convolve_child": emit_convolve_child,
    "vote_start": vote_start,
    "weighted_vote": weighted_vote,
    "elected_region": lambda s, f: first_round.heard_variables(_expected(s, f)[0]).select("nid", "attr", F.col("region_lo").alias("lo"), F.col("region_hi").alias("hi"), F.round("region_mass", 6).alias("mass")),
    "interval_trim": lambda s, f: _r(first_round.heard_variables(_expected(s, f)[0]).select("nid", "attr", "lo", "hi", "mean", "sd"), mean=6, sd=4),
    "outlier_round1": lambda s, f: _state(s, f)[0].where("initial is not null").select("nid", "attr", "initial", "lo", "hi", "suspect"),
    "js_between_models": js_between_models,
    "round1_state": lambda s, f: _r(_state(s, f)[0].drop("sd"), mean=6),
    "repaired_wide": repaired_wide,
    "neighbor_average": neighbor_average,
    "linear_moments": linear_moments,
    "mean_imputer": mean_imputer,
    "mae_report": _after_one(lambda h, t: _r(measures.error(h, t, rolled=True), mae=4, sd=4)),
    "detection_confusion": _after_one(lambda h, t: _r(measures.detection(h, t).select("tp", "fp", "fn", "tn", "accuracy", "flag_none"), accuracy=6, flag_none=6)),
    "coverage": _after_one(measures.coverage),
    "flagged_share": _after_one(lambda h, _: _r(measures.flagged_share(h), share=6)),
    "preclean_dedup": preclean_dedup,
    "rule_violations": lambda s, f: alter.rule_violations(altered(s, f)[1], {"begin_before_end": "born <= died", "begin_in_range": "born between 0 and 4319"}),
    "clear_levels": clear_levels,
    "corrupt_levels": corrupt_levels,
    "trusted_subset": _after_one(lambda h, _: alter.trusted_subset(h)),
    "pseudo_loglik": pseudo_loglik,
    "order_cadence_hist": order_cadence_hist,
    "price_strip_error": price_strip_error,
    "doc_linear": doc_linear,
    "negative_control": negative_control,
    "label_cpd": lambda s, f: _r(models.learn_cpd(read_table(s, f, "labels"), "toxic", ("quality",)), p=6),
    "reply_length": reply_length,
    "session_gaps": session_gaps,
    "meter_windows": meter_windows,
    "top_suspects": top_suspects,
    "suspect_diff": suspect_diff,
    "value_pivot": _clean(lambda a: a.kin.groupingSets([["role"], []], "role").agg(F.count("*").alias("links"), F.countDistinct("kin_eid").alias("ancestors"))),
    "blanket_components": lambda s, f: _blankets(s, f)[4],
    "blanket_sizes": lambda s, f: exact.blanket_sizes(_blankets(s, f)[4]),
    "flagship_repair": flagship,
    "suspects_after_5": suspects_after_5,
    "convergence_history": convergence_history,
    "detection_accuracy": detection_accuracy,
    "role_models": role_models,
    "cleaning_ablation": cleaning_ablation,
    "pooling_variants": pooling_variants,
    "level_sweep": level_sweep,
    "value_tables_vs_shift": value_tables_vs_shift,
    "missing_policies": missing_policies,
    "trusted_protocol": trusted_protocol,
    "exact_posteriors": exact_posteriors,
    "exact_raw_posteriors": partial(exact_posteriors, kind="raw"),
    "method_comparison": method_comparison,
    "corrupt_comparison": corrupt_comparison,
    "round2_state": round2_state,
    "linear_coefficients": linear_coefficients,
    "linear_predictions": linear_predictions,
    "linear_mae": linear_mae,
    "sensor_levels": sensor_levels,
    "sensor_preclean": sensor_preclean,
    "population_stats": population_stats,
    "population_error": population_error,
    "link_suggestions": link_suggestions,
}
