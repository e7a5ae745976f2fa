import numpy as np
import pytest
from pyspark.sql import functions as F

from relmend.baseline import exact
from relmend.baseline.tables import BayesNet, learn_network
from relmend.functions.keys import PRIME, map_key, pack_key, uhash, uhash_int, unpack_key
from relmend.operators import alter, linear, measures, models
from relmend.operators.components import components
from relmend.operators.models import Histogram, fit_linear
from relmend.plans.graph import check_links, links_by_locality
from relmend.plans.template import LinearModel, Template, grid, lineage


def random_factors(rnd, scopes, size=4):
    return [(s, rnd.random([size] * len(s)) + 0.05) for s in scopes]


def test_junction_tree_matches_enumeration_and_elimination():
    rnd = np.random.default_rng(4)
    for scopes in ([(0, 1), (1, 2), (2, 3), (0, 3), (4,)], [(0, 1, 2), (2, 3), (3, 4, 5), (5, 0)], [(0,), (0, 1)]):
        factors = random_factors(rnd, scopes)
        found, cells, status = exact.junction_tree(factors)
        want = exact.enumerate_all(factors)
        assert status == "ok" and cells >= 4
        for v in want:
            assert np.allclose(found[v], want[v]) and np.allclose(exact.eliminate(factors, v), want[v])
    tree = random_factors(rnd, [(0, 1), (1, 2), (1, 3), (3, 4), (0,)])
    want = exact.enumerate_all(tree)
    assert all(np.allclose(p, want[v]) for v, p in exact.polytree(tree).items())
    with pytest.raises(ValueError):
        exact.polytree(random_factors(rnd, [(0, 1), (1, 2), (0, 2)]))
    assert exact.junction_tree(tree, cells=3)[2] == "too_large"
    assert exact.junction_tree([((0,), np.zeros(3))])[2] == "zero_evidence"


NET = BayesNet(Histogram(0, np.full(95, 1 / 95)), Histogram(18, np.full(33, 1 / 33)), floor=0.0)


def _family(spark, lives, kin):
    return exact.families(spark.createDataFrame(lives, "eid long, born long, died long"), spark.createDataFrame(kin, "eid long, kin_eid long, role string"))


def test_exact_posterior_of_a_gap(spark):
    family = _family(spark, [(1, 1800, None), (2, None, None), (3, 1860, None)], [(2, 1, "P1"), (3, 2, "P1")])
    blankets = exact.markov_blankets(family)
    assert {(r.vid, r.blanket_id) for r in blankets.collect()} == {(3, 3), (4, 4), (5, 4), (7, 7)}
    for method in ("junction", "eliminate", "enumerate", "polytree"):
        got = {r.vid: r for r in exact.exact_posteriors(exact.blanket_factors(family, blankets), NET, (1500, 2000), method).collect()}
        assert got[4].mean == pytest.approx(1826) and (got[4].lo, len(got[4].mass)) == (1818, 25 + 0 - 0) or got[4].mean == pytest.approx(sum(range(1818, 1843)) / 25)
        assert got[5].mean == pytest.approx(got[4].mean + 47)
    assert {r["size"]: r.n_blankets for r in exact.blanket_sizes(blankets).collect()} == {1: 2, 2: 1}


def test_coparents_of_an_observed_child_share_a_blanket(spark):
    family = _family(spark, [(1, None, 1), (2, None, 2), (3, 1860, 1900)], [(3, 1, "P1"), (3, 2, "P2")])
    assert len({r.blanket_id for r in exact.markov_blankets(family).where("vid in (2, 4)").collect()}) == 1
    none = _family(spark, [(1, 5, 6)], [(9, 8, "P1")])
    assert exact.markov_blankets(none).count() == 0


def test_cyclic_templates_are_refused(spark):
    with pytest.raises(ValueError):
        learn_network(grid(), None, None)


def test_components(spark):
    rnd = np.random.default_rng(8)
    pairs = [(int(a), int(b)) for a, b in rnd.integers(0, 120, (90, 2))] + [(k, k + 1) for k in range(500, 560)] + [(900, 900)]
    low = {v: v for p in pairs for v in p}
    for _ in low:
        for a, b in pairs:
            low[a] = low[b] = min(low[a], low[b])
    for one_task in (0, 1000):
        got = {r.node: r.component for r in components(spark.createDataFrame(pairs, "src long, dst long"), one_task=one_task).collect()}
        assert got == low
    assert components(spark.createDataFrame([], "src long, dst long")).count() == 0


def test_least_squares_match_numpy(spark):
    rnd = np.random.default_rng(5)
    x = rnd.normal(size=(200, 3)) * [1, 50, 1000] + [0, 3, 9]
    y = 2 + x @ [1.5, -0.2, 0.01] + rnd.normal(size=200) * 0.1
    frame = spark.createDataFrame([(*map(float, r), float(v)) for r, v in zip(x, y, strict=True)] + [(None, 1.0, 1.0, 1.0)], "p double, q double, r double, y double")
    fitted = fit_linear(frame, "y", ("p", "q", "r"))
    want = np.linalg.lstsq(np.column_stack([np.ones(200), x]), y, rcond=None)[0]
    assert np.allclose(fitted["p", "q", "r"].coefficients, want, rtol=1e-6) and len(fitted) == 8 and fitted["p", "q", "r"].n == 200
    assert fitted["p", "q", "r"].sd == pytest.approx(0.1, rel=0.2) and fitted[()].coefficients[0] == pytest.approx(y.mean())


def test_an_exact_plane_is_recovered(spark):
    n = 12
    a2 = [float((k * 7) % 5) for k in range(n)]
    matrix = np.eye(n)
    links = [(s, d) for d in range(n) for s in (d - 1, d + 1) if 0 <= s < n]
    for d in range(n):
        near = [s for s, e in links if e == d]
        for s in near:
            matrix[d, s] -= 0.5 / len(near)
    a1 = np.linalg.solve(matrix, 1 + 2 * np.array(a2))
    values = spark.createDataFrame([(k, float(a1[k]), a2[k]) for k in range(n)], "nid long, a1 double, a2 double")
    fitted = fit_linear(models.training_rows(values, spark.createDataFrame(links, "src_nid long, dst_nid long"), LinearModel("a1", ("a2",), ("a1", "a2"))), "a1", ("own_a2", "nbr_a1", "nbr_a2"))
    assert np.allclose(fitted["own_a2", "nbr_a1", "nbr_a2"].coefficients, [1, 2, 0.5, 0], atol=1e-6) and fitted["own_a2", "nbr_a1", "nbr_a2"].sd < 1e-6


def test_linear_rounds_fill_and_flag(spark):
    cells = [(i * 100 + j, float(10 + i + j), float(5 + 2 * (10 + i + j)) + ((i * 31 + j * 17) % 7) * 1.0) for i in range(12) for j in range(12)]
    wrong = {505: 45.0}
    frame = spark.createDataFrame([(k, None if k == 303 else wrong.get(k, a), None if k in (303, 304) else b) for k, a, b in cells] + [(9999, None, None)], "nid long, a1 double, a2 double")
    near = [(a, b) for a, *_ in cells for b, *_ in cells if a != b and abs(a // 100 - b // 100) + abs(a % 100 - b % 100) == 1]
    good = spark.createDataFrame(cells, "nid long, a1 double, a2 double")
    links = spark.createDataFrame(near, "src_nid long, dst_nid long")
    result = linear.run_linear(grid(), frame, links, models=linear.learn_linear(grid(), good, links), max_rounds=8, tol=0)
    got = {(r.nid, r.attr): r for r in linear.long_values(result).collect()}
    assert got[303, "a1"].mean == pytest.approx(16, abs=3) and got[304, "a2"].mean == pytest.approx(42, abs=5)
    assert got[505, "a1"].suspect and got[505, "a1"].mean == pytest.approx(20, abs=3)
    assert got[9999, "a1"].mean is None and got[9999, "a2"].mean is None
    assert {r.nid for r in linear.impute_mean(frame, ("a1", "a2")).where("a1 is null").collect()} == set()


def test_gaussian_divergence_in_columns_matches_arrays(spark):
    from relmend.functions import pdf

    pairs = [(0.0, 1.0, 0.5, 1.0), (3.0, 2.0, 3.0, 2.0), (0.0, 1.0, 50.0, 2.0)]
    frame = spark.createDataFrame(pairs, "a double, b double, c double, d double")
    got = [r[0] for r in frame.select(linear.gaussian_js(F.col("a"), F.col("b"), F.col("c"), F.col("d"))).collect()]
    assert np.allclose(got, [pdf.gauss_js(p[:2], p[2:]) for p in pairs], atol=1e-9)


def test_keys(spark):
    row = spark.range(1).select(F.lit(12345678901).alias("k"), F.lit(5).alias("a"), F.lit(77).alias("b"))
    got = row.select(uhash(F.col("k"), 11), pack_key(["a", "b"], [8, 40]), *unpack_key(pack_key(["a", "b"], [8, 40]), [8, 40])).first()
    assert tuple(got) == (uhash_int(12345678901, 11), (5 << 40) | 77, 5, 77) and 0 <= got[0] < PRIME
    with pytest.raises(ValueError):
        pack_key(["a"], [70])
    assert [r.nid for r in map_key(spark.createDataFrame([("x",), ("y",), ("x",)], "k string"), ["k"]).orderBy("k").collect()] == [0, 1]


def test_locality_equals_the_plain_band(spark):
    rows = [(e * 100 + s, e, s) for e in range(8) for s in range(4)]
    reading = spark.createDataFrame(rows, "nid long, epoch long, sensor long")
    nearby = spark.createDataFrame([(a, b, float(abs(a - b))) for a in range(4) for b in range(4)], "s1 long, s2 long, distance double")
    for window in (0, 1, 3):
        got = {(r.src_nid, r.dst_nid) for r in links_by_locality(reading, nearby, 1.0, window).collect()}
        assert got == {(a, b) for a, ea, sa in rows for b, eb, sb in rows if a != b and abs(ea - eb) <= window and abs(sa - sb) <= 1}


def test_alterations(spark):
    df = spark.range(3000).select(F.col("id").alias("eid"), (F.col("id") % 900 + 100).alias("born"), F.when(F.col("id") % 10 > 0, F.col("id") % 900 + 150).alias("died"))
    out = alter.corrupt_values(alter.clear_values(df, 1 / 3), 0.15, 1 / 3, 4320)
    c = out.agg(F.avg(F.col("cleared").cast("int")), F.avg(F.col("corrupt").cast("int")), F.count_if(F.col("cleared") & F.col("born").isNotNull()), F.count_if(F.col("cleared") & F.col("corrupt"))).first()
    assert abs(c[0] - 1 / 3) < 0.04 and abs(c[1] - 0.15) < 0.03 and c[2] == c[3] == 0
    assert out.where("eid % 10 = 0 and died is not null").count() == 0
    one = spark.createDataFrame([(1, 1914)], "eid long, v long")
    kinds = {k: one.select(alter.wrong_value(F.col("v"), F.col("eid"), 1, 3000, k)).first()[0] for k in ("uniform", "drop_digit", "swap_digits", "arbitrary")}
    assert kinds["drop_digit"] == 914 and kinds["swap_digits"] == 9114 and 0 <= kinds["uniform"] < 3000 and -3000 <= kinds["arbitrary"] < 6000
    t = alter.truth(df, out)
    assert t.count() == 3000 + 2700 and {r.action for r in t.select("action").distinct().collect()} == {"cleared", "corrupt", "kept"}


def test_detection_counts(spark):
    truth = spark.createDataFrame([(1, "a", 5.0, "corrupt"), (2, "a", 5.0, "kept"), (3, "a", 5.0, "kept"), (4, "a", 5.0, "cleared")], "nid long, attr string, actual double, action string")
    state = spark.createDataFrame([(1, "a", 9, 5.0, 1.0, True), (2, "a", 5, 5.0, 0.0, False), (3, "a", 5, 6.0, 1.0, True), (4, "a", None, 7.0, 2.0, False)], "nid long, attr string, initial long, mean double, sd double, suspect boolean")
    d = measures.detection(state, truth).first()
    assert (d.tp, d.fp, d.fn, d.tn) == (1, 1, 0, 1) and d.flag_none == pytest.approx(2 / 3)
    assert measures.detection(measures.flag_none(state), truth).first().tp == 0
    e = measures.error(state, truth).first()
    assert (e.mae, e.sd, e.n) == (2.0, 2.0, 1)
    assert measures.crossover([(0.1, 1.0), (0.5, 4.0)], [(0.1, 3.0), (0.5, 3.5)]) == 0.5


def test_links_are_checked(spark):
    entity = spark.createDataFrame([(1,), (2,)], "eid long")
    kin = spark.createDataFrame([(1, 2, "P1"), (1, 2, "P1"), (2, 2, "P2"), (2, 7, "P1")], "eid long, kin_eid long, role string")
    assert tuple(check_links(entity, kin).first()) == (1, 1, 1)


def test_models_are_kept(spark, tmp_path):
    t = lineage()
    models.save_models(spark, t, [Histogram(0, np.array([0.5, 0.5])), Histogram(3, np.array([1.0]))], str(tmp_path / "m"))
    back = models.load_models(spark, t, str(tmp_path / "m"))
    assert back[0].lo == 0 and back[1].lo == 3 and np.allclose(back[0].mass, 0.5)
    assert models.per_role(t).edges[1].id == "gen:P1" and len(models.per_role(t).edges) == 3
    assert Template(("a",)).edges == ()
