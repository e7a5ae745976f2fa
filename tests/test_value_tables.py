import random
from collections import Counter

import numpy as np
import pytest

from relmend.functions import pdf, sqlapi
from relmend.operators import engine, linear, models, rounds
from relmend.operators.models import Histogram, Linear, ValueTable
from relmend.operators.rounds import Heard, Node, Rules
from relmend.plans.template import CpdEdge, ShiftEdge, Template

ENTITY, KIN = "eid long, born long, died long", "eid long, kin_eid long, role string"
TABLE = Template(("born", "died"), tables=(CpdEdge("age", "born", "died"),))


def test_table_messages_match_shares_of_the_known_pairs():
    rnd = random.Random(2)
    pairs = Counter((a := rnd.randrange(5), a + rnd.randrange(1, 4)) for _ in range(60))
    table = ValueTable.of([(a, b, n) for (a, b), n in pairs.items()])
    for v in range(5):
        lo, mass = table.apply(pdf.point(v), 1)
        total = sum(n for (a, _), n in pairs.items() if a == v)
        assert {lo + i: m for i, m in enumerate(mass) if m} == pytest.approx({b: n / total for (a, b), n in pairs.items() if a == v})
    lo, mass = table.apply((3, np.array([0.25, 0.75])), -1)
    want = Counter()
    for b, w in ((3, 0.25), (4, 0.75)):
        total = sum(n for (_, e), n in pairs.items() if e == b)
        for (a, e), n in pairs.items():
            want[a] += w * n / total * (e == b)
    assert {lo + i: m for i, m in enumerate(mass) if m} == pytest.approx({a: p for a, p in want.items() if p})
    assert table.apply(pdf.point(99), 1) is None and ValueTable.of([]).apply(pdf.point(1), 1) is None


def test_messages_that_say_nothing_leave_the_inbox():
    table, shift = ValueTable.of([(1, 5, 2)]), Histogram(3, np.array([0.5, 0.5]))
    inbox = [Heard(7, 0, 1, pdf.point(2)), Heard(8, 1, 1, pdf.point(2))]
    node = Node(None, False, None)
    changed, parts, _ = rounds.take_in(node, inbox, [table, shift], Rules())
    assert changed and [m.src for m in inbox] == [8] and len(parts) == 1
    alone = [Heard(7, 0, 1, pdf.point(2))]
    assert rounds.take_in(Node(None, False, None), alone, [table], Rules()) == (False, [], None)


def test_the_engine_fills_from_a_table_and_a_shift_in_one_run(spark, tmp_path):
    lives = [(1, 10, 50), (2, 10, 50), (3, 10, 51), (4, 10, None), (5, 77, None), (6, None, None)]
    entity, kin = spark.createDataFrame(lives, ENTITY), spark.createDataFrame([(6, 1, "P1"), (2, 1, "P1")], KIN)
    both = Template(("born", "died"), (ShiftEdge("gen", "born", "born", ("P1",)),), tables=(CpdEdge("age", "born", "died"),))
    found = models.learn(both, entity, kin)
    assert [type(m) for m in found] == [Histogram, ValueTable] and found[0].lo == 0
    got = {(r.nid, r.attr): r for r in engine.run(both, entity, kin, tol=0).variables.collect()}
    assert got[4, "died"].mean == pytest.approx((2 * 50 + 51) / 3) and got[6, "born"].mean == 10 and got[6, "died"].mean == pytest.approx(151 / 3)
    assert got[5, "died"].kind == 0  # no known pair begins at 77
    models.save_models(spark, both, found, str(tmp_path / "m"))
    back = models.load_models(spark, both, str(tmp_path / "m"))
    assert back[0].lo == 0 and back[1].apply(pdf.point(10), 1)[1] == pytest.approx(found[1].apply(pdf.point(10), 1)[1])
    sqlapi.publish(engine.run(both, entity, kin, models=back, tol=0).variables, models=models.model_rows(spark, both, back))
    assert spark.sql("select count(*) from models where edge_id = 'age' and sign = 1").first()[0] == 1


def test_table_edges_over_links_keep_their_range_and_their_bound(spark):
    entity = spark.createDataFrame([(1, 10, None), (2, 30, None), (3, 90, None), (4, None, None)], ENTITY)
    kin = spark.createDataFrame([(2, 1, "P1"), (3, 1, "P1"), (3, 4, "P1")], KIN)
    edge = CpdEdge("gen", "born", "born", ("P1",), (15, 45))
    table = models.learn_table(entity, kin, edge)
    assert list(table.down) == [10] and table.down[10][0].tolist() == [30]
    with pytest.raises(ValueError):
        models.learn_table(entity, kin, CpdEdge("gen", "born", "born", ("P1",)), most=1)
    assert models.learn_table(entity.limit(0), kin, edge) == ValueTable({}, {})


def test_missing_regressors_take_their_average():
    full = Linear("y", ("own_b", "nbr_y"), (1.0, 2.0, 3.0), 0.5, 9, 0.9, (10.0, 100.0))
    one = Linear("y", ("own_b",), (4.0, 5.0), 0.7, 9, 0.5, (10.0,))
    known = {full.terms: full, one.terms: one}
    assert linear.chosen_models(known, full.terms, "mean") == [None, full, full, full]
    assert linear.weighted(full, full.terms, 0b11) == [1.0, 2.0, 3.0]
    assert linear.weighted(full, full.terms, 0b01) == [301.0, 2.0, 0.0] and linear.weighted(full, full.terms, 0b10) == [21.0, 0.0, 3.0]
    assert linear.chosen_models(known, full.terms, "submodel")[1] is one and linear.weighted(one, full.terms, 0b01) == [4.0, 5.0, 0.0]


def test_averages_come_from_the_moments(spark):
    rows = spark.createDataFrame([(float(x), float(x % 3), 2.0 * x + x % 3) for x in range(12)], "own_b double, nbr_y double, y double")
    fits = models.fit_linear(rows, "y", ("own_b", "nbr_y"))
    assert fits["own_b", "nbr_y"].means == pytest.approx((5.5, 1.0)) and fits["nbr_y",].means == pytest.approx((1.0,))
