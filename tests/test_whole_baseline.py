import pytest

from relmend import queries
from relmend.baseline import exact

FAMILY = "eid long, born long, died long, P1 long, P2 long, P1_born long, P1_there boolean, P2_born long, P2_there boolean"


def test_every_qualifying_blanket_is_chosen(spark, monkeypatch):
    rows, blankets = [], []
    for b in range(120):
        for k in range(3):
            rows.append((3 * b + k, None, None, 3 * b + k - 1 if k else None, None, None, True if k else None, None, None))
            blankets += [(2 * (3 * b + k) + end, b) for end in (0, 1)]
    family, found = spark.createDataFrame(rows, FAMILY), spark.createDataFrame(blankets, "vid long, blanket_id long")
    monkeypatch.setattr(queries, "_blankets", lambda *_: (None, None, None, family, found))
    assert queries._chosen(spark, "")[3].select("blanket_id").distinct().count() == 120
    assert exact.select_blankets(family, found, n=7).count() == 7


def test_population_error_simulates_the_whole_period(monkeypatch):
    seen = []

    def simulate(customer, nation, params=queries.Population()):
        seen.append(params)
        raise InterruptedError

    monkeypatch.setattr(queries, "read_table", lambda *_: None)
    monkeypatch.setattr(queries, "simulate_population", simulate)
    with pytest.raises(InterruptedError):
        queries.population_error(None, "")
    assert (seen[0].first, seen[0].last) == (1500, 2000)
