import numpy as np

from relmend.functions import pdf
from relmend.operators import engine, rounds
from relmend.operators.models import Histogram
from relmend.operators.rounds import Rules


def test_a_single_region_is_elected_without_a_rank(monkeypatch):
    monkeypatch.setattr(pdf, "sd", None)
    lo, mass = pdf.elect((5, np.array([0.0, 0.25, 0.75, 0.0])))
    assert lo == 6 and mass.tolist() == [0.25, 0.75]


def test_each_message_is_held_against_the_region_once(monkeypatch):
    import pyarrow as pa

    calls = []
    whole = rounds.has_passed
    monkeypatch.setattr(rounds, "has_passed", lambda part, region: calls.append(1) or whole(part, region))
    rows = [(1, 0, None, None, None, None, rounds.NONE, None, None, None, False, 0)]
    rows += [(1, 1, 10 + i, 0, 1, None, rounds.POINT, 100 + i, None, None, None, None) for i in range(4)]
    rows += [(1, 2, 10 + i, 0, -1, None, None, None, None, None, None, None) for i in range(4)]
    kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.float64()), pa.bool_(), pa.int32()]
    batch = pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], engine.COLUMNS)
    out = pa.Table.from_batches(list(engine.worker([Histogram(0, np.full(9, 1 / 9))], Rules(), 1)(iter([batch])))).to_pylist()
    assert len(out) == 5 and len(calls) == 4
