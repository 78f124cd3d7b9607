"""What is the same for all generators of a grid is worked out once."""

from condchain.operators import experiments as E
from condchain.operators import metrics as M


def test_uniform_rows_are_compared_once(spark, monkeypatch):
    calls, own, uniform = [], M.closest_record, []
    monkeypatch.setattr(M, "closest_record", lambda *a, **k: calls.append(1) or own(*a, **k))
    rows, made = E.uniform_rows, E.GENERATORS["independent"]
    monkeypatch.setattr(E, "uniform_rows", lambda *a, **k: uniform.append(1) or rows(*a, **k))
    monkeypatch.setitem(E.GENERATORS, "again", made)
    got = E.utility_grid(spark, "/root/testdata/sf0.001", ["turn_role"], ("independent", "again"), trials=1, measures=("privacy",)).collect()
    assert len(uniform) == 1 and len(calls) == 7
    found = {(r.generator, r.metric): r.value for r in got}
    assert len(found) == 4 and all(found["independent", m] == found["again", m] for m in ("dcr_baseline", "dcr_overfit"))
