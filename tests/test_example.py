"""The worked example: what one phase leaves waiting, and what the exact methods agree on."""

from meshground.operators.detect import detect
from meshground.operators.mesh import candidates
from meshground.sources import example as X


def test_worked_example(spark):
    m = X.example(spark)
    ids = lambda names: {X.ID[n] for n in names}
    assert {r.vid for r in candidates(m.edges).collect()} == ids(["E", "G", "e1", "H", "B", "c1", "c2"])
    right = set(X.ID.values()) - ids(X.HANGING)
    for how in ({}, {"method": "serial"}):
        rows = detect(m, **how).collect()
        assert {r.vid for r in rows if r.keep} == right, how
        assert {(r.status, r.gateway) for r in rows if not r.keep} == {("hinged", X.ID["G"])}, how
    one = detect(m, method="bsp", restart="none").collect()
    assert {r.vid for r in one if r.keep} == right - ids(X.WAITING)
    assert {r.gateway for r in one if r.vid in ids(X.WAITING)} == ids(["B"])
