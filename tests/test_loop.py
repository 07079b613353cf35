import math

import pytest

from quartets.operators import geometry, scf, schedule
from quartets.plans.molecules import COEFFICIENTS, EXPONENTS


def two_centres(spark):
    at = [(k, 0.0, 0.0, 1.4 * k) for k in range(2)]
    funcs = spark.createDataFrame([(*a, list(EXPONENTS), list(COEFFICIENTS)) for a in at], "f long, x double, y double, z double, exps array<double>, coefs array<double>")
    return funcs, spark.createDataFrame([(*a, 1.0) for a in at], "atom long, x double, y double, z double, charge double")


def test_textbook_energy(spark):
    out = scf.run(*two_centres(spark), 2, step="purify")
    assert abs(out["trace"][-1][1] + 1.116714) < 1e-6 and out["c"] is None
    s = {(r.i, r.j): r.v for r in out["invariants"].s.collect()}
    assert abs(s[0, 1] - 0.659318) < 1e-6
    v = sorted(round(r.v, 6) for r in out["invariants"].quartets.collect())
    assert v == [0.297029, 0.444108, 0.444108, 0.569676, 0.774606, 0.774606]
    with pytest.raises(ValueError):
        scf.run(*two_centres(spark), 3)


def test_flakes_and_chains(spark):
    for k in (1, 2):
        atoms = geometry.hex_flake(spark, k).collect()
        assert sum(a.heavy for a in atoms) == 6 * k * k and len(atoms) == 6 * k * k + 6 * k
        assert min(math.dist((a.x, a.y), (b.x, b.y)) for a in atoms for b in atoms if a.atom < b.atom) > 1.9
    assert geometry.linear_alkane(spark, 1).count() == 5 and geometry.linear_alkane(spark, 10).count() == 32
    few = geometry.linear_alkane(spark, 6)
    want = {(a.atom, b.atom) for a in few.collect() for b in few.collect() if a.atom >= b.atom and math.dist((a.x, a.y, a.z), (b.x, b.y, b.z)) <= 5}
    assert {(r.a, r.b) for r in geometry.near_pairs(few, 5.0).collect()} == want


def test_schedules_by_hand():
    out = schedule.stolen({0: [5.0, 5.0, 5.0, 5.0], 1: [1.0]}, 1, 2, fetch={0: 1.0, 1: 1.0}, flush=0.5)
    assert out["tasks"].tolist() == [2, 3] and out["steals"].tolist() == [0, 1] and out["busy"].sum() == 21.0
    drawn = schedule.drawn([4.0, 4.0, 1.0], 2, 0.5)
    assert drawn["draws"].sum() == 5 and drawn["busy"].sum() == 9.0 and drawn["finish"].max() >= 6.0
