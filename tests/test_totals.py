import datetime

import pytest

from quartets import registry

A = 40_000  # the fourth power fits into a long, sums of a few do not


@pytest.fixture(scope="module")
def great(spark, tmp_path_factory):
    """One order of two brands in great quantities."""
    path = str(tmp_path_factory.mktemp("great"))
    for name, rows, kind in (
        ("lineitem", [(1, 1, 1, float(A)), (1, 2, 1, float(A))], "l_orderkey long, l_partkey long, l_suppkey long, l_quantity double"),
        ("orders", [(1, datetime.datetime(1995, 5, 5))], "o_orderkey long, o_orderdate timestamp"),
        ("part", [(1, "Brand#1"), (2, "Brand#2")], "p_partkey long, p_brand string"),
    ):
        spark.createDataFrame(rows, kind).write.parquet(f"{path}/{name}.parquet")
    return path


def plain():
    """F, H and D by index, of integrals that are all A to the fourth."""
    ix = range(1, 26)
    d = {(i, j): 1 + i * j % 3 for i in ix for j in ix if abs(i - j) <= 4}
    h = {(i, j): -(i + j) for i in ix for j in ix if abs(i - j) <= 1}
    f = dict(h)
    for i in (1, 2):
        for j in (1, 2):
            f[i, j] += sum((2 * d[k, l] - d[k, l]) * A**4 for k in (1, 2) for l in (1, 2))
    return f, h, d


def test_totals_beyond_a_long(spark, great, sf_dir):
    f, h, d = plain()
    q = registry.queries()
    trace, energy = sum(f[i, i] for i in range(1, 26)), sum(v * (h.get(x, 0) + f.get(x, 0)) for x, v in d.items())
    assert min(trace, energy) > 2**63
    assert [(int(r.asymmetry), int(r.trace)) for r in q["fock_invariants"](spark, great).collect()] == [(0, trace)]
    assert [int(r.energy) for r in q["scf_energy"](spark, great).collect()] == [energy]
    # what fits stays a long, as in SQL
    assert q["fock_invariants"](spark, sf_dir).dtypes == [("asymmetry", "bigint"), ("trace", "bigint")]
    assert q["scf_energy"](spark, sf_dir).dtypes == [("energy", "bigint")]
