import numpy as np
import pytest
from pyspark.sql import functions as F

from quartets import registry
from quartets.operators import linalg, pairs, schedule, symmetry, tasks
from quartets.plans import brand


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_all_ways_to_the_fock_matrix_agree(spark, sf_dir):
    q = registry.queries()
    want = rows(q["wl_brand_tensor"](spark, sf_dir).select("i", "j", "v"))
    for name in ("fock_build", "fock_build_grid", "fock_build_uneven", "fock_build_direct", "fock_queue_baseline"):
        assert rows(q[name](spark, sf_dir).select("i", "j", "v")) == want
    d = {(i, j): v for i, j, v in want}
    assert all(d[j, i] == v for (i, j), v in d.items())


@pytest.mark.parametrize("n,orbits", [(4, 55), (7, 406), (8, 666)])
def test_each_orbit_is_computed_once(spark, n, orbits):
    s = spark.range(1, n + 1).select(F.col("id").alias("m"))
    got = tasks.candidates(tasks.enumerate_tasks(s), s.join(s.select(F.col("m").alias("p")))).collect()
    key = {tuple(sorted((tuple(sorted((r.m, r.p))), tuple(sorted((r.n, r.q)))))) for r in got}
    assert len(got) == len(key) == orbits


def test_image_counts(spark):
    s = spark.range(1, 4)
    four = s.select(F.col("id").alias("i")).join(s.select(F.col("id").alias("j"))).join(s.select(F.col("id").alias("k"))).join(s.select(F.col("id").alias("l")))
    c = [F.col(x) for x in "ijkl"]
    assert four.where(F.size(symmetry.images(*c)) != symmetry.image_count(*c)).count() == 0


def test_screen_finds_all_pairs(spark):
    values = [(i, j, float((i * 31 + j * 17) % 97) ** 3 + 1e-3) for i in range(12) for j in range(i + 1)]
    some = pairs.significant(spark.createDataFrame(values, "i long, j long, v double"), 500.0)
    got = {((r.bra.i, r.bra.j), (r.ket.i, r.ket.j)) for r in pairs.screened(some).collect()}
    want = {((a[0], a[1]), (b[0], b[1])) for a in values for b in values if (a[0], a[1]) >= (b[0], b[1]) and a[2] * b[2] >= 250000.0}
    assert got == want


def test_purification_equals_eigenvectors(spark):
    rnd = np.random.default_rng(3)
    a = rnd.normal(size=(8, 8))
    a = a + a.T
    f = spark.createDataFrame([(i, j, float(a[i, j])) for i in range(8) for j in range(8)], "i long, j long, v double")
    d, steps = linalg.purify(f, 8, 3)
    got = np.zeros((8, 8))
    for r in d.collect():
        got[r.i, r.j] = r.v
    w = np.linalg.eigh(a)[1][:, :3]
    assert steps < 60 and abs(got - w @ w.T).max() < 1e-9


def test_ranges_and_schedules(spark, sf_dir):
    at = spark.range(25).select(tasks.position(F.col("id"), 25, 3).alias("b")).groupBy("b").count().collect()
    assert sorted(r["count"] for r in at) == [8, 8, 9]
    costs = brand.costs(spark, sf_dir).cache()
    total = costs.agg(F.sum("cost")).first()[0]
    fixed = schedule.static_only(costs).agg(F.max("busy")).first()[0]
    steal = schedule.stealing(costs, brand.ROWS, brand.COLS).agg(F.max("finish")).first()[0]
    assert total / 6 <= steal <= fixed
    drawn = schedule.central_queue(costs, 6, order=["m", "n"]).agg(F.sum("draws")).first()[0]
    assert drawn == costs.count() + 6


def test_great_whole_numbers_stay_exact(spark):
    from quartets.operators import contraction

    big = [(i, j, k, l, 2**55 + 977 * i + 31 * j + 7 * k + l) for i in range(3) for j in range(i + 1) for k in range(i + 1) for l in range(k + 1) if (i, j) >= (k, l)]
    q = spark.createDataFrame(big, "i int, j int, k int, l int, v long")
    d = {(i, j): 1 + (i * j) % 3 for i in range(3) for j in range(3)}
    dens = spark.createDataFrame([(*x, v) for x, v in d.items()], "i int, j int, v long")
    cj, ck = {}, {}
    for i, j, k, l, v in big:
        for a, b, c, e in {(i, j, k, l), (j, i, k, l), (i, j, l, k), (j, i, l, k), (k, l, i, j), (k, l, j, i), (l, k, i, j), (l, k, j, i)}:
            cj[a, b] = cj.get((a, b), 0) + v * d[c, e]
            ck[a, c] = ck.get((a, c), 0) + v * d[b, e]
    workers = q.withColumn("worker", F.lit(0))
    region = dens.select(F.lit(0).alias("worker"), F.col("i").alias("row"), F.col("j").alias("col"))
    for updates in (contraction.six_blocks(q, dens), contraction.direct(q, dens), contraction.local_buffers(workers, region, dens, "worker")):
        got = {(r.i, r.j): (int(r.coulomb), int(r.exchange)) for r in contraction.gathered(updates).collect()}
        assert got == {x: (cj[x], ck[x]) for x in cj}
