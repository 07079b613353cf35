import itertools
import math

import pytest
from pyspark.sql import functions as F

from quartets import registry
from quartets.operators import integrals
from quartets.plans import points

VECTORS = [(i, [math.sin(7.1 * i) / 9, math.cos(3.3 * i) / 9, math.sin(1.7 * i + 1) / 9], i % 4) for i in range(30)]


@pytest.fixture(scope="module")
def few(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("few"))
    spark.createDataFrame(VECTORS, "vec_id long, embedding array<double>, label int").write.parquet(f"{path}/embeddings.parquet")
    return path


def brute_pairs():
    out = []
    for (i, x, a), (j, y, b) in itertools.product(VECTORS, VECTORS):
        if i < j:
            continue
        e, f, x, y = 0.5 + 0.15 * a, 0.5 + 0.15 * b, [24 * c for c in x], [24 * c for c in y]
        p = e + f
        k = (2 * e / math.pi) ** 0.75 * (2 * f / math.pi) ** 0.75 * math.exp(-e * f / p * sum((c - d) ** 2 for c, d in zip(x, y)))
        out.append((i, j, p, [(e * c + f * d) / p for c, d in zip(x, y)], k, 2 * math.pi**2.5 / (p * p * math.sqrt(2 * p)) * k * k))
    return out


def kept(tau):
    some = brute_pairs()
    return [(a, b) for a in some for b in some if a[:2] >= b[:2] and a[5] * b[5] >= tau * tau]


def test_all_points_are_used(spark, few, monkeypatch):
    # the series has a check of its own; nested a hundred deep it can overflow the stack of a cold JVM
    monkeypatch.setattr(integrals, "boys_f0", lambda t: F.exp(-t))
    q = registry.queries()
    assert q["atoms_cluster_whole"](spark, few).count() == len(VECTORS)
    got = {r.tau: r.kept for r in q["wl_cluster3d_survivors_whole"](spark, few).collect()}
    assert got == {tau: len(kept(tau)) for tau in (1e-6, 1e-10)}
    want = {}
    for a, b in kept(1e-6):
        t = a[2] * b[2] / (a[2] + b[2]) * sum((c - d) ** 2 for c, d in zip(a[3], b[3]))
        want[*a[:2], *b[:2]] = 2 * math.pi**2.5 / (a[2] * b[2] * math.sqrt(a[2] + b[2])) * a[4] * b[4] * math.exp(-t)
    for carry in (True, False):
        values = {(r.i, r.j, r.k, r.l): r.v for r in points._gaussian_quartets(points.cluster(spark, few), carry=carry).collect()}
        assert values.keys() == want.keys() and all(abs(values[k] - want[k]) < 2e-8 for k in want)
    bras = {(r.i, r.j): (r.kets, r.total) for r in q["eri_gaussian_s_whole"](spark, few).collect()}
    sums: dict = {}
    for (i, j, *_), v in want.items():
        n, t = sums.get((i, j), (0, 0.0))
        sums[i, j] = (n + 1, t + v)
    assert bras.keys() == sums.keys() and all(bras[k][0] == sums[k][0] and abs(bras[k][1] - sums[k][1]) < 1e-6 + 1e-8 * sums[k][0] for k in sums)
    assert max(k[0] for k in want) == 29


def test_all_indices_are_used(spark, few):
    q, ix = registry.queries(), range(1, 26)
    pairs = [(a, b) for a in ix for b in ix if a >= b]
    orbits = len({(a, b) for a in pairs for b in pairs if a >= b})
    rule = {(a, b) for a in ix for b in ix if (a > b and (a + b) % 2 == 0) or (a < b and (a + b) % 2 == 1)}
    fan = {a: sum((a, b) in rule for b in ix) for a in ix}
    selected = sum(fan[m] * fan[n] for m, n in rule)
    assert [tuple(r) for r in q["unique_quartets_cover_whole"](spark, few).collect()] == [(orbits, orbits)]
    assert [tuple(r) for r in q["symmetry_printed_gap_whole"](spark, few).collect()] == [(selected, orbits)]


def test_blocks_of_any_size_give_the_same(spark, few, monkeypatch):
    from quartets.operators import blocks, geometry, ordering

    atoms = points.cluster(spark, few)
    near = geometry.near_pairs(atoms, 3.0)
    near = near.unionByName(near.where("a > b").select(F.col("b").alias("a"), F.col("a").alias("b"))).select(F.col("a").alias("m"), F.col("b").alias("p"))
    want = ordering.quality(near).first()
    ranks = atoms.select(F.lit("none").alias("ordering"), F.col("atom").alias("m"), "x", "y", "z")
    twice = atoms.unionByName(atoms.withColumn("atom", F.col("atom") + 30))
    many = {}
    copies = [(*p, 4 if p[0] != p[1] else 3) for p in brute_pairs()]
    for tau in (1e-6, 1e-10):
        n = sum(a[-1] * b[-1] for a in copies for b in copies if a[:2] > b[:2] and a[5] * b[5] >= tau * tau)
        many[tau] = n + sum(a[-1] * (a[-1] + 1) // 2 for a in copies if a[5] * a[5] >= tau * tau)
    for rows, cols, block in ((1024, 16384, 1024), (7, 11, 9)):
        monkeypatch.setattr(blocks, "ROWS", rows)
        monkeypatch.setattr(blocks, "COLS", cols)
        monkeypatch.setattr(blocks, "BLOCK", block)
        got = blocks.order_quality(ranks, 3.0).first()
        assert (got.size, got.span, got.shared, got.runs) == (want.size, want.span, want.shared, want.runs)
        assert {r.tau: r.kept for r in blocks.gaussian_survivors(twice, (1e-6, 1e-10)).collect()} == many


def test_sums_of_integrals_by_blocks(spark, few, monkeypatch):
    from quartets.operators import blocks

    want: dict = {}
    for a, b in kept(1e-6):
        t = a[2] * b[2] / (a[2] + b[2]) * sum((c - d) ** 2 for c, d in zip(a[3], b[3]))
        f0 = 0.5 * math.sqrt(math.pi / t) * math.erf(math.sqrt(t)) if t > 1e-12 else 1.0
        n, s = want.get(a[:2], (0, 0.0))
        want[a[:2]] = (n + 1, s + 2 * math.pi**2.5 / (a[2] * b[2] * math.sqrt(a[2] + b[2])) * a[4] * b[4] * f0)
    monkeypatch.setattr(blocks, "PAIRS", 50)
    monkeypatch.setattr(blocks, "STRIP", 7)
    monkeypatch.setattr(blocks, "FAR", 40.0)
    got = {(r.i, r.j): (r.kets, r.total) for r in blocks.gaussian_sums(points.cluster(spark, few), 1e-6).collect()}
    assert got.keys() == want.keys()
    assert all(got[k][0] == n and abs(got[k][1] - s) < 1e-6 + 1e-8 * n for k, (n, s) in want.items())


def test_survivors_in_passes(spark, few, monkeypatch):
    from quartets.operators import blocks

    def files():
        found = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return sum(found.apply(k).getName().startswith("shuffle_") for k in range(found.size()))

    passes, real = [], blocks.kept

    def spy(df):
        before, out = files(), real(df)
        passes.append(files() - before)
        return out

    monkeypatch.setattr(blocks, "kept", spy)
    monkeypatch.setattr(blocks, "BLOCK", 9)
    monkeypatch.setattr(blocks, "ROW_STRIP", 4)
    monkeypatch.setattr(blocks, "TOGETHER", 10)
    monkeypatch.setattr(blocks, "LEAST", 2000)
    monkeypatch.setattr(blocks, "POINT_BYTES", 1)
    atoms = points.cluster(spark, few)
    odd = spark.createDataFrame([(90, float("nan"), 0.0, 0.0, 0.5)], "atom long, x double, y double, z double, e double")
    got = {r.tau: r.kept for r in blocks.gaussian_survivors(atoms.unionByName(odd), (1e-6, 1e-10)).collect()}
    assert got == {tau: len(kept(tau)) for tau in (1e-6, 1e-10)}
    # at most 2000 bytes of 465 values for each tau go out at a time, and no pass leaves its shuffle behind
    assert len(passes) >= 3 and all(n <= 0 for n in passes)
