"""Queries on point clouds and on the cost model."""

from __future__ import annotations

from pyspark.sql import functions as F

from quartets.operators import blocks, costmodel, integrals, pairs
from quartets.registry import query
from quartets.sources.tables import table

_PTS = "pts AS (SELECT vec_id AS atom, embedding[1]::DOUBLE * 24 AS x, embedding[2]::DOUBLE * 24 AS y, embedding[3]::DOUBLE * 24 AS z, 0.5::DOUBLE + 0.15::DOUBLE * label AS e FROM embeddings WHERE vec_id < {n})"
_ALL_PTS = _PTS.removesuffix(" WHERE vec_id < {n})") + ")"
_GP = """gp AS (SELECT a.atom AS i, b.atom AS j, a.e + b.e AS p, (a.e * a.x + b.e * b.x) / (a.e + b.e) AS x, (a.e * a.y + b.e * b.y) / (a.e + b.e) AS y, (a.e * a.z + b.e * b.z) / (a.e + b.e) AS z,
  pow(2 * a.e / pi(), 0.75) * pow(2 * b.e / pi(), 0.75) * exp(-a.e * b.e / (a.e + b.e) * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z))) AS k FROM pts a JOIN pts b ON a.atom >= b.atom),
gv AS (SELECT *, 2 * pow(pi(), 2.5) / (p * p * sqrt(2 * p)) * k * k AS v FROM gp)"""
_F0 = "CASE WHEN t < 30 THEN exp(-t) * list_reduce(list_transform(range(99, 0, -1), lambda k: 2.0::DOUBLE / (2 * k + 1)), lambda acc, c: 1.0 + acc * c * t, 1.0::DOUBLE) ELSE 0.5 * sqrt(pi() / t) END"


def cluster(spark, sf_dir, n=None, *, scale=24.0, planar=False):
    """Atoms of the embeddings, or of those with an id below n: three components (or two) as coordinates, exponents by label."""
    x = [F.col("embedding")[k].cast("double") * scale for k in range(3)]
    z = F.lit(0.0) if planar else x[2]
    rows = table(spark, sf_dir, "embeddings")
    return (rows if n is None else rows.where(F.col("vec_id") < n)).select(F.col("vec_id").alias("atom"), x[0].alias("x"), x[1].alias("y"), z.alias("z"), (F.lit(0.5) + F.lit(0.15) * F.col("label")).alias("e"))


@query("atoms_cluster", f"WITH {_PTS.format(n=24)} SELECT * FROM pts")
def atoms_cluster(spark, sf_dir):
    return cluster(spark, sf_dir, 24)


@query("atoms_cluster_whole", f"WITH {_ALL_PTS} SELECT * FROM pts")
def atoms_cluster_whole(spark, sf_dir):
    return cluster(spark, sf_dir)


@query("boys_f0", f"SELECT q, d, n, round({_F0}, 8) AS f0 FROM (SELECT q, d, n, q * (1 - d) AS t FROM (SELECT l_quantity AS q, l_discount AS d, count(*)::BIGINT AS n FROM lineitem GROUP BY 1, 2))")
def boys_f0(spark, sf_dir):
    """The function at quantities less discount, on both sides of the split of its branches, with the lines that have each."""
    at = table(spark, sf_dir, "lineitem").groupBy(F.col("l_quantity").alias("q"), F.col("l_discount").alias("d")).agg(F.count(F.lit(1)).alias("n"))
    return at.select("q", "d", "n", F.round(integrals.boys_f0(F.col("q") * (1 - F.col("d"))), 8).alias("f0"))


@query("wl_cluster3d_survivors", f"WITH {_PTS.format(n=24)}, {_GP} SELECT t AS tau, count(*)::BIGINT AS kept FROM gv a, gv b, (SELECT unnest([1e-6, 1e-10])::DOUBLE AS t) WHERE (a.i > b.i OR (a.i = b.i AND a.j >= b.j)) AND a.v * b.v >= t * t GROUP BY t")
def wl_cluster3d_survivors(spark, sf_dir):
    return _survivors(cluster(spark, sf_dir, 24))


@query("wl_cluster3d_survivors_whole", f"""WITH {_ALL_PTS}, {_GP}, ts AS (SELECT unnest([1e-6, 1e-10])::DOUBLE AS t),
line AS (SELECT t, v AS x, 1 AS has, 0 AS asks, 0 AS own FROM gv, ts UNION ALL SELECT t, t * t / v, 0, 1, (v * v >= t * t)::INT FROM gv, ts WHERE v > 0),
run AS (SELECT *, sum(has) OVER (PARTITION BY t ORDER BY x DESC, asks ROWS UNBOUNDED PRECEDING) AS ahead FROM line)
SELECT t AS tau, ((sum(ahead) FILTER (asks = 1) + sum(own)) // 2)::BIGINT AS kept FROM run GROUP BY t""")
def wl_cluster3d_survivors_whole(spark, sf_dir):
    """Survivors of all points, counted without making them: there are hundreds of millions for 500 points."""
    return blocks.gaussian_survivors(cluster(spark, sf_dir), (1e-6, 1e-10))


def _survivors(atoms):
    out = None
    for tau in (1e-6, 1e-10):
        some = pairs.significant(integrals.gaussian_pair(atoms), tau)
        one = pairs.screened(some).agg(F.count(F.lit(1)).alias("kept")).select(F.lit(tau).alias("tau"), "kept")
        out = one if out is None else out.unionByName(one)
    return out


@query("eri_gaussian_s", f"WITH {_PTS.format(n=12)}, {_GP}, q AS (SELECT a.i, a.j, b.i AS k, b.j AS l, 2 * pow(pi(), 2.5) / (a.p * b.p * sqrt(a.p + b.p)) * a.k * b.k AS w, a.p * b.p / (a.p + b.p) * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z)) AS t FROM gv a, gv b WHERE (a.i > b.i OR (a.i = b.i AND a.j >= b.j)) AND a.v * b.v >= 1e-6::DOUBLE * 1e-6::DOUBLE) SELECT i, j, k, l, round(w * {_F0}, 8) AS v FROM q")
def eri_gaussian_s(spark, sf_dir):
    return _gaussian_quartets(cluster(spark, sf_dir, 12))


@query("eri_gaussian_s_whole")
def eri_gaussian_s_whole(spark, sf_dir):
    """Of all points, by bra: the kets that survive and the sum of their integrals, whose many values are not kept."""
    return blocks.gaussian_sums(cluster(spark, sf_dir), 1e-6)


def _gaussian_quartets(atoms, *, carry=False):
    some = pairs.significant(integrals.gaussian_pair(atoms), 1e-6)
    front, t = integrals.gaussian_s_parts()
    rows = pairs.screened(some, carry=carry).select("bra.i", "bra.j", F.col("ket.i").alias("k"), F.col("ket.j").alias("l"), front.alias("front"), t.alias("t"))
    return rows.select("i", "j", "k", "l", F.round(F.col("front") * integrals.boys_f0(F.col("t")), 8).alias("v"))


@query("model_efficiency", """WITH m AS (SELECT p, 1e-6::DOUBLE * 100 * 90000 / (8 * p) * 5.29 AS t_comp, 4 * 5.29::DOUBLE * 10 * 90000 / p AS v1, 2 * 5.29::DOUBLE * pow(8 + 300 / sqrt(p) * 2, 2) AS v2 FROM (SELECT unnest([1, 4, 16, 64, 256, 1024, 90000])::DOUBLE AS p))
SELECT p::BIGINT AS p, round(t_comp, 6) AS t_comp, round(4.8 * (v1 + v2), 2) AS volume, round(1 / (1 + 4.8 * (v1 + v2) / 625000000 / t_comp), 8) AS efficiency FROM m""")
def model_efficiency(spark, sf_dir):
    p = F.explode(F.array(*[F.lit(x).cast("long") for x in (1, 4, 16, 64, 256, 1024, 90000)]))
    given = {"n": 300, "a": 2.3, "b": 10, "q": 8, "s": 3.8, "t_int": 1e-6, "beta": 625e6}
    params = spark.range(1).select(p.alias("p"), *[F.lit(v).cast("double").alias(k) for k, v in given.items()])
    return costmodel.model(params).select("p", F.round("t_comp", 6).alias("t_comp"), F.round("volume", 2).alias("volume"), F.round("efficiency", 8).alias("efficiency"))
