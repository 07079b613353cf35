"""Geometries, basis, one-electron matrices, Fock matrices of point clouds and chains, orders of shells.

Workloads of bounded size are made of all rows of a table: mean points of groups of vectors, or of days of events.
"""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from quartets.operators import basis, blocks, gaussians, geometry, ordering, pairs, scf
from quartets.operators.geometry import ranked
from quartets.plans.points import _F0
from quartets.plans.published import FORMULAS
from quartets.registry import query
from quartets.sources.tables import kept, table

_WHOLE = "pts AS (SELECT vec_id AS atom, embedding[1]::DOUBLE * 24 AS x, embedding[2]::DOUBLE * 24 AS y, embedding[3]::DOUBLE * 24 AS z, 0.5::DOUBLE + 0.15::DOUBLE * label AS e FROM embeddings)"


def _cloud(parts: int, scale: int, planar: bool = False) -> str:
    z = "0.0::DOUBLE" if planar else f"avg(embedding[3]::DOUBLE) * {scale}"
    return f"pts AS (SELECT (label * {parts} + vec_id % {parts})::BIGINT AS atom, avg(embedding[1]::DOUBLE) * {scale} AS x, avg(embedding[2]::DOUBLE) * {scale} AS y, {z} AS z, 0.5::DOUBLE + 0.15::DOUBLE * label AS e FROM embeddings GROUP BY label, vec_id % {parts})"


def _chain(hours: int) -> str:
    return f"pts AS (SELECT r AS atom, r * 2.4::DOUBLE AS x, (r % 2) * 0.6::DOUBLE AS y, 0.0::DOUBLE AS z, a / 1000 + 0.5::DOUBLE AS e FROM (SELECT row_number() OVER (ORDER BY b) - 1 AS r, a FROM (SELECT time_bucket(INTERVAL '{hours} hours', ts) AS b, avg(value) AS a FROM events GROUP BY 1)))"


_ONE = """gp AS (SELECT *, k * pow(pi() / p, 1.5) AS s, 2 * pow(pi(), 2.5) / (p * p * sqrt(2 * p)) * k * k AS v FROM (SELECT a.atom AS i, b.atom AS j, a.e + b.e AS p, a.e * b.e / (a.e + b.e) AS mu, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z) AS r2,
  (a.e * a.x + b.e * b.x) / (a.e + b.e) AS x, (a.e * a.y + b.e * b.y) / (a.e + b.e) AS y, (a.e * a.z + b.e * b.z) / (a.e + b.e) AS z,
  pow(2 * a.e / pi(), 0.75) * pow(2 * b.e / pi(), 0.75) * exp(-a.e * b.e / (a.e + b.e) * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z))) AS k FROM pts a JOIN pts b ON a.atom >= b.atom))"""
_CORE = f"""na AS (SELECT i, j, sum(w * {_F0}) AS v FROM (SELECT i, j, -2 * pi() / p * k AS w, p * ((gp.x - n.x) * (gp.x - n.x) + (gp.y - n.y) * (gp.y - n.y) + (gp.z - n.z) * (gp.z - n.z)) AS t FROM gp, pts n) GROUP BY i, j),
hl AS (SELECT gp.i, gp.j, s * mu * (3 - 2 * mu * r2) + na.v AS v FROM gp JOIN na USING (i, j)), hc AS (SELECT i, j, v FROM hl UNION ALL SELECT j, i, v FROM hl WHERE i <> j)"""
_TAU = 1e-6
_G = f"""qv AS (SELECT i, j, k, l, w * {_F0} AS v FROM (SELECT a.i, a.j, b.i AS k, b.j AS l, 2 * pow(pi(), 2.5) / (a.p * b.p * sqrt(a.p + b.p)) * a.k * b.k AS w, a.p * b.p / (a.p + b.p) * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z)) AS t FROM gp a, gp b WHERE a.v * b.v >= {_TAU}::DOUBLE * {_TAU}::DOUBLE)),
g2 AS (SELECT i, j, k, l, v FROM qv UNION ALL SELECT j, i, k, l, v FROM qv WHERE i <> j), g AS (SELECT i, j, k, l, v FROM g2 UNION ALL SELECT i, j, l, k, v FROM g2 WHERE k <> l),
den AS (SELECT a.atom AS i, b.atom AS j, 1.0::DOUBLE / (1 + abs(a.atom - b.atom)) AS v FROM pts a, pts b WHERE abs(a.atom - b.atom) <= 4),
f AS (SELECT i, j, sum(v) AS v FROM (SELECT i, j, v FROM hc UNION ALL SELECT g.i, g.j, 2 * g.v * d.v FROM g JOIN den d ON d.i = k AND d.j = l UNION ALL SELECT g.i, g.k, -g.v * d.v FROM g JOIN den d ON d.i = g.j AND d.j = g.l) GROUP BY i, j)"""


def cloud(spark, sf_dir, parts, scale, planar=False):
    return geometry.centres(table(spark, sf_dir, "embeddings"), parts, scale=scale, planar=planar)


def chain(spark, sf_dir, hours):
    """Points of the time buckets of the events, in order; the mean value sets the exponent."""
    at = F.window(F.col("ts").cast("timestamp"), f"{hours} hours")["start"]
    days = table(spark, sf_dir, "events").groupBy(at.alias("b")).agg(F.avg("value").alias("a"))
    place = (F.row_number().over(Window.orderBy("b")) - 1).cast("long")  # one row a bucket
    return geometry.chain(days.withColumn("rank", place), F.col("a") / 1000 + 0.5)


def _band(atoms):
    other = atoms.select(F.col("atom").alias("j"))
    i = atoms.select(F.col("atom").alias("i"))
    return i.join(other, F.abs(F.col("i") - F.col("j")) <= 4).withColumn("v", 1.0 / (1 + F.abs(F.col("i") - F.col("j"))))


def _fock(atoms):
    """(F, H, P) of a density band: the screened pairs meet, each unique quartet is computed once."""
    atoms = kept(atoms)
    pp = kept(gaussians.primitive_pairs(gaussians.functions_of(atoms)))
    h = kept(gaussians.core_hamiltonian(pp, atoms.withColumn("charge", F.lit(1.0))))
    some = kept(pairs.significant(gaussians.contracted_pairs(pp), _TAU))
    p = kept(_band(atoms))
    return scf.fock_of(gaussians.values(pairs.screened(some)), h, p), h, p


def _workload(name, pts, atoms):
    def run(spark, sf_dir):
        f = _fock(atoms(spark, sf_dir))[0]
        return f.select("i", "j", F.round("v", 6).alias("v"))

    run.__name__ = name
    query(name, f"WITH {pts}, {_ONE}, {_CORE}, {_G} SELECT i, j, round(v, 6) AS v FROM f")(run)


_workload("wl_planar_small", _cloud(2, 160, True), lambda s, d: cloud(s, d, 2, 160, True))
_workload("wl_planar_large", _cloud(3, 200, True), lambda s, d: cloud(s, d, 3, 200, True))
_workload("wl_cluster3d", _cloud(2, 160), lambda s, d: cloud(s, d, 2, 160))
_workload("wl_chain_small", _chain(24), lambda s, d: chain(s, d, 24))
_workload("wl_chain_large", _chain(12), lambda s, d: chain(s, d, 12))


@query("scf_one_iteration", f"WITH {_cloud(2, 160)}, {_ONE}, {_CORE}, {_G} SELECT round(sum(d.v * (hc.v + f.v)), 6) AS energy FROM den d JOIN hc USING (i, j) JOIN f USING (i, j)")
def scf_one_iteration(spark, sf_dir):
    """The electronic energy of a given density: one Fock build."""
    f, h, p = _fock(cloud(spark, sf_dir, 2, 160))
    return scf.energy(p, h, f).select(F.round("energy", 6).alias("energy"))


@query("overlap_s", f"WITH {_cloud(3, 160)}, {_ONE} SELECT i, j, round(s, 8) AS v FROM gp UNION ALL SELECT j, i, round(s, 8) FROM gp WHERE i <> j")
def overlap_s(spark, sf_dir):
    return gaussians.overlap(gaussians.primitive_pairs(gaussians.functions_of(cloud(spark, sf_dir, 3, 160)))).select("i", "j", F.round("v", 8).alias("v"))


@query("core_hamiltonian_s", f"WITH {_cloud(3, 160)}, {_ONE}, {_CORE} SELECT i, j, round(v, 6) AS v FROM hc")
def core_hamiltonian_s(spark, sf_dir):
    atoms = cloud(spark, sf_dir, 3, 160)
    h = gaussians.core_hamiltonian(gaussians.primitive_pairs(gaussians.functions_of(atoms)), atoms.withColumn("charge", F.lit(1.0)))
    return h.select("i", "j", F.round("v", 6).alias("v"))


@query("atoms_embeddings", f"WITH {_WHOLE} SELECT * FROM pts")
def atoms_embeddings(spark, sf_dir):
    return geometry.atoms_from_embeddings(table(spark, sf_dir, "embeddings"), scale=24.0)


@query("atoms_planar", f"WITH {_WHOLE} SELECT atom, x, y, 0.0::DOUBLE AS z, e FROM pts")
def atoms_planar(spark, sf_dir):
    return geometry.atoms_from_embeddings(table(spark, sf_dir, "embeddings"), scale=24.0, planar=True)


@query("atoms_chain", "SELECT r AS atom, r * 2.4::DOUBLE AS x, (r % 2) * 0.6::DOUBLE AS y, 0.0::DOUBLE AS z, 0.5::DOUBLE + 0.1::DOUBLE * len(event_type) AS e FROM (SELECT row_number() OVER (ORDER BY ts, event_id) - 1 AS r, event_type FROM events)")
def atoms_chain(spark, sf_dir):
    """All events in order of time, a link each: days are counted first, so no task ranks all."""
    rows = ranked(table(spark, sf_dir, "events").withColumn("day", F.to_date("ts")), "day", "ts", "event_id")
    return geometry.chain(rows, F.lit(0.5) + F.lit(0.1) * F.length("event_type"))


@query("molecule_census", "SELECT m AS molecule, heavy, n::BIGINT AS atoms FROM (VALUES " + ", ".join(f"('{m}', {h}, {n})" for m, (c, hy) in FORMULAS.items() for h, n in (("true", c), ("false", hy))) + ") t(m, heavy, n)")
def molecule_census(spark, sf_dir):
    """Atoms of the published flakes and chains, from their coordinates."""
    out = None
    for name, (carbon, _) in FORMULAS.items():
        atoms = geometry.hex_flake(spark, round((carbon / 6) ** 0.5)) if name.startswith("P") else geometry.linear_alkane(spark, carbon)
        one = atoms.groupBy("heavy").agg(F.count(F.lit(1)).alias("atoms")).select(F.lit(name).alias("molecule"), "heavy", "atoms")
        out = one if out is None else out.unionByName(one)
    return out


_SHELLS = "sh AS (SELECT vec_id AS atom, u.s::INT AS shell, u.l::INT AS l FROM embeddings, (SELECT 0 AS kind, unnest([0, 1, 2]) AS s, unnest([0, 0, 1]) AS l UNION ALL SELECT 1, unnest([0, 1, 2, 3, 4, 5]), unnest([0, 0, 0, 1, 1, 2])) u WHERE label % 2 = u.kind)"


def shells(spark, sf_dir):
    atoms = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("atom"), (F.col("label") % 2 == 1).alias("heavy"))
    return basis.expand(atoms)


@query("basis_shells", f"WITH {_SHELLS} SELECT row_number() OVER (ORDER BY atom, shell) - 1 AS shell_id, atom, shell, l, 2 * l + 1 AS nfunc FROM sh")
def basis_shells(spark, sf_dir):
    rows = ranked(shells(spark, sf_dir).withColumn("g", F.floor(F.col("atom") / 100)), "g", "atom", "shell")
    return rows.select(F.col("rank").cast("long").alias("shell_id"), "atom", "shell", "l", "nfunc")


@query("basis_functions", f"WITH {_SHELLS} SELECT row_number() OVER (ORDER BY atom, shell, k) - 1 AS f, atom, shell, k::INT AS k FROM (SELECT *, unnest(range(0, 2 * l + 1)) AS k FROM sh)")
def basis_functions(spark, sf_dir):
    """Function numbers, consecutive within a shell: prefix sums by group first, then within the group."""
    rows = shells(spark, sf_dir).select("atom", "shell", F.explode(F.sequence(F.lit(0), F.col("nfunc") - 1)).alias("k"))
    return ranked(rows.withColumn("g", F.floor(F.col("atom") / 100)), "g", "atom", "shell", "k").select(F.col("rank").cast("long").alias("f"), "atom", "shell", "k")


#: A contracted s function of three primitives.
EXPONENTS, COEFFICIENTS = (3.42525091, 0.62391373, 0.16885540), (0.15432897, 0.53532814, 0.44463454)


@query("primitive_prescreen", f"""WITH {_cloud(2, 160)}, pr AS (SELECT atom, x, y, z, unnest({list(EXPONENTS)}::DOUBLE[]) AS e, unnest({list(COEFFICIENTS)}::DOUBLE[]) AS c FROM pts),
pk AS (SELECT a.c * pow(2 * a.e / pi(), 0.75) * b.c * pow(2 * b.e / pi(), 0.75) * exp(-a.e * b.e / (a.e + b.e) * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) + (a.z - b.z) * (a.z - b.z))) AS k FROM pr a JOIN pr b ON a.atom >= b.atom)
SELECT t AS tol, count(*) FILTER (WHERE abs(k) >= t)::BIGINT AS kept, count(*)::BIGINT AS possible FROM pk, (SELECT unnest([1e-3, 1e-6, 1e-9])::DOUBLE AS t) GROUP BY t""")
def primitive_prescreen(spark, sf_dir):
    """Primitive pairs of contracted functions that are left by a prefactor tolerance."""
    funcs = cloud(spark, sf_dir, 2, 160).select(F.col("atom").alias("f"), "x", "y", "z", F.array(*map(F.lit, EXPONENTS)).alias("exps"), F.array(*map(F.lit, COEFFICIENTS)).alias("coefs"))
    k = gaussians.primitive_pairs(funcs).select(F.abs("k").alias("k"), F.explode(F.array(*map(F.lit, (1e-3, 1e-6, 1e-9)))).alias("tol"))
    return k.groupBy("tol").agg(F.sum((F.col("k") >= F.col("tol")).cast("long")).alias("kept"), F.count(F.lit(1)).alias("possible"))


_CELL = "cl AS (SELECT atom, x, floor((x - min(x) OVER ()) / 4)::BIGINT AS cx, floor((y - min(y) OVER ()) / 4)::BIGINT AS cy, floor((z - min(z) OVER ()) / 4)::BIGINT AS cz FROM pts)"
_BITS = lambda c: "(" + " + ".join(f"(({c} >> {b}) & 1) * {8**b}" for b in range(6)) + ")"
_ORDERS = {
    "none": "atom",
    "random": "(atom * 7919) % 104729, atom",
    "axis": "cx, x, atom",
    "natural": "cx, cy, cz, atom",
    "morton": f"{_BITS('cx')} * 4 + {_BITS('cy')} * 2 + {_BITS('cz')}, atom",
}
for _name, _by in _ORDERS.items():

    def _run(spark, sf_dir, _name=_name):
        atoms = geometry.atoms_from_embeddings(table(spark, sf_dir, "embeddings"), scale=24.0)
        return ordering.cells(atoms, edge=4.0, order=_name).select("atom", F.col("rank").cast("long").alias("rank"))

    query(f"reorder_{_name}", f"WITH {_WHOLE}, {_CELL} SELECT atom, row_number() OVER (ORDER BY {_by}) - 1 AS rank FROM cl")(_run)


_NEAR = "nb AS (SELECT o.name, a.rank AS m, b.rank AS p FROM pts u, pts w, (SELECT unnest(['axis', 'morton', 'natural', 'none', 'random']) AS name) o JOIN rk a ON a.name = o.name JOIN rk b ON b.name = o.name WHERE a.atom = u.atom AND b.atom = w.atom AND (u.x - w.x) * (u.x - w.x) + (u.y - w.y) * (u.y - w.y) + (u.z - w.z) * (u.z - w.z) <= 9)"
_RK = "rk AS (" + " UNION ALL ".join(f"SELECT '{n}' AS name, atom, row_number() OVER (ORDER BY {by}) - 1 AS rank FROM cl" for n, by in _ORDERS.items()) + ")"


@query("wl_reorder", f"""WITH {_WHOLE}, {_CELL}, {_RK}, {_NEAR}, pm AS (SELECT name, m, count(*) AS size, max(p) - min(p) + 1 AS span FROM nb GROUP BY ALL),
sh AS (SELECT name, m, sum(hit) AS shared FROM (SELECT a.name, a.m, CASE WHEN b.p IS NULL THEN 0 ELSE 1 END AS hit FROM nb a LEFT JOIN nb b ON b.name = a.name AND b.m = a.m + 1 AND b.p = a.p) GROUP BY ALL),
rn AS (SELECT a.name, count(*) AS runs FROM nb a WHERE NOT EXISTS (SELECT 1 FROM nb b WHERE b.name = a.name AND b.m = a.m AND b.p = a.p - 1) GROUP BY a.name)
SELECT name AS ordering, round(avg(size), 6) AS size, round(avg(span), 6) AS span, round(avg(shared), 6) AS shared, any_value(runs)::BIGINT AS runs FROM pm JOIN sh USING (name, m) JOIN rn USING (name) GROUP BY name""")
def wl_reorder(spark, sf_dir):
    """Orders of all points by the sets of points within three bohr: spans and runs by which data is fetched."""
    atoms = kept(geometry.atoms_from_embeddings(table(spark, sf_dir, "embeddings"), scale=24.0))
    out = None
    for name in _ORDERS:
        one = ordering.cells(atoms, edge=4.0, order=name).select(F.lit(name).alias("ordering"), F.col("rank").cast("long").alias("m"), "x", "y", "z")
        out = one if out is None else out.unionByName(one)
    out = blocks.order_quality(kept(out), 3.0)
    return out.select("ordering", *[F.round(c, 6).alias(c) for c in ("size", "span", "shared")], F.col("runs").cast("long").alias("runs"))
