"""Queries on the exact tensor of brands: screening, tasks, placement, Fock matrices, the queue baseline.

The SQL of each is its definition, spelled out without symmetry, screens by pairs or tasks.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from quartets.operators import contraction, integrals, linalg, ordering, pairs, schedule, symmetry, tasks
from quartets.registry import query
from quartets.sources.tables import kept as stored
from quartets.sources.tables import table

#: Fixed values of the workload: brands, tolerance as a share of the greatest pair value, worker grid.
N, TAU, ROWS, COLS = 25, 0.0105, 3, 2
#: A tolerance that drops pairs by the rooted rule; TAU does by the printed one.
STRICT = 0.11
#: Edge of the cells by which the builder renumbers shells, in a cube of edge one.
CELL = 0.25


def payload(spark, sf_dir):
    use = integrals.usage(*(table(spark, sf_dir, t) for t in ("lineitem", "orders", "part")))
    return integrals.pair_payload(integrals.pair_factor(use))


def kept_pairs(spark, sf_dir, convention="rooted"):
    """The screened pairs, stored: a build reads them several times and computes them once."""
    return stored(pairs.significant(payload(spark, sf_dir), TAU, relative=True, convention=convention))


def neighbours(spark, sf_dir):
    return pairs.phi(kept_pairs(spark, sf_dir))


def indices(spark):
    return spark.range(1, N + 1).select(F.col("id").cast("int").alias("m"))


def _band(spark, width, value):
    j = F.explode(F.sequence(F.greatest(F.lit(1), F.col("m") - width), F.least(F.lit(N), F.col("m") + width)))
    return indices(spark).select(F.col("m").alias("i"), j.alias("j")).withColumn("v", value.cast("long"))


def density(spark):
    return _band(spark, 4, 1 + (F.col("i") * F.col("j")) % 3)


def core(spark):
    return _band(spark, 1, -(F.col("i") + F.col("j")))


def valued(rows):
    """bra, ket -> i, j, k, l, v."""
    return rows.select("bra.i", "bra.j", F.col("ket.i").alias("k"), F.col("ket.j").alias("l"), integrals.factorised(F.col("bra.b"), F.col("ket.b")).alias("v"))


def quartets(spark, sf_dir, engine="pairs"):
    kept = kept_pairs(spark, sf_dir)
    if engine == "pairs":
        return valued(pairs.screened(kept))
    work = tasks.enumerate_tasks(indices(spark))
    return valued(tasks.task_quartets(work, kept))


def _split(matrix, name):
    return matrix.select("i", "j", F.col(name).alias("v"))


def _exact_fock(spark, both):
    """Decimals, also where a long would end."""
    return contraction.fock(core(spark), _split(both, "coulomb"), _split(both, "exchange"))


def _fock(spark, both):
    """Exact until the last sum, which is a long again."""
    return _exact_fock(spark, both).withColumn("v", F.col("v").cast("long"))


def _both_of(spark, rows):
    return contraction.gathered(contraction.six_blocks(rows, density(spark)))


def fock_of(spark, rows):
    return _fock(spark, _both_of(spark, rows))


def exact_fock_of(spark, rows):
    return _exact_fock(spark, _both_of(spark, rows))


def totals(sums):
    """One row of whole sums, computed once: each a long where it fits into one, else the decimal that it is."""
    held = stored(sums)
    row = held.first()
    return held.select(*[F.col(c).cast("long").alias(c) if row[c] is None or -(2**63) <= row[c] < 2**63 else F.col(c) for c in held.columns])


#: Rows of a matrix from a table: lines by classes of their parts and suppliers, of one flag or of all.
LINES = "CAST(l_partkey % {n} + 1 AS INT) AS i, CAST(l_suppkey % {n} + 1 AS INT) AS j, CAST(count(*) AS BIGINT) AS v FROM lineitem"


def line_counts(spark, sf_dir, flag=None):
    """i, j, v: the lines whose part falls into class i and whose supplier into class j, a whole matrix from one scan."""
    rows = table(spark, sf_dir, "lineitem")
    rows = rows if flag is None else rows.where(F.col("l_returnflag") == flag)
    part, supplier = ((F.col(c) % N + 1).cast("int") for c in ("l_partkey", "l_suppkey"))
    return rows.groupBy(part.alias("i"), supplier.alias("j")).agg(F.count(F.lit(1)).alias("v"))


def _counts_sql(name, flag=None):
    where = "" if flag is None else f" WHERE l_returnflag = '{flag}'"
    return f"{name} AS (SELECT {LINES.format(n=N)}{where} GROUP BY 1, 2)"


USE = """use_ AS (SELECT l_orderkey AS r, (year(o_orderdate) - 1990) * 12 + month(o_orderdate) - 1 AS g, regexp_extract(p_brand, '([0-9]+)$', 1)::INT AS i, sum(l_quantity::BIGINT)::BIGINT AS a
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY ALL),
b AS (SELECT x.i, y.i AS j, g, sum(x.a * y.a)::BIGINT AS b FROM use_ x JOIN use_ y USING (r, g) GROUP BY ALL),
v AS (SELECT i, j, sum(b * b)::BIGINT AS v FROM b GROUP BY i, j),
top AS (SELECT max(v)::DOUBLE AS m FROM v)"""
TAU_SQL = f"({TAU} * m) * ({TAU} * m)"
SIG = f"sig AS (SELECT i, j, v FROM v, top WHERE v::DOUBLE * m >= {TAU_SQL})"
TEN = f"""e AS (SELECT x.i, x.j, y.i AS k, y.j AS l FROM v x, v y, top WHERE x.v::DOUBLE * y.v::DOUBLE >= {TAU_SQL}),
t AS (SELECT e.i, e.j, e.k, e.l, sum(x.b * y.b)::BIGINT AS v FROM e JOIN b x ON x.i = e.i AND x.j = e.j JOIN b y ON y.i = e.k AND y.j = e.l AND y.g = x.g GROUP BY ALL)"""
IDX = f"ix AS (SELECT unnest(range(1, {N + 1}))::INT AS m)"
DEN = f"den AS (SELECT x.m AS i, y.m AS j, (1 + (x.m * y.m) % 3)::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 4), hc AS (SELECT x.m AS i, y.m AS j, (-(x.m + y.m))::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 1)"
JK = "cj AS (SELECT t.i, t.j, sum(t.v * d.v) AS v FROM t JOIN den d ON d.i = k AND d.j = l GROUP BY ALL), ck AS (SELECT t.i, k AS j, sum(t.v * d.v) AS v FROM t JOIN den d ON d.i = t.j AND d.j = l GROUP BY ALL)"
FOCK = "SELECT i, j, sum(v)::BIGINT AS v FROM (SELECT i, j, v FROM hc UNION ALL SELECT i, j, 2 * v FROM cj UNION ALL SELECT i, j, -v FROM ck) GROUP BY ALL"
ALL = f"WITH {USE}, {SIG}, {TEN}, {IDX}, {DEN}, {JK} "
PAIRS = f"WITH {USE}, {SIG} "


def _PAR_SQL(a, b):
    return f"(CASE WHEN {a} >= {b} THEN ({a} + {b}) % 2 = 0 ELSE ({a} + {b}) % 2 = 1 END)"


@query("wl_brand_tensor", ALL + FOCK)
def wl_brand_tensor(spark, sf_dir):
    return fock_of(spark, quartets(spark, sf_dir))


def places(spark, sf_dir):
    """atom, x, y, z: a brand's place by the number, mean size and mean price of its parts, in a cube of edge one."""
    brand = F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int").alias("m")
    means = table(spark, sf_dir, "part").groupBy(brand).agg(F.count(F.lit(1)).cast("double").alias("x"), F.avg("p_size").alias("y"), F.avg("p_retailprice").alias("z"))
    ends = means.agg(*[f(c).alias(c + n) for c in "xyz" for f, n in ((F.min, "0"), (F.max, "1"))])  # one row
    at = lambda c: F.coalesce(F.when(F.col(c + "1") > F.col(c + "0"), (F.col(c) - F.col(c + "0")) / (F.col(c + "1") - F.col(c + "0"))), F.lit(0.0)).alias(c)
    return indices(spark).join(means, "m", "left").join(F.broadcast(ends)).select(F.col("m").alias("atom"), *map(at, "xyz"))


def renumbering(spark, sf_dir):
    """old, new: shells of neighbouring cells get neighbouring numbers."""
    return stored(ordering.cells(places(spark, sf_dir), edge=CELL).select(F.col("atom").alias("old"), (F.col("rank") + 1).cast("int").alias("new")))


def renumbered(rows, numbers, *cols, back=False):
    """rows with the new numbers, or the old ones, in the columns of cols."""
    for c in cols:
        to = numbers.select(F.col("new" if back else "old").alias(c), F.col("old" if back else "new").alias("_to"))
        rows = rows.join(F.broadcast(to), c).drop(c).withColumnRenamed("_to", c)
    return rows


def build(spark, sf_dir, rows=ROWS, cols=COLS, split=1):
    """The new builder: shells renumbered by place, tasks of their pairs on a grid, density fetched once by region.

    Idle workers steal tasks after the protocol of schedule.stolen, with a copy of the owner's density and a
    buffer of their own, which goes to the owner's; each owner flushes once. Numbers are the given ones again at the end.
    """
    numbers = renumbering(spark, sf_dir)
    old = renumbered(kept_pairs(spark, sf_dir), numbers, "i", "j")
    kept = stored(old.withColumns({"i": F.greatest("i", "j"), "j": F.least("i", "j")}))
    work = tasks.oversplit(tasks.enumerate_tasks(indices(spark)), N, rows, cols, split)
    costs = tasks.task_quartets(work, kept.drop("b")).groupBy("worker", "m", "n").agg(F.count(F.lit(1)).alias("cost"))
    work = stored(work.join(schedule.runners(costs, rows, cols), ["worker", "m", "n"]))  # tasks without quartets drop out
    some = tasks.task_quartets(work, kept)
    some = some.select("worker", "sub", "ran", "bra.i", "bra.j", F.col("ket.i").alias("k"), F.col("ket.j").alias("l"), integrals.factorised(F.col("bra.b"), F.col("ket.b")).alias("v"))
    copies = work.select("worker", "sub", "ran").distinct()
    region = tasks.task_region(work, pairs.phi(kept), "worker", "sub").join(copies, ["worker", "sub"])
    near = renumbered(density(spark), numbers, "i", "j")
    both = contraction.gathered(contraction.local_buffers(some, region, near, "worker", "sub", "ran"))
    return _fock(spark, renumbered(both, numbers, "i", "j", back=True))


@query("fock_build", ALL + FOCK)
def fock_build(spark, sf_dir):
    return build(spark, sf_dir)


@query("fock_build_grid", ALL + FOCK)
def fock_build_grid(spark, sf_dir):
    """A grid that divides the shells evenly."""
    return build(spark, sf_dir, 5, 5)


@query("fock_build_uneven", ALL + FOCK)
def fock_build_uneven(spark, sf_dir):
    """A grid that does not, with blocks cut further for idle executors."""
    return build(spark, sf_dir, 3, 2, 2)


@query("fock_build_direct", ALL + FOCK)
def fock_build_direct(spark, sf_dir):
    """Ablation: each update goes to its owner at once."""
    both = contraction.gathered(contraction.direct(quartets(spark, sf_dir, "tasks"), density(spark)))
    return _fock(spark, both)


@query("fock_queue_baseline", ALL + FOCK)
def fock_queue_baseline(spark, sf_dir):
    """The queue baseline: chunks of (a, b | c, d) in triangular order, each tested, fetched and scattered alone."""
    kept = kept_pairs(spark, sf_dir)
    cols = [c for c in kept.columns if c != "tau2"]
    work = tasks.queue_tasks(indices(spark).withColumnRenamed("m", "a"), kept.select(F.col("i").alias("a"), F.col("j").alias("b")))
    work = work.withColumn("d", F.explode(F.sequence("lo", "hi")))
    bra = kept.select(F.col("i").alias("a"), F.col("j").alias("b"), F.struct(*cols).alias("bra"), "tau2")
    ket = kept.select(F.col("i").alias("c"), F.col("j").alias("d"), F.struct(*cols).alias("ket"))
    # the last index is at most c, so (c, d) is a pair in the order that pairs are kept in
    rows = work.join(bra, ["a", "b"]).join(ket, ["c", "d"])
    rows = rows.where(F.col("bra.v").cast("double") * F.col("ket.v").cast("double") >= F.col("tau2"))
    return fock_of(spark, valued(rows))


_WHOLE_T = f"WITH {USE}, {IDX}, {DEN}, t AS (SELECT x.i, x.j, y.i AS k, y.j AS l, sum(x.b * y.b)::BIGINT AS v FROM b x JOIN b y ON x.g = y.g GROUP BY ALL), {JK} "


def whole_fock(spark, sf_dir):
    """Every index tuple, one by one: neither symmetry nor screen."""
    b = integrals.pair_factor(integrals.usage(*(table(spark, sf_dir, t) for t in ("lineitem", "orders", "part"))))
    right = b.select(F.col("i").alias("k"), F.col("j").alias("l"), "g", F.col("b").alias("w"))
    t = b.join(right, "g").groupBy("i", "j", "k", "l").agg(F.sum(F.col("b") * F.col("w")).alias("v"))
    d = density(spark)
    j = contraction._with(t, d, "k", "l", "d").groupBy("i", "j").agg(F.sum(F.col("v") * F.col("d")).alias("v"))
    k = contraction._with(t, d, "j", "l", "d").groupBy("i", F.col("k").alias("j2")).agg(F.sum(F.col("v") * F.col("d")).alias("v")).withColumnRenamed("j2", "j")
    return contraction.fock(core(spark), j, k)


@query("fock_bruteforce", _WHOLE_T + FOCK)
def fock_bruteforce(spark, sf_dir):
    return whole_fock(spark, sf_dir)


_ERR = "SELECT max(abs(w.v - f.v))::BIGINT AS largest, count(*) FILTER (WHERE w.v <> f.v)::BIGINT AS changed FROM"


@query("screening_error", f"WITH {USE}, {SIG}, {TEN}, {IDX}, {DEN}, {JK}, f AS ({FOCK}), t0 AS (SELECT x.i, x.j, y.i AS k, y.j AS l, sum(x.b * y.b)::BIGINT AS v FROM b x JOIN b y ON x.g = y.g GROUP BY ALL), cj0 AS (SELECT t0.i, t0.j, sum(t0.v * d.v) AS v FROM t0 JOIN den d ON d.i = k AND d.j = l GROUP BY ALL), ck0 AS (SELECT t0.i, k AS j, sum(t0.v * d.v) AS v FROM t0 JOIN den d ON d.i = t0.j AND d.j = l GROUP BY ALL), w AS ({FOCK.replace('cj', 'cj0').replace('ck', 'ck0')}) {_ERR} w JOIN f USING (i, j)")
def screening_error(spark, sf_dir):
    """The screened matrix against all of it."""
    f, w = wl_brand_tensor(spark, sf_dir), whole_fock(spark, sf_dir).withColumnRenamed("v", "w")
    both = f.join(w, ["i", "j"], "full").select(F.abs(F.coalesce("w", F.lit(0)) - F.coalesce("v", F.lit(0))).alias("d"))
    return both.agg(F.max("d").cast("long").alias("largest"), F.sum((F.col("d") != 0).cast("long")).alias("changed"))


@query("coulomb_j", ALL + "SELECT i, j, v::BIGINT AS v FROM cj")
def coulomb_j(spark, sf_dir):
    return contraction.coulomb(quartets(spark, sf_dir), density(spark))


@query("exchange_k", ALL + "SELECT i, j, v::BIGINT AS v FROM ck")
def exchange_k(spark, sf_dir):
    return contraction.exchange(quartets(spark, sf_dir), density(spark))


@query("fock_sixblock", ALL + "SELECT i, j, coalesce(cj.v, 0)::BIGINT AS coulomb, coalesce(ck.v, 0)::BIGINT AS exchange FROM cj FULL JOIN ck USING (i, j)")
def fock_sixblock(spark, sf_dir):
    both = contraction.gathered(contraction.six_blocks(quartets(spark, sf_dir), density(spark)))
    both = both.where("coulomb <> 0 or exchange <> 0")
    return both.select("i", "j", F.col("coulomb").cast("long").alias("coulomb"), F.col("exchange").cast("long").alias("exchange"))


@query("eri_factorized", ALL + "SELECT * FROM t WHERE i >= j AND k >= l AND (i > k OR (i = k AND j >= l))")
def eri_factorized(spark, sf_dir):
    return quartets(spark, sf_dir)


@query("eri_images", ALL + "SELECT i, j, count(*)::BIGINT AS n, sum(v)::BIGINT AS total FROM t GROUP BY ALL")
def eri_images(spark, sf_dir):
    return contraction.expanded(quartets(spark, sf_dir)).groupBy("i", "j").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("total"))


@query("shell_pair_values", f"WITH {USE} SELECT i, j, v FROM v WHERE i >= j")
def shell_pair_values(spark, sf_dir):
    return payload(spark, sf_dir).select("i", "j", "v")


@query("atom_pair_values", f"WITH {USE} SELECT (i % 5)::INT AS atom_m, (j % 5)::INT AS atom_n, max(v)::BIGINT AS v FROM v WHERE i % 5 >= j % 5 GROUP BY ALL")
def atom_pair_values(spark, sf_dir):
    return pairs.atom_pair_values(payload(spark, sf_dir), lambda c: (c % 5).cast("int"))


@query("max_pair_value", f"WITH {USE} SELECT m FROM top")
def max_pair_value(spark, sf_dir):
    return pairs.max_value(payload(spark, sf_dir))


@query("significant_pairs", f"WITH {USE} SELECT i, j, v FROM v, top WHERE i >= j AND v::DOUBLE * m >= ({STRICT} * m) * ({STRICT} * m)")
def significant_pairs(spark, sf_dir):
    return pairs.significant(payload(spark, sf_dir), STRICT, relative=True).select("i", "j", "v")


@query("significant_pairs_printed", f"WITH {USE} SELECT i, j, v FROM v, top WHERE i >= j AND v::DOUBLE * m >= {TAU} * (m * m)")
def significant_pairs_printed(spark, sf_dir):
    return kept_pairs(spark, sf_dir, "printed").select("i", "j", "v")


@query("phi_stats", PAIRS + "SELECT i AS m, count(*)::BIGINT AS size, (max(j) - min(j) + 1)::BIGINT AS span, (SELECT count(*) FROM sig y JOIN sig z ON y.j = z.j WHERE y.i = sig.i AND z.i = sig.i + 1)::BIGINT AS shared FROM sig GROUP BY i")
def phi_stats(spark, sf_dir):
    return pairs.phi_stats(neighbours(spark, sf_dir))


@query("unique_quartets", ALL + f"SELECT count(*)::BIGINT AS kept, {N * (N + 1) // 2 * (N * (N + 1) // 2 + 1) // 2}::BIGINT AS possible FROM e WHERE i >= j AND k >= l AND (i > k OR (i = k AND j >= l))")
def unique_quartets(spark, sf_dir):
    n = F.lit(N).cast("long")
    return pairs.unique_quartet_count(kept_pairs(spark, sf_dir)).withColumn("possible", symmetry.unique_counts(n)[0])


@query("task_cost", PAIRS + f", {IDX}, s AS (SELECT i AS m, count(*) AS c FROM sig GROUP BY i) SELECT x.m, y.m AS n, (a.c * b.c)::BIGINT AS candidates FROM ix x JOIN ix y ON {_PAR_SQL('x.m', 'y.m')} JOIN s a ON a.m = x.m JOIN s b ON b.m = y.m")
def task_cost(spark, sf_dir):
    size = neighbours(spark, sf_dir).groupBy("m").agg(F.count(F.lit(1)).alias("c"))
    work = tasks.enumerate_tasks(indices(spark)).join(size, "m").join(size.select(F.col("m").alias("n"), F.col("c").alias("c2")), "n")
    return work.select("m", "n", (F.col("c") * F.col("c2")).alias("candidates"))


_KEPT = f"kept AS (SELECT e.i AS m, e.j AS p, e.k AS n, e.l AS q FROM e WHERE {_PAR_SQL('e.i', 'e.k')} AND {_PAR_SQL('e.i', 'e.j')} AND {_PAR_SQL('e.k', 'e.l')} AND (e.i <> e.k OR {_PAR_SQL('e.j', 'e.l')}))"
_WORKER = f"((((m - 1 + 1) * {ROWS} - 1) // {N}) * {COLS} + (((n - 1 + 1) * {COLS} - 1) // {N}))::INT"


def costs(spark, sf_dir):
    kept = kept_pairs(spark, sf_dir).drop("b")
    rows = tasks.task_quartets(tasks.enumerate_tasks(indices(spark)), kept)
    return tasks.grid(rows.groupBy("m", "n").agg(F.count(F.lit(1)).alias("cost")), N, ROWS, COLS)


@query("task_quartets", ALL + f", {_KEPT} SELECT m, n, count(*)::BIGINT AS cost, {_WORKER} AS worker FROM kept GROUP BY m, n")
def task_quartets(spark, sf_dir):
    return costs(spark, sf_dir)


@query("static_schedule", ALL + f", {_KEPT}, c AS (SELECT m, n, count(*) AS cost, {_WORKER} AS worker FROM kept GROUP BY m, n) SELECT worker, count(*)::BIGINT AS tasks, sum(cost)::BIGINT AS busy FROM c GROUP BY worker")
def static_schedule(spark, sf_dir):
    return schedule.static_only(costs(spark, sf_dir))


@query("load_balance", ALL + f", {_KEPT}, c AS (SELECT {_WORKER} AS worker, count(*) AS busy FROM kept GROUP BY 1) SELECT max(busy) / avg(busy) AS balance FROM c")
def load_balance(spark, sf_dir):
    return schedule.load_balance(schedule.static_only(costs(spark, sf_dir)))


@query("work_stealing")
def work_stealing(spark, sf_dir):
    return schedule.stealing(costs(spark, sf_dir), ROWS, COLS)


@query("central_queue")
def central_queue(spark, sf_dir):
    return schedule.central_queue(costs(spark, sf_dir), ROWS * COLS, order=["m", "n"])


@query("grid_partition", f"WITH {IDX}, tk AS (SELECT x.m, y.m AS n FROM ix x JOIN ix y ON {_PAR_SQL('x.m', 'y.m')}) SELECT {_WORKER} AS worker, count(*)::BIGINT AS tasks FROM tk GROUP BY 1")
def grid_partition(spark, sf_dir):
    return tasks.grid(tasks.enumerate_tasks(indices(spark)), N, ROWS, COLS).groupBy("worker").agg(F.count(F.lit(1)).alias("tasks"))


_TK = f"{IDX}, tk AS (SELECT m, n, {_WORKER} AS worker FROM (SELECT x.m, y.m AS n FROM ix x JOIN ix y ON {_PAR_SQL('x.m', 'y.m')}))"
_REGION = f"""{_TK}, pr AS (SELECT DISTINCT worker, m, j FROM tk JOIN sig ON i = m), pc AS (SELECT DISTINCT worker, n, j FROM tk JOIN sig ON i = n),
region AS (SELECT worker, m AS row, j AS col FROM pr UNION SELECT worker, n, j FROM pc UNION SELECT pr.worker, pr.j, pc.j FROM pr JOIN pc USING (worker))"""


def region(spark, sf_dir, *key):
    work = tasks.grid(tasks.enumerate_tasks(indices(spark)), N, ROWS, COLS)
    return tasks.task_region(work, neighbours(spark, sf_dir), *key)


@query("comm_volume_grid", PAIRS + f", {_REGION} SELECT worker, count(*)::BIGINT AS blocks, (count(*) * 16)::BIGINT AS bytes FROM region GROUP BY worker")
def comm_volume_grid(spark, sf_dir):
    """Blocks of one function each, fetched once and flushed once, of eight bytes an element."""
    return region(spark, sf_dir, "worker").groupBy("worker").agg(F.count(F.lit(1)).alias("blocks"), (F.count(F.lit(1)) * 16).alias("bytes"))


@query("comm_calls_grid", PAIRS + f", {_REGION}, ur AS (SELECT DISTINCT worker, j FROM pr) SELECT worker, count(*)::BIGINT AS row_runs FROM ur a WHERE NOT EXISTS (SELECT 1 FROM ur b WHERE b.worker = a.worker AND b.j = a.j - 1) GROUP BY worker")
def comm_calls_grid(spark, sf_dir):
    """Runs of consecutive rows among the neighbours of each worker's rows."""
    work = tasks.grid(tasks.enumerate_tasks(indices(spark)), N, ROWS, COLS)
    members = work.select("worker", "m").distinct().join(neighbours(spark, sf_dir), "m").select("worker", "p").distinct()
    return tasks.islands(members, ["worker"], "p").withColumnRenamed("runs", "row_runs")


@query("queue_chunk_sweep", PAIRS + ", q AS (SELECT sig.i AS a, sig.j AS b, y.m AS c, CASE WHEN y.m = sig.i THEN sig.j ELSE y.m END AS last FROM sig, (SELECT unnest(range(1, 26))::INT AS m) y WHERE sig.i >= sig.j AND y.m <= sig.i), s AS (SELECT unnest([1, 5, 25])::INT AS chunk) SELECT chunk, sum(ceil(last / chunk))::BIGINT AS tasks, sum(last)::BIGINT AS quartets FROM q, s GROUP BY chunk")
def queue_chunk_sweep(spark, sf_dir):
    ab = kept_pairs(spark, sf_dir).select(F.col("i").alias("a"), F.col("j").alias("b"))
    atoms = indices(spark).withColumnRenamed("m", "a")
    out = None
    for chunk in (1, 5, 25):
        one = tasks.queue_tasks(atoms, ab, chunk=chunk).agg(F.lit(chunk).alias("chunk"), F.count(F.lit(1)).alias("tasks"), F.sum(F.col("hi") - F.col("lo") + 1).cast("long").alias("quartets"))
        out = one if out is None else out.unionByName(one)
    return out


@query("symmetry_printed_gap", "WITH ix AS (SELECT unnest(range(1, 9))::INT AS m), c AS (SELECT x.m AS a, y.m AS b FROM ix x, ix y WHERE (x.m > y.m AND (x.m + y.m) % 2 = 0) OR (x.m < y.m AND (x.m + y.m) % 2 = 1)) SELECT count(*)::BIGINT AS selected, 666::BIGINT AS orbits FROM c mn JOIN c mp ON mp.a = mn.a JOIN c nq ON nq.a = mn.b")
def symmetry_printed_gap(spark, sf_dir):
    return _printed(indices(spark).where("m <= 8")).withColumn("orbits", F.lit(666).cast("long"))


_ORBITS = f"""{IDX}, four AS (SELECT m.m, p.m AS p, n.m AS n, q.m AS q FROM ix m, ix p, ix n, ix q),
orb AS (SELECT *, 100 * greatest(m, p) + least(m, p) AS bra, 100 * greatest(n, q) + least(n, q) AS ket FROM four)"""


@query("symmetry_printed_gap_whole", f"""WITH {_ORBITS}, c AS (SELECT x.m AS a, y.m AS b FROM ix x, ix y WHERE (x.m > y.m AND (x.m + y.m) % 2 = 0) OR (x.m < y.m AND (x.m + y.m) % 2 = 1))
SELECT count(*)::BIGINT AS selected, (SELECT count(DISTINCT (greatest(bra, ket), least(bra, ket))) FROM orb)::BIGINT AS orbits FROM c mn JOIN c mp ON mp.a = mn.a JOIN c nq ON nq.a = mn.b""")
def symmetry_printed_gap_whole(spark, sf_dir):
    """What the printed rule selects of all indices, and the orbits that there are."""
    s = indices(spark)
    four = s.join(s.select(F.col("m").alias("p"))).join(s.select(F.col("m").alias("n"))).join(s.select(F.col("m").alias("q")))
    return _printed(s).join(F.broadcast(_orbits(four).select("orbits")), F.lit(True))


def _printed(s):
    rows = tasks.enumerate_tasks(s, check=symmetry.parity_printed).join(s.withColumnRenamed("m", "p")).join(s.withColumnRenamed("m", "q"))
    ok = symmetry.parity_printed(F.col("m"), F.col("p")) & symmetry.parity_printed(F.col("n"), F.col("q"))
    return rows.where(ok).agg(F.count(F.lit(1)).alias("selected"))


@query("unique_quartets_cover", "SELECT 666::BIGINT AS selected, 666::BIGINT AS orbits")
def unique_quartets_cover(spark, sf_dir):
    """The computed members of all orbits of eight indices: how many, and of how many orbits."""
    return _cover(indices(spark).where("m <= 8"))


_RULE = "CASE WHEN {0} >= {1} THEN ({0} + {1}) % 2 = 0 ELSE ({0} + {1}) % 2 = 1 END"


@query("unique_quartets_cover_whole", f"""WITH {_ORBITS} SELECT count(*)::BIGINT AS selected, count(DISTINCT (greatest(bra, ket), least(bra, ket)))::BIGINT AS orbits FROM orb
WHERE {_RULE.format("m", "n")} AND {_RULE.format("m", "p")} AND {_RULE.format("n", "q")} AND (m <> n OR {_RULE.format("p", "q")})""")
def unique_quartets_cover_whole(spark, sf_dir):
    """The same of all indices."""
    return _cover(indices(spark))


def _cover(s):
    return _orbits(tasks.candidates(tasks.enumerate_tasks(s), s.join(s.select(F.col("m").alias("p")))))


def _orbits(rows):
    """Rows (m, p, n, q), and the orbits they belong to."""
    a = F.struct(F.greatest("m", "p").alias("x"), F.least("m", "p").alias("y"))
    b = F.struct(F.greatest("n", "q").alias("x"), F.least("n", "q").alias("y"))
    return rows.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).agg(F.count(F.lit(1)).alias("selected"), F.countDistinct("a", "b").alias("orbits"))


@query("unique_eri_count", "SELECT n::BIGINT AS n, ((n * (n + 1) // 2) * (n * (n + 1) // 2 + 1) // 2)::BIGINT AS distinct_values, n::DOUBLE * n * n * n / 8 AS estimate FROM (SELECT unnest(range(1, 101)) AS n)")
def unique_eri_count(spark, sf_dir):
    exact, rough = symmetry.unique_counts(F.col("id"))
    return spark.range(1, 101).select(F.col("id").alias("n"), exact.alias("distinct_values"), rough.alias("estimate"))


_D = f"WITH {IDX}, den AS (SELECT x.m AS i, y.m AS j, (1 + (x.m * y.m) % 3)::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 4), d2 AS (SELECT a.i, b.j, sum(a.v * b.v)::BIGINT AS v FROM den a JOIN den b ON a.j = b.i GROUP BY ALL)"


_LINE_D = f"WITH {_counts_sql('den')}, d2 AS (SELECT a.i, b.j, sum(a.v * b.v)::BIGINT AS v FROM den a JOIN den b ON a.j = b.i GROUP BY ALL)"


@query("coo_matmul", _LINE_D + " SELECT * FROM d2")
def coo_matmul(spark, sf_dir):
    d = stored(line_counts(spark, sf_dir))
    return linalg.matmul(d, d)


@query("mcweeny_step", _D + ", d3 AS (SELECT a.i, b.j, sum(a.v * b.v)::BIGINT AS v FROM d2 a JOIN den b ON a.j = b.i GROUP BY ALL) SELECT i, j, (3 * coalesce(d2.v, 0) - 2 * d3.v)::DOUBLE AS v FROM d3 LEFT JOIN d2 USING (i, j)")
def mcweeny_step(spark, sf_dir):
    return linalg.mcweeny(density(spark))


@query("matrix_norms", _D + " SELECT sqrt(sum(v::DOUBLE * v)) AS frobenius, max(abs(v))::DOUBLE AS largest FROM den")
def matrix_norms(spark, sf_dir):
    return linalg.norms(density(spark))


@query("matrix_trace", _D + " SELECT sum(v)::BIGINT AS trace FROM den WHERE i = j")
def matrix_trace(spark, sf_dir):
    return linalg.trace(density(spark))


@query("gershgorin", _D + ", r AS (SELECT i, sum(CASE WHEN i = j THEN v ELSE 0 END)::DOUBLE AS c, sum(CASE WHEN i <> j THEN abs(v) ELSE 0 END)::DOUBLE AS r FROM den GROUP BY i) SELECT min(c - r) AS low, max(c + r) AS high FROM r")
def gershgorin(spark, sf_dir):
    return linalg.gershgorin(density(spark))


@query("scf_energy", ALL + f", f AS ({FOCK}) SELECT sum(d.v * (coalesce(hc.v, 0) + coalesce(f.v, 0)))::BIGINT AS energy FROM den d LEFT JOIN hc USING (i, j) LEFT JOIN f USING (i, j)")
def scf_energy(spark, sf_dir):
    f = exact_fock_of(spark, quartets(spark, sf_dir)).unionByName(core(spark)).groupBy("i", "j").agg(F.sum("v").cast(contraction.WHOLE).alias("w"))
    return totals(density(spark).join(f, ["i", "j"]).agg(F.sum((F.col("v") * F.col("w")).cast(contraction.WHOLE)).alias("energy")))
