"""Placement, cost measures, the analytic model and matrix algebra on the exact tensor, each with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from quartets.operators import contraction, costmodel, linalg, pairs, schedule, symmetry, tasks
from quartets.plans import brand
from quartets.plans.brand import _KEPT, _PAR_SQL, ALL, FOCK, IDX, N, STRICT, TAU_SQL, USE
from quartets.registry import query
from quartets.sources.tables import kept as stored
from quartets.sources.tables import table

# ---- neighbour sets by a tolerance that drops pairs

_SIG = f"sig AS (SELECT i, j, v FROM v, top WHERE v::DOUBLE * m >= ({STRICT} * m) * ({STRICT} * m))"
_S = f"WITH {USE}, {_SIG}, {IDX}"


def strict(spark, sf_dir):
    return pairs.significant(brand.payload(spark, sf_dir).select("i", "j", "v"), STRICT, relative=True)


def sets(spark, sf_dir):
    return stored(pairs.phi(strict(spark, sf_dir)))


@query("phi_sets", _S + " SELECT i AS m, string_agg(j::VARCHAR, ',' ORDER BY j) AS members FROM sig GROUP BY i")
def phi_sets(spark, sf_dir):
    members = F.array_sort(F.collect_list("p"))  # as many as a shell has neighbours
    return sets(spark, sf_dir).groupBy("m").agg(F.array_join(F.transform(members, lambda p: p.cast("string")), ",").alias("members"))


@query("phi_overlap", _S + " SELECT m, (SELECT count(*) FROM sig y JOIN sig z ON y.j = z.j WHERE y.i = m AND z.i = m + 1)::BIGINT AS shared FROM ix WHERE m IN (SELECT i FROM sig)")
def phi_overlap(spark, sf_dir):
    return pairs.phi_stats(sets(spark, sf_dir)).select("m", "shared")


@query("phi_span", _S + " SELECT i AS m, (max(j) - min(j) + 1)::BIGINT AS span FROM sig GROUP BY i")
def phi_span(spark, sf_dir):
    return pairs.phi_stats(sets(spark, sf_dir)).select("m", "span")


# ---- screens by functions, shells of two functions and atoms


def _level(name: str, of_sql, of_col):
    sql = f"WITH {USE}, p AS (SELECT greatest({of_sql('i')}, {of_sql('j')}) AS a, least({of_sql('i')}, {of_sql('j')}) AS b, max(v) AS w FROM v WHERE i >= j GROUP BY ALL) SELECT count(*) FILTER (WHERE x.w::DOUBLE * y.w::DOUBLE >= {TAU_SQL})::BIGINT AS kept, count(*)::BIGINT AS possible FROM p x, p y, top WHERE x.a > y.a OR (x.a = y.a AND x.b >= y.b)"

    def run(spark, sf_dir):
        i, j = of_col(F.col("i")), of_col(F.col("j"))
        by = stored(brand.payload(spark, sf_dir).groupBy(F.greatest(i, j).alias("a"), F.least(i, j).alias("b")).agg(F.max("v").alias("v")))
        some = pairs.significant(by.withColumnsRenamed({"a": "i", "b": "j"}), brand.TAU, relative=True)
        n = F.count(F.lit(1))
        return pairs.unique_quartet_count(some).join(by.agg((n * (n + 1) / 2).cast("long").alias("possible")))

    query(name, sql)(run)


_level("screen_integrals", lambda c: c, lambda c: c)
_level("screen_shell_quartets", lambda c: f"(({c} - 1) // 2)", lambda c: F.floor((c - 1) / 2))
_level("screen_atom_quartets", lambda c: f"({c} % 5)", lambda c: c % 5)


# ---- tasks, ownership, regions


@query("symmetry_pairs", f"WITH {IDX} SELECT x.m, y.m AS n FROM ix x JOIN ix y ON {_PAR_SQL('x.m', 'y.m')}")
def symmetry_pairs(spark, sf_dir):
    return tasks.enumerate_tasks(brand.indices(spark))


@query("task_list", f"WITH {IDX} SELECT x.m, y.m AS n, NOT ({_PAR_SQL('x.m', 'y.m')}) AS empty FROM ix x, ix y")
def task_list(spark, sf_dir):
    """One task for each ordered pair; those that fail the check compute nothing."""
    every = tasks.enumerate_tasks(brand.indices(spark), check=lambda a, b: F.lit(True))
    return every.withColumn("empty", ~symmetry.parity(F.col("m"), F.col("n")))


@query("symmetry_balance", f"WITH {IDX}, c AS (SELECT x.m, count(*) FILTER (WHERE {_PAR_SQL('x.m', 'y.m')}) AS a, count(*) FILTER (WHERE x.m >= y.m) AS b FROM ix x, ix y GROUP BY x.m) SELECT min(a)::BIGINT AS parity_least, max(a)::BIGINT AS parity_most, min(b)::BIGINT AS triangular_least, max(b)::BIGINT AS triangular_most FROM c")
def symmetry_balance(spark, sf_dir):
    """Tasks a row by the parity rule and by the triangular one."""
    s = brand.indices(spark)
    out = None
    for name, check in (("parity", symmetry.parity), ("triangular", symmetry.triangular)):
        row = tasks.enumerate_tasks(s, check=check).groupBy("m").agg(F.count(F.lit(1)).alias("n")).agg(F.min("n").alias(f"{name}_least"), F.max("n").alias(f"{name}_most"))
        out = row if out is None else out.join(row)
    return out


@query("task_contribution", ALL + f", {_KEPT} SELECT kept.m, kept.n, count(*)::BIGINT AS quartets, sum(t.v)::BIGINT AS total FROM kept JOIN t ON t.i = kept.m AND t.j = p AND t.k = kept.n AND t.l = q GROUP BY kept.m, kept.n")
def task_contribution(spark, sf_dir):
    from quartets.operators import integrals

    kept = brand.kept_pairs(spark, sf_dir)
    rows = tasks.task_quartets(tasks.enumerate_tasks(brand.indices(spark)), kept)
    return rows.groupBy("m", "n").agg(F.count(F.lit(1)).alias("quartets"), F.sum(integrals.factorised(F.col("bra.b"), F.col("ket.b"))).alias("total"))


@query("task_cost_exact", ALL + f", {_KEPT} SELECT m, n, count(*)::BIGINT AS cost FROM kept GROUP BY m, n")
def task_cost_exact(spark, sf_dir):
    return brand.costs(spark, sf_dir).select("m", "n", "cost")


_TASKS = f"tk AS (SELECT x.m, y.m AS n FROM ix x JOIN ix y ON {_PAR_SQL('x.m', 'y.m')})"
_BLOCKS = "bl AS (SELECT m, n, m AS r, j AS c FROM tk JOIN sig ON i = m UNION SELECT m, n, n, j FROM tk JOIN sig ON i = n UNION SELECT m, n, a.j, b.j FROM tk JOIN sig a ON a.i = m JOIN sig b ON b.i = n)"


@query("task_region", f"{_S}, {_TASKS}, {_BLOCKS} SELECT m, n, count(*)::BIGINT AS blocks FROM bl GROUP BY m, n")
def task_region(spark, sf_dir):
    work = tasks.enumerate_tasks(brand.indices(spark)).withColumns({"tm": F.col("m"), "tn": F.col("n")})
    return tasks.task_region(work, sets(spark, sf_dir), "tm", "tn").groupBy(F.col("tm").alias("m"), F.col("tn").alias("n")).agg(F.count(F.lit(1)).alias("blocks"))


def _grid_sql(rows: str, cols: str) -> str:
    return f"(((m * {rows} - 1) // {N}) * {cols} + ((n * {cols} - 1) // {N}))::INT"


_W = f"tw AS (SELECT m, n, {_grid_sql('3', '2')} AS worker FROM tk)"
# what a worker fetches: the strips of its rows and columns and the whole rectangle of their neighbours
_RECT = "SELECT {w}, m AS r, j AS c FROM {t} JOIN sig ON i = m UNION SELECT {w}, n, j FROM {t} JOIN sig ON i = n UNION SELECT x.{w}, x.j, y.j FROM (SELECT DISTINCT {w}, j FROM {t} JOIN sig ON i = m) x JOIN (SELECT DISTINCT {w}, j FROM {t} JOIN sig ON i = n) y USING ({w})"
_WB = f"wb AS ({_RECT.format(w='worker', t='tw')})"


@query("worker_region", f"{_S}, {_TASKS}, {_BLOCKS}, {_W}, {_WB} SELECT worker, r AS row, c AS col FROM wb")
def worker_region(spark, sf_dir):
    work = tasks.grid(tasks.enumerate_tasks(brand.indices(spark)), N, 3, 2)
    return tasks.task_region(work, sets(spark, sf_dir), "worker").select("worker", "row", "col")


@query("region_reuse", f"{_S}, {_TASKS}, {_BLOCKS}, {_W}, {_WB}, one AS (SELECT worker, count(*) AS fetched, count(DISTINCT (m, n)) AS tasks FROM tw JOIN bl USING (m, n) GROUP BY worker), al AS (SELECT worker, count(*) AS blocks FROM wb GROUP BY worker) SELECT worker, tasks::BIGINT AS tasks, blocks::BIGINT AS blocks, round(fetched / blocks, 6) AS reuse FROM one JOIN al USING (worker)")
def region_reuse(spark, sf_dir):
    """Blocks that a worker's tasks would fetch alone, over those that it fetches once."""
    phi = sets(spark, sf_dir)
    work = tasks.grid(tasks.enumerate_tasks(brand.indices(spark)), N, 3, 2).withColumns({"tm": F.col("m"), "tn": F.col("n")})
    alone = tasks.task_region(work, phi, "worker", "tm", "tn").groupBy("worker").agg(F.count(F.lit(1)).alias("fetched"), F.countDistinct("tm", "tn").alias("tasks"))
    once = tasks.task_region(work, phi, "worker").groupBy("worker").agg(F.count(F.lit(1)).alias("blocks"))
    return alone.join(once, "worker").select("worker", "tasks", "blocks", F.round(F.col("fetched") / F.col("blocks"), 6).alias("reuse"))


@query("grid_partition_square", f"WITH {IDX}, {_TASKS} SELECT {_grid_sql('5', '5')} AS worker, count(*)::BIGINT AS tasks FROM tk GROUP BY 1")
def grid_partition_square(spark, sf_dir):
    return tasks.square_grid(tasks.enumerate_tasks(brand.indices(spark)), N, 25).groupBy("worker").agg(F.count(F.lit(1)).alias("tasks"))


@query("block_owner", f"WITH {brand._counts_sql('den')}, tk AS (SELECT i AS m, j AS n FROM den) SELECT {_grid_sql('3', '2')} AS owner, count(*)::BIGINT AS blocks FROM tk GROUP BY 1")
def block_owner(spark, sf_dir):
    owned = tasks.grid(brand.line_counts(spark, sf_dir).select(F.col("i").alias("m"), F.col("j").alias("n")), N, 3, 2)
    return owned.groupBy(F.col("worker").alias("owner")).agg(F.count(F.lit(1)).alias("blocks"))


# ---- volume, calls, schedules

_GRIDS = (1, 2, 3, 4)
_ONE_GRID = "SELECT {r2}::INT AS p, count(*) FILTER (WHERE kind = 'b')::DOUBLE * 16 / {r2} AS bytes, count(*) FILTER (WHERE kind = 'r')::DOUBLE / {r2} AS row_runs FROM (SELECT 'b' AS kind, w, r, c FROM ({rect}) UNION ALL SELECT 'r', w, j, NULL FROM {runs})"


def _sweep_sql(r: int) -> str:
    w = _grid_sql(str(r), str(r))
    ur = f"(SELECT DISTINCT {w} AS w, j FROM tk JOIN sig ON i = m)"
    return _ONE_GRID.format(r2=r * r, rect=_RECT.format(w="w", t=f"(SELECT {w} AS w, m, n FROM tk)"), runs=f"(SELECT w, j FROM {ur} a WHERE NOT EXISTS (SELECT 1 FROM {ur} b WHERE b.w = a.w AND b.j = a.j - 1))")


def _sweep(spark, sf_dir):
    """Per grid: mean bytes a worker fetches and flushes, mean runs of rows that it asks for."""
    phi, work, out = sets(spark, sf_dir), tasks.enumerate_tasks(brand.indices(spark)), None
    for r in _GRIDS:
        dealt = tasks.square_grid(work, N, r * r)
        blocks = tasks.task_region(dealt, phi, "worker").agg((F.count(F.lit(1)) * 16.0 / (r * r)).alias("bytes"))
        members = dealt.select("worker", "m").distinct().join(phi, "m").select("worker", "p").distinct()
        runs = tasks.islands(members, ["worker"], "p").agg((F.sum("runs") * 1.0 / (r * r)).alias("row_runs"))
        one = blocks.join(runs).select(F.lit(r * r).alias("p"), "bytes", "row_runs")
        out = one if out is None else out.unionByName(one)
    return out


_SWEEP = f"{_S}, {_TASKS}, {_BLOCKS}, sw AS (" + " UNION ALL ".join(_sweep_sql(r) for r in _GRIDS) + ")"
_QUEUE = f"qk AS (SELECT count(*) AS n FROM v x, v y, top WHERE x.i >= x.j AND y.i >= y.j AND (x.i > y.i OR (x.i = y.i AND x.j >= y.j)) AND x.v::DOUBLE * y.v::DOUBLE >= ({STRICT} * m) * ({STRICT} * m))"


@query("wl_volume", f"{_SWEEP}, {_QUEUE} SELECT p, 'new' AS algorithm, round(bytes, 6) AS bytes FROM sw UNION ALL SELECT p, 'queue', round(n * 96.0::DOUBLE / p, 6) FROM sw, qk")
def wl_volume(spark, sf_dir):
    """Mean bytes a worker moves: regions once in and out, or six blocks in and six out for each quartet."""
    grid = stored(_sweep(spark, sf_dir))
    n = pairs.unique_quartet_count(strict(spark, sf_dir))
    queue = grid.join(n).select("p", F.lit("queue").alias("algorithm"), F.round(F.col("kept") * 96.0 / F.col("p"), 6).alias("bytes"))
    return grid.select("p", F.lit("new").alias("algorithm"), F.round("bytes", 6).alias("bytes")).unionByName(queue)


@query("wl_calls", f"{_SWEEP}, {_QUEUE} SELECT p, 'new' AS algorithm, round(2 * row_runs, 6) AS calls FROM sw UNION ALL SELECT p, 'queue', round(n * 12.0::DOUBLE / p, 6) FROM sw, qk")
def wl_calls(spark, sf_dir):
    """Mean calls of a worker: one fetch and one flush a run of rows, or twelve a quartet."""
    grid = stored(_sweep(spark, sf_dir))
    n = pairs.unique_quartet_count(strict(spark, sf_dir))
    queue = grid.join(n).select("p", F.lit("queue").alias("algorithm"), F.round(F.col("kept") * 12.0 / F.col("p"), 6).alias("calls"))
    return grid.select("p", F.lit("new").alias("algorithm"), F.round(2 * F.col("row_runs"), 6).alias("calls")).unionByName(queue)


@query("comm_volume_queue", f"WITH {USE}, {_QUEUE} SELECT n::BIGINT AS quartets, (n * 96)::BIGINT AS bytes FROM qk")
def comm_volume_queue(spark, sf_dir):
    return pairs.unique_quartet_count(strict(spark, sf_dir)).select(F.col("kept").alias("quartets"), (F.col("kept") * 96).alias("bytes"))


@query("comm_calls_queue", f"WITH {USE}, {_QUEUE} SELECT (n * 12)::BIGINT AS calls FROM qk")
def comm_calls_queue(spark, sf_dir):
    return pairs.unique_quartet_count(strict(spark, sf_dir)).select((F.col("kept") * 12).alias("calls"))


_QT = "q AS (SELECT sig.i AS a, sig.j AS b, y.m AS c, CASE WHEN y.m = sig.i THEN sig.j ELSE y.m END AS last FROM sig, ix y WHERE sig.i >= sig.j AND y.m <= sig.i), qt AS (SELECT a, b, c, last, unnest(range(0, ceil(last / 5)::BIGINT))::INT AS chunk FROM q)"


def queue_work(spark, sf_dir, chunk=5):
    return tasks.queue_tasks(brand.indices(spark).withColumnRenamed("m", "a"), strict(spark, sf_dir).select(F.col("i").alias("a"), F.col("j").alias("b")), chunk=chunk)


@query("queue_tasks", f"{_S}, {_QT} SELECT row_number() OVER (ORDER BY a, b, c, chunk) - 1 AS task_id, a, b, c, chunk FROM qt")
def queue_tasks(spark, sf_dir):
    return tasks.numbered(queue_work(spark, sf_dir)).select(F.col("task_id").cast("long").alias("task_id"), "a", "b", "c", "chunk")


@query("queue_coarse", f"{_S}, {_QT} SELECT count(*)::BIGINT AS tasks, max(last)::INT AS most, round(avg(last), 6) AS mean FROM q")
def queue_coarse(spark, sf_dir):
    """A task for each triplet."""
    return queue_work(spark, sf_dir, None).agg(F.count(F.lit(1)).alias("tasks"), F.max("last").alias("most"), F.round(F.avg("last"), 6).alias("mean"))


@query("queue_accesses", f"{_S}, {_QT}, {_TASKS} SELECT 'queue' AS algorithm, (SELECT count(*) FROM qt)::BIGINT + 6 AS accesses UNION ALL SELECT 'new', max(c)::BIGINT FROM (SELECT count(*) AS c FROM tk GROUP BY {_grid_sql('3', '2')})")
def queue_accesses(spark, sf_dir):
    """Accesses of the one counter, with a last empty draw of each worker, and the most of any worker's own queue."""
    queue = queue_work(spark, sf_dir).agg((F.count(F.lit(1)) + 6).alias("accesses")).select(F.lit("queue").alias("algorithm"), "accesses")
    own = tasks.grid(tasks.enumerate_tasks(brand.indices(spark)), N, 3, 2).groupBy("worker").agg(F.count(F.lit(1)).alias("c")).agg(F.max("c").alias("accesses"))
    return queue.unionByName(own.select(F.lit("new").alias("algorithm"), "accesses"))


_COST = f"{_KEPT}, co AS (SELECT m, n, count(*) AS cost FROM kept GROUP BY m, n)"


@query("snake_schedule", ALL + f", {_COST}, d AS (SELECT cost, (row_number() OVER (ORDER BY cost DESC, m, n) - 1) % 12 AS turn FROM co) SELECT (CASE WHEN turn < 6 THEN turn ELSE 11 - turn END)::INT AS worker, count(*)::BIGINT AS tasks, sum(cost)::BIGINT AS busy FROM d GROUP BY 1")
def snake_schedule(spark, sf_dir):
    return schedule.snake(brand.costs(spark, sf_dir), 6)


@query("oversplit_balance", ALL + f", {_COST}, w AS (SELECT {_grid_sql('6', '4')} AS part, sum(cost) AS busy FROM co GROUP BY 1) SELECT count(*)::BIGINT AS parts, max(busy)::BIGINT AS most, round(max(busy) / avg(busy), 6) AS balance FROM w")
def oversplit_balance(spark, sf_dir):
    """Grid blocks cut in four, as idle executors would take them."""
    cut = tasks.oversplit(brand.costs(spark, sf_dir).drop("worker"), N, 3, 2, 2)
    by = cut.groupBy("worker", "sub").agg(F.sum("cost").alias("busy"))
    return by.agg(F.count(F.lit(1)).alias("parts"), F.max("busy").alias("most"), F.round(F.max("busy") / F.avg("busy"), 6).alias("balance"))


@query("wl_balance_static", ALL + f", {_COST}, " + ", ".join(f"b{r} AS (SELECT {r * r}::INT AS p, round(max(b) / (sum(b) / {r * r}), 6) AS balance FROM (SELECT sum(cost) AS b FROM co GROUP BY {_grid_sql(str(r), str(r))}))" for r in _GRIDS) + " " + " UNION ALL ".join(f"SELECT * FROM b{r}" for r in _GRIDS))
def wl_balance_static(spark, sf_dir):
    costs, out = stored(brand.costs(spark, sf_dir).drop("worker")), None
    for r in _GRIDS:
        busy = tasks.square_grid(costs, N, r * r).groupBy("worker").agg(F.sum("cost").alias("b"))
        one = busy.agg(F.round(F.max("b") / (F.sum("b") / (r * r)), 6).alias("balance")).select(F.lit(r * r).alias("p"), "balance")
        out = one if out is None else out.unionByName(one)
    return out


@query("wl_balance_steal")
def wl_balance_steal(spark, sf_dir):
    """Load balance with stealing by number of workers: p, balance, mean victims."""
    costs, out = stored(brand.costs(spark, sf_dir).drop("worker")), None
    for r in _GRIDS:
        runs = schedule.stealing(tasks.square_grid(costs, N, r * r), r, r)
        one = runs.agg((F.max("finish") / F.avg("finish")).alias("balance"), F.avg("victims").alias("victims")).select(F.lit(r * r).alias("p"), "balance", "victims")
        out = one if out is None else out.unionByName(one)
    return out


@query("ablation_grid")
def ablation_grid(spark, sf_dir):
    """Schedules by exact and estimated costs: policy, makespan over the mean work of a worker."""
    exact = stored(brand.costs(spark, sf_dir))
    guess = brand.task_cost(spark, sf_dir).withColumnRenamed("candidates", "guess")
    both, out = stored(exact.join(guess, ["m", "n"])), None
    mean = F.broadcast(exact.agg((F.sum("cost") / 6).alias("mean")))  # one row
    by_guess = schedule.snake(both.select("m", "n", F.col("guess").alias("cost")), 6)
    for name, run in (("static", schedule.static_only(exact).select(F.col("busy").alias("finish"))), ("snake exact", schedule.snake(exact, 6).select(F.col("busy").alias("finish"))), ("snake estimated", by_guess.select((F.col("busy") * F.lit(1)).alias("finish"))), ("steal", schedule.stealing(exact, 3, 2).select("finish")), ("queue", schedule.central_queue(exact, 6, order=["m", "n"]).select("finish"))):
        one = run.agg(F.max("finish").cast("double").alias("finish"), F.avg("finish").alias("average")).join(mean).select(F.lit(name).alias("policy"), F.when(F.lit(name) == "snake estimated", F.col("finish") / F.col("average")).otherwise(F.col("finish") / F.col("mean")).alias("balance"))
        out = one if out is None else out.unionByName(one)
    return out


# ---- measures of a trace of completions

_TRACE = "tr AS (SELECT (user_id % 12)::BIGINT AS worker, sum(value) AS busy, count(*) AS n FROM events GROUP BY 1)"


@query("run_summary", f"WITH {_TRACE} SELECT round(avg(busy), 4) AS mean, round(max(busy), 4) AS longest, sum(n)::BIGINT AS tasks FROM tr")
def run_summary(spark, sf_dir):
    w = table(spark, sf_dir, "events").groupBy(F.pmod("user_id", F.lit(12))).agg(F.sum("value").alias("busy"), F.count(F.lit(1)).alias("n"))
    return w.agg(F.round(F.avg("busy"), 4).alias("mean"), F.round(F.max("busy"), 4).alias("longest"), F.sum("n").alias("tasks"))


@query("overhead_split", "WITH tr AS (SELECT user_id % 12 AS worker, sum(value) FILTER (WHERE event_type <> 'error') AS comp, sum(value) AS total FROM events GROUP BY 1) SELECT round(avg(comp), 4) AS t_comp, round(max(total) - avg(comp), 4) AS t_ov FROM tr")
def overhead_split(spark, sf_dir):
    """Computation (all but errors) and overhead: what is left of the longest worker's time."""
    own = F.sum(F.when(F.col("event_type") != "error", F.col("value"))).alias("comp")
    w = table(spark, sf_dir, "events").groupBy(F.pmod("user_id", F.lit(12))).agg(own, F.sum("value").alias("total"))
    return w.agg(F.round(F.avg("comp"), 4).alias("t_comp"), F.round(F.max("total") - F.avg("comp"), 4).alias("t_ov"))


# ---- the analytic model

#: Parameters of the model study (bandwidth in elements a second).
GIVEN = {"n": 300, "a": 2.3, "b": 10, "q": 8, "s": 3.8, "t_int": 4.76e-6, "beta": 625e6}
_P = (1, 4, 16, 64, 256, 1024)
_GIVEN = "g AS (SELECT " + ", ".join(f"{v}::DOUBLE AS {k}" for k, v in GIVEN.items()) + ")"
_MODEL = f"{_GIVEN}, pp AS (SELECT unnest({list(_P)})::DOUBLE AS p)"


def params(spark, ps=_P):
    rows = spark.range(1).select(F.explode(F.array(*[F.lit(x).cast("long") for x in ps])).alias("p"))
    return rows.select("p", *[F.lit(v).cast("double").alias(k) for k, v in GIVEN.items()])


@query("model_tcomp", f"WITH {_MODEL} SELECT p::BIGINT AS p, round(t_int * b * b * n * n / (8 * p) * a * a, 6) AS printed, round(t_int * b * b * n * n / (8 * p) * a * a * a * a, 6) AS whole FROM pp, g")
def model_tcomp(spark, sf_dir):
    """By the printed count of integrals in a quartet and by all of them."""
    two = costmodel.model(params(spark)).select("p", F.round("t_comp", 6).alias("printed"))
    return two.join(costmodel.model(params(spark), eri_power=4).select("p", F.round("t_comp", 6).alias("whole")), "p")


@query("model_volume", f"WITH {_MODEL} SELECT p::BIGINT AS p, round(4 * a * a * b * n * n / p, 4) AS strips, round(4 * a * a * b * n / sqrt(p), 4) AS strips_once, round(2 * a * a * pow(q + n / sqrt(p) * (b - q), 2), 4) AS blocks FROM pp, g")
def model_volume(spark, sf_dir):
    one = costmodel.model(params(spark)).select("p", F.round("v1", 4).alias("strips"), F.round("v2", 4).alias("blocks"))
    return one.join(costmodel.model(params(spark), strip_reuse=True).select("p", F.round("v1", 4).alias("strips_once")), "p")


@query("model_sequential", f"WITH {_GIVEN} SELECT round(t_int * b * b * n * n / 8 * a * a, 8) AS seconds FROM g")
def model_sequential(spark, sf_dir):
    return costmodel.model(params(spark, (1,))).select(F.round("t_comp", 8).alias("seconds"))


_RATIO = "(1 + s) * (4 * a * a * b * nn * nn / p + 2 * a * a * pow(q + nn / sqrt(p) * (b - q), 2)) / beta / (t_int * b * b * nn * nn / (8 * p) * a * a)"


@query("model_isoefficiency", f"WITH {_MODEL} SELECT p::BIGINT AS p, round({_RATIO}, 8) AS ratio FROM (SELECT *, n * sqrt(p) AS nn FROM pp, g)")
def model_isoefficiency(spark, sf_dir):
    """The ratio of communication to computation stays as it is where shells grow as the root of p."""
    grown = params(spark).withColumn("n", F.col("n") * F.sqrt("p"))
    return costmodel.model(grown).select("p", F.round("ratio", 8).alias("ratio"))


@query("model_critical_tint", f"WITH {_GIVEN} SELECT round(t_int * r * 1e6, 8) AS critical_us, round(1 / r, 6) AS speedup_until FROM (SELECT t_int, {_RATIO} AS r FROM (SELECT *, n AS nn, n * n AS p FROM g))")
def model_critical_tint(spark, sf_dir):
    out = costmodel.critical_tint(params(spark, (1,)))
    return out.select(F.round(F.col("critical_t_int") * 1e6, 8).alias("critical_us"), F.round("speedup_until", 6).alias("speedup_until"))


_FIT = "ft AS (SELECT (SELECT avg(c) FROM (SELECT count(*) AS c FROM sig GROUP BY i)) AS b, (SELECT count(*) FROM sig y JOIN sig z ON y.j = z.j AND z.i = y.i + 1) / 25.0::DOUBLE AS q)"


def fit(spark, sf_dir):
    """Neighbours and shared neighbours of a shell, from the data."""
    return pairs.phi_stats(sets(spark, sf_dir)).agg(F.avg("size").alias("b"), F.avg("shared").alias("q"))


@query("model_parameters", f"{_S}, {_FIT} SELECT 1.0::DOUBLE AS a, round(b, 8) AS b, round(q, 8) AS q FROM ft")
def model_parameters(spark, sf_dir):
    return fit(spark, sf_dir).select(F.lit(1.0).alias("a"), F.round("b", 8).alias("b"), F.round("q", 8).alias("q"))


@query("model_gap", f"{_S}, {_FIT}, {_TASKS}, {_BLOCKS} SELECT p, round(2 * pow(q + 25 / sqrt(p) * (b - q), 2), 6) AS predicted, round(counted, 6) AS counted FROM ft, (" + " UNION ALL ".join(f"SELECT {r * r}::INT AS p, count(*)::DOUBLE * 2 / {r * r} AS counted FROM (SELECT DISTINCT w, a.j AS x, b.j AS y FROM (SELECT {_grid_sql(str(r), str(r))} AS w, m, n FROM tk) JOIN sig a ON a.i = m JOIN sig b ON b.i = n)" for r in _GRIDS) + ")")
def model_gap(spark, sf_dir):
    """The union block by the model and as counted, in elements fetched and flushed by a worker."""
    phi, work, out = sets(spark, sf_dir), tasks.enumerate_tasks(brand.indices(spark)), None
    guess = F.broadcast(fit(spark, sf_dir))  # one row
    for r in _GRIDS:
        dealt = tasks.square_grid(work, N, r * r)
        left = dealt.join(phi, "m").select("worker", "n", F.col("p").alias("x"))
        block = left.join(phi.select(F.col("m").alias("n"), F.col("p").alias("y")), "n").select("worker", "x", "y").distinct()
        side = F.col("q") + 25.0 / r * (F.col("b") - F.col("q"))
        one = block.agg((F.count(F.lit(1)) * 2.0 / (r * r)).alias("c")).join(guess).select(F.lit(r * r).alias("p"), F.round(2 * side * side, 6).alias("predicted"), F.round("c", 6).alias("counted"))
        out = one if out is None else out.unionByName(one)
    return out


@query("stored_eri_bytes", "SELECT n::BIGINT AS n, ((n * (n + 1) // 2) * (n * (n + 1) // 2 + 1) // 2 * 8)::BIGINT AS bytes FROM (SELECT unnest([100, 250, 396, 1464, 2410])::BIGINT AS n)")
def stored_eri_bytes(spark, sf_dir):
    """What it would take to store all integrals."""
    rows = spark.range(1).select(F.explode(F.array(*[F.lit(x).cast("long") for x in (100, 250, 396, 1464, 2410)])).alias("n"))
    return rows.select("n", F.expr("(n * (n + 1) div 2) * (n * (n + 1) div 2 + 1) div 2 * 8").alias("bytes"))


# ---- matrix algebra

_D = brand._D + ", hc AS (SELECT x.m AS i, y.m AS j, (-(x.m + y.m))::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 1), lo AS (SELECT * FROM den WHERE i >= j)"


def lower(spark):
    return brand.density(spark).where("i >= j")


@query("matrix_transpose", _D + " SELECT j AS i, i AS j, v FROM lo")
def matrix_transpose(spark, sf_dir):
    return linalg.transpose(lower(spark))


@query("matrix_axpy", _D + " SELECT i, j, sum(v)::DOUBLE AS v FROM (SELECT i, j, 2 * v AS v FROM den UNION ALL SELECT i, j, -3 * v FROM hc) GROUP BY i, j")
def matrix_axpy(spark, sf_dir):
    return linalg.axpy((2.0, brand.density(spark)), (-3.0, brand.core(spark)))


_FLAGS = f"WITH {brand._counts_sql('den', 'R')}, {brand._counts_sql('hc', 'A')}, lo AS (SELECT * FROM den WHERE i >= j)"


@query("congruence", _FLAGS + ", fx AS (SELECT hc.i, lo.j, sum(hc.v * lo.v) AS v FROM hc JOIN lo ON hc.j = lo.i GROUP BY ALL) SELECT lo.j AS i, fx.j, sum(lo.v * fx.v)::BIGINT AS v FROM lo JOIN fx ON lo.i = fx.i GROUP BY ALL")
def congruence(spark, sf_dir):
    x = stored(brand.line_counts(spark, sf_dir, "R").where("i >= j"))
    return linalg.congruence(x, brand.line_counts(spark, sf_dir, "A"))


@query("density_from_c", _D + " SELECT a.i, b.i AS j, sum(a.v * b.v)::BIGINT AS v FROM lo a JOIN lo b ON a.j = b.j WHERE a.j <= 5 GROUP BY ALL")
def density_from_c(spark, sf_dir):
    return linalg.density_from_c(lower(spark), 5, first=1)


@query("density_delta", _FLAGS + " SELECT max(abs(v))::DOUBLE AS largest, sqrt(sum(v::DOUBLE * v)) AS frobenius FROM (SELECT i, j, sum(v) AS v FROM (SELECT i, j, v FROM den UNION ALL SELECT i, j, -v FROM hc) GROUP BY i, j)")
def density_delta(spark, sf_dir):
    return linalg.delta(brand.line_counts(spark, sf_dir, "R"), brand.line_counts(spark, sf_dir, "A"))


@query("blocks_roundtrip", brand._LINE_D + " SELECT i::BIGINT AS i, j::BIGINT AS j, v::DOUBLE AS v FROM den")
def blocks_roundtrip(spark, sf_dir):
    return linalg.from_blocks(linalg.to_blocks(brand.line_counts(spark, sf_dir), N, 7, first=1), 7, first=1)


@query("block_matmul", brand._LINE_D + " SELECT i::BIGINT AS i, j::BIGINT AS j, v::DOUBLE AS v FROM d2 WHERE v <> 0")
def block_matmul(spark, sf_dir):
    a = stored(linalg.to_blocks(brand.line_counts(spark, sf_dir), N, 7, first=1))
    return linalg.from_blocks(linalg.block_matmul(a, a), 7, first=1)


@query("fock_matrix", ALL + "SELECT i, j, sum(v)::DOUBLE AS v FROM (SELECT i, j, v::DOUBLE AS v FROM hc UNION ALL SELECT i, j, 2 * v FROM cj UNION ALL SELECT i, j, -0.5::DOUBLE * v FROM ck) GROUP BY ALL")
def fock_matrix(spark, sf_dir):
    """With half of the exchange."""
    both = stored(contraction.gathered(contraction.six_blocks(brand.quartets(spark, sf_dir), brand.density(spark))))
    h = brand.core(spark).select("i", "j", F.col("v").cast("double").alias("v"))
    out = contraction.fock(h, both.select("i", "j", F.col("coulomb").alias("v")), both.select("i", "j", F.col("exchange").alias("v")), exchange_scale=0.5)
    return out.select("i", "j", F.col("v").cast("double").alias("v"))


_PUR = _D + """, p1 AS (SELECT i, j, v / 64.0::DOUBLE AS v FROM den), p2 AS (SELECT a.i, b.j, sum(a.v * b.v) AS v FROM p1 a JOIN p1 b ON a.j = b.i GROUP BY ALL), p3 AS (SELECT a.i, b.j, sum(a.v * b.v) AS v FROM p2 a JOIN p1 b ON a.j = b.i GROUP BY ALL),
tr AS (SELECT (t2 - t3) / (t1 - t2) AS c FROM (SELECT (SELECT sum(v) FROM p1 WHERE i = j) AS t1, (SELECT sum(v) FROM p2 WHERE i = j) AS t2, (SELECT sum(v) FROM p3 WHERE i = j) AS t3))"""


@query("purify_step", _PUR + " SELECT i, j, round(sum(CASE WHEN c >= 0.5 THEN CASE k WHEN 2 THEN (1 + 1 / c) * v WHEN 3 THEN -v / c ELSE 0 END ELSE CASE k WHEN 1 THEN (1 - 2 * c) WHEN 2 THEN (1 + c) ELSE -1 END / (1 - c) * v END), 8) AS v FROM (SELECT 1 AS k, * FROM p1 UNION ALL SELECT 2, * FROM p2 UNION ALL SELECT 3, * FROM p3), tr GROUP BY i, j")
def purify_step(spark, sf_dir):
    """One step of the canonical polynomial."""
    d = stored(brand.density(spark).select("i", "j", (F.col("v") / 64.0).alias("v")))
    d2 = stored(linalg.matmul(d, d))
    d3 = stored(linalg.matmul(d2, d))
    out = linalg.canonical_step(d, d2, d3, *linalg.traces(d, d2, d3))
    return out.select("i", "j", F.round("v", 8).alias("v"))


@query("fock_invariants", ALL + f", f AS ({FOCK}) SELECT max(abs(f.v - g.v))::BIGINT AS asymmetry, sum(f.v) FILTER (WHERE f.i = f.j)::BIGINT AS trace FROM f JOIN f g ON g.i = f.j AND g.j = f.i")
def fock_invariants(spark, sf_dir):
    f = stored(brand.exact_fock_of(spark, brand.quartets(spark, sf_dir)).select("i", "j", F.col("v").cast(contraction.WHOLE).alias("v")))
    both = f.join(linalg.transpose(f).withColumnRenamed("v", "w"), ["i", "j"])
    gap = F.abs(F.col("v") - F.col("w")).cast(contraction.WHOLE)
    return brand.totals(both.agg(F.max(gap).alias("asymmetry"), F.sum(F.when(F.col("i") == F.col("j"), F.col("v"))).alias("trace")))
