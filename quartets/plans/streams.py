"""Streams over the event trace, user-defined functions and grouped maps, each with its SQL where there is one."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F

from quartets.operators import integrals, schedule, tasks
from quartets.plans import brand
from quartets.plans.brand import ALL, IDX
from quartets.plans.points import _F0
from quartets.registry import query
from quartets.sources.tables import table
from quartets.streaming import rates


@query("stream_tumbling", "SELECT time_bucket(INTERVAL '1 hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return rates.drain(rates.windowed(rates.events(spark, sf_dir), "1 hour")).where(F.col("event_type") != rates.LAST)


@query("stream_sliding", "SELECT start, event_type, count(*) AS n FROM (SELECT event_type, time_bucket(INTERVAL '30 minutes', ts) - k * INTERVAL '30 minutes' AS start FROM events, (SELECT unnest([0, 1]) AS k)) GROUP BY 1, 2")
def stream_sliding(spark, sf_dir):
    return rates.drain(rates.windowed(rates.events(spark, sf_dir), "1 hour", "30 minutes")).where(F.col("event_type") != rates.LAST)


@query("stream_session", "SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def stream_session(spark, sf_dir):
    return rates.drain(rates.sessions(rates.events(spark, sf_dir), "2 hours")).where("user_id is not null")


@query("stream_dedup", "SELECT event_id, event_type FROM events")
def stream_dedup(spark, sf_dir):
    """Each file comes twice, each event counts once."""
    return rates.drain(rates.once(rates.events(spark, sf_dir, times=2))).where("event_id is not null")


@query("stream_static_join", "SELECT ((user_id % 12) // 4)::INT AS prow, count(*)::BIGINT AS n FROM events GROUP BY 1")
def stream_static_join(spark, sf_dir):
    """The trace joined with the table of the worker grid."""
    k = F.col("id")
    workers = spark.range(12).select(k.alias("worker"), F.floor(k / 4).cast("int").alias("prow"))
    named = rates.events(spark, sf_dir).where("user_id is not null").withColumn("worker", F.pmod("user_id", F.lit(12)))
    return rates.drain(named.join(F.broadcast(workers), "worker").select("prow", "event_id")).groupBy("prow").agg(F.count(F.lit(1)).alias("n"))  # 12 rows


@query("stream_interval", "SELECT e.event_id AS first, f.event_id AS second FROM events e JOIN events f ON e.user_id = f.user_id AND f.ts > e.ts AND f.ts <= e.ts + INTERVAL 30 MINUTE WHERE e.event_type = 'error'")
def stream_interval(spark, sf_dir):
    return rates.drain(rates.followed(rates.events(spark, sf_dir), rates.events(spark, sf_dir), 30))


@query("stream_state", "SELECT (user_id % 12)::BIGINT AS worker, count(*)::BIGINT AS tasks, round(sum(value), 4) AS cost FROM events GROUP BY 1")
def stream_state(spark, sf_dir):
    """The last state of each worker after all batches."""
    rows = rates.drain(rates.running_cost(rates.events(spark, sf_dir)), "update")
    return rows.groupBy("worker").agg(F.max(F.struct("tasks", "cost")).alias("s")).select("worker", "s.tasks", F.round("s.cost", 4).alias("cost"))


@query("udf_boys", f"SELECT n, round({_F0}, 8) AS f0 FROM (SELECT n, n * 0.25::DOUBLE AS t FROM (SELECT unnest(range(0, 200)) AS n))")
def udf_boys(spark, sf_dir):
    """The Boys function as an Arrow function, for comparison with the column form."""

    @F.pandas_udf("double")
    def boys(t: pd.Series) -> pd.Series:
        import numpy as np

        x = t.to_numpy()
        low = np.minimum(x, integrals.SPLIT)
        acc = np.ones(len(x))
        for k in range(integrals.TERMS - 1, 0, -1):
            acc = 1 + acc * (2.0 / (2 * k + 1)) * low
        return pd.Series(np.where(x < integrals.SPLIT, np.exp(-low) * acc, 0.5 * np.sqrt(np.pi / np.maximum(x, 1e-300))))

    return spark.range(200).select(F.col("id").alias("n"), F.round(boys(F.col("id") * 0.25), 8).alias("f0"))


@query("udaf_block_sum", "SELECT label, round(sum(embedding[1]::DOUBLE), 6) AS first, round(sum(embedding[64]::DOUBLE), 6) AS last FROM embeddings GROUP BY label")
def udaf_block_sum(spark, sf_dir):
    """The sum of arrays, element by element, by a grouped aggregate over partial sums of bounded groups."""

    @F.pandas_udf("array<double>")
    def add(rows: pd.Series) -> list:
        import numpy as np

        return np.sum(np.stack(rows.to_numpy()).astype(float), axis=0).tolist()

    part = table(spark, sf_dir, "embeddings").groupBy("label", F.pmod(F.xxhash64("vec_id"), F.lit(16)).alias("s")).agg(add("embedding").alias("e"))
    whole = part.groupBy("label").agg(add("e").alias("e"))
    return whole.select("label", F.round(F.col("e")[0], 6).alias("first"), F.round(F.col("e")[63], 6).alias("last"))


@query("udtf_images", ALL + "SELECT i, j, count(*)::BIGINT AS n, sum(v)::BIGINT AS total FROM t GROUP BY ALL")
def udtf_images(spark, sf_dir):
    """The images of integrals by a table function in a lateral join."""
    from pyspark.sql.functions import udtf

    class Images:
        def eval(self, i: int, j: int, k: int, l: int):  # noqa: E741
            half = {(i, j, k, l), (j, i, k, l), (i, j, l, k), (j, i, l, k)}
            yield from sorted(half | {(c, d, a, b) for a, b, c, d in half})

    spark.udtf.register("images_of", udtf(Images, returnType="a int, b int, c int, d int"))
    rows = brand.quartets(spark, sf_dir)
    found = spark.sql("SELECT t.a AS i, t.b AS j, v FROM {rows}, LATERAL images_of(i, j, k, l) t", rows=rows)
    return found.groupBy("i", "j").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("total"))


@query("udtf_quartets", f"WITH {IDX}, par AS (SELECT x.m AS a, y.m AS b FROM ix x JOIN ix y ON {brand._PAR_SQL('x.m', 'y.m')}) SELECT t.a AS m, t.b AS n, count(*)::BIGINT AS quartets FROM par t JOIN par x ON x.a = t.a JOIN par y ON y.a = t.b WHERE t.a <> t.b OR {brand._PAR_SQL('x.b', 'y.b')} GROUP BY t.a, t.b")
def udtf_quartets(spark, sf_dir):
    """The quartets of a task by a table function; counted."""
    from pyspark.sql.functions import udtf

    class Quartets:
        def eval(self, m: int, n: int, size: int):
            def ok(a, b):
                return ((a + b) % 2 == 0) == (a >= b)

            if ok(m, n):
                for p in filter(lambda p: ok(m, p), range(1, size + 1)):
                    for q in range(1, size + 1):
                        if ok(n, q) and (m != n or ok(p, q)):
                            yield p, q

    spark.udtf.register("quartets_of", udtf(Quartets, returnType="p int, q int"))
    work = tasks.enumerate_tasks(brand.indices(spark))
    rows = spark.sql("SELECT m, n, t.p FROM {work}, LATERAL quartets_of(m, n, 25) t", work=work)
    return rows.groupBy("m", "n").agg(F.count(F.lit(1)).alias("quartets"))


@query("grouped_schedule")
def grouped_schedule(spark, sf_dir):
    """The central queue simulated for several numbers of workers, a group each: workers, makespan, draws."""
    costs = brand.costs(spark, sf_dir).select("m", "n", "cost")
    runs = costs.withColumn("p", F.explode(F.array(*map(F.lit, (1, 4, 16, 64)))))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p = int(pdf["p"].iloc[0])
        done = schedule.drawn(pdf.sort_values(["m", "n"])["cost"].tolist(), p, 1.0)
        return pd.DataFrame({"p": [p], "makespan": [done["finish"].max()], "draws": [int(done["draws"].sum())]})

    return runs.groupBy("p").applyInPandas(run, "p int, makespan double, draws long")


@query("cogroup_prefetch", brand.PAIRS + f", {IDX}, den AS (SELECT x.m AS i, y.m AS j, (1 + (x.m * y.m) % 3)::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 4), {brand._REGION[len(IDX) + 2 :]} SELECT worker, (SELECT count(*) FROM tk k WHERE k.worker = r.worker)::BIGINT AS tasks, count(*)::BIGINT AS fetched, sum(v)::BIGINT AS total FROM region r JOIN den ON i = row AND j = col GROUP BY worker")
def cogroup_prefetch(spark, sf_dir):
    """The tasks of a worker meet the density blocks of its region in one group: what is fetched once."""
    work = tasks.grid(tasks.enumerate_tasks(brand.indices(spark)), brand.N, brand.ROWS, brand.COLS)
    region = tasks.task_region(work, brand.neighbours(spark, sf_dir), "worker")
    local = region.join(brand.density(spark).withColumnsRenamed({"i": "row", "j": "col"}), ["row", "col"]).select(F.col("worker").alias("owner"), "v")

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        worker = (a.column("worker") if a.num_rows else b.column("owner"))[0].as_py()
        return pa.table({"worker": pa.array([worker], pa.int32()), "tasks": [a.num_rows], "fetched": [b.num_rows], "total": [sum(b.column("v").to_pylist())]})

    return work.groupBy("worker").cogroup(local.groupBy("owner")).applyInArrow(run, "worker int, tasks long, fetched long, total long")
