"""The analytic model of computation and communication; one row of parameters in, columns out."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def model(params: DataFrame, *, eri_power: int = 2, strip_reuse: bool = False) -> DataFrame:
    """params (n, p, a, b, q, s, t_int, beta) with t_comp, v1, v2, volume, t_comm, ratio, efficiency.

    n shells of mean size a with b neighbours, q shared by successive shells, s victims for each of p
    workers, beta elements a second. eri_power 2 is the printed count of integrals in a quartet, 4 the
    full one; strip_reuse counts a strip once for each worker instead of once for each task.
    """
    a, b, q, n, p = (F.col(c).cast("double") for c in ("a", "b", "q", "n", "p"))
    t_comp = F.col("t_int") * b * b * n * n / (8 * p) * F.pow(a, F.lit(float(eri_power)))
    v1 = 4 * a * a * b * (n / F.sqrt(p) if strip_reuse else n * n / p)
    side = q + n / F.sqrt(p) * (b - q)
    out = params.withColumns({"t_comp": t_comp, "v1": v1, "v2": 2 * a * a * side * side})
    out = out.withColumn("volume", (1 + F.col("s")) * (F.col("v1") + F.col("v2"))).withColumn("t_comm", F.col("volume") / F.col("beta"))
    return out.withColumn("ratio", F.col("t_comm") / F.col("t_comp")).withColumn("efficiency", 1 / (1 + F.col("ratio")))


def critical_tint(params: DataFrame, **options) -> DataFrame:
    """The integral time at which communication equals computation with one task for each worker, and how far off it is."""
    at = model(params.withColumn("p", F.col("n").cast("double") * F.col("n")), **options)
    return at.select(*[c for c in params.columns if c != "p"], (F.col("t_int") * F.col("ratio")).alias("critical_t_int"), (1 / F.col("ratio")).alias("speedup_until"))
