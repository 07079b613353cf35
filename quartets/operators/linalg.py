"""Matrices as rows (i, j, v): products, traces, norms and density purification."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.sources.tables import kept


def matmul(a: DataFrame, b: DataFrame) -> DataFrame:
    """A product by one equi-join on the inner index and one aggregation with partial sums."""
    right = b.select(F.col("i").alias("k"), "j", F.col("v").alias("w"))
    return a.select("i", F.col("j").alias("k"), "v").join(right, "k").groupBy("i", "j").agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def axpy(*terms: tuple[float, DataFrame]) -> DataFrame:
    rows = None
    for c, m in terms:
        part = m.select("i", "j", (F.col("v") * c).alias("v"))
        rows = part if rows is None else rows.unionByName(part)
    return rows.groupBy("i", "j").agg(F.sum("v").alias("v"))


def transpose(a: DataFrame) -> DataFrame:
    return a.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")


def trace(a: DataFrame) -> DataFrame:
    return a.where("i = j").agg(F.sum("v").alias("trace"))


def norms(a: DataFrame) -> DataFrame:
    return a.agg(F.sqrt(F.sum(F.col("v").cast("double") * F.col("v"))).alias("frobenius"), F.max(F.abs("v")).cast("double").alias("largest"))


def gershgorin(a: DataFrame) -> DataFrame:
    """Bounds of all eigenvalues of a symmetric matrix."""
    rows = a.groupBy("i").agg(F.sum(F.when(F.col("i") == F.col("j"), F.col("v")).otherwise(0.0)).alias("c"), F.sum(F.when(F.col("i") != F.col("j"), F.abs("v")).otherwise(0.0)).alias("r"))
    return rows.agg(F.min(F.col("c") - F.col("r")).cast("double").alias("low"), F.max(F.col("c") + F.col("r")).cast("double").alias("high"))


def mcweeny(d: DataFrame) -> DataFrame:
    """3 D^2 - 2 D^3."""
    d2 = matmul(d, d)
    return axpy((3.0, d2), (-2.0, matmul(d2, d)))


def congruence(x: DataFrame, f: DataFrame) -> DataFrame:
    """X^T F X."""
    return matmul(transpose(x), matmul(f, x))


def density_from_c(c: DataFrame, occupied: int, *, first: int = 0) -> DataFrame:
    """C C^T of the columns first .. first + occupied - 1."""
    part = c.where((F.col("j") >= first) & (F.col("j") < first + occupied))
    return matmul(part, transpose(part))


def delta(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: the greatest change of an element and the Frobenius norm of a - b."""
    d = axpy((1.0, a), (-1.0, b))
    return d.agg(F.coalesce(F.max(F.abs("v")), F.lit(0.0)).alias("largest"), F.sqrt(F.coalesce(F.sum(F.col("v") * F.col("v")), F.lit(0.0))).alias("frobenius"))


def to_blocks(a: DataFrame, n: int, size: int, *, first: int = 0) -> DataFrame:
    """bi, bj, rows, cols, data (by rows) of the blocks that hold an element."""
    i, j = F.col("i") - first, F.col("j") - first
    bi, bj = F.floor(i / size).cast("int"), F.floor(j / size).cast("int")
    rows = a.select(bi.alias("bi"), bj.alias("bj"), F.least(F.lit(size), n - bi * size).cast("int").alias("rows"), F.least(F.lit(size), n - bj * size).cast("int").alias("cols"), (i % size).cast("int").alias("r"), (j % size).cast("int").alias("c"), F.col("v").cast("double").alias("v"))
    put = F.map_from_entries(F.collect_list(F.struct((F.col("r") * F.col("cols") + F.col("c")).alias("k"), "v")))  # size * size entries at most
    full = rows.groupBy("bi", "bj", "rows", "cols").agg(put.alias("m"))
    data = F.transform(F.sequence(F.lit(0), F.col("rows") * F.col("cols") - 1), lambda k: F.coalesce(F.try_element_at("m", k), F.lit(0.0)))
    return full.select("bi", "bj", "rows", "cols", data.alias("data"))


def from_blocks(blocks: DataFrame, size: int, *, first: int = 0) -> DataFrame:
    """i, j, v of the elements that are not zero."""
    one = blocks.select("bi", "bj", "cols", F.posexplode("data").alias("k", "v")).where("v <> 0")
    return one.select((F.col("bi") * size + F.floor(F.col("k") / F.col("cols")) + first).cast("long").alias("i"), (F.col("bj") * size + F.col("k") % F.col("cols") + first).cast("long").alias("j"), "v")


def block_matmul(a: DataFrame, b: DataFrame) -> DataFrame:
    """The product of block matrices as blocks: blocks meet on the inner index, products are added element by element."""
    right = b.select(F.col("bi").alias("bk"), "bj", F.col("cols").alias("width"), F.col("data").alias("other"))
    both = a.select("bi", F.col("bj").alias("bk"), "rows", F.col("cols").alias("inner"), "data").join(right, "bk").select("bi", "bj", "rows", "inner", "width", "data", "other")

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for t in batches:
            out = []
            for k in range(t.num_rows):
                rows, inner, width = (t.column(c)[k].as_py() for c in (2, 3, 4))
                x, y = (np.asarray(t.column(c)[k].values) for c in (5, 6))
                out.append((x.reshape(rows, inner) @ y.reshape(inner, width)).ravel())
            yield pa.RecordBatch.from_arrays([t.column(0), t.column(1), t.column(2), t.column(4), pa.array(out, pa.list_(pa.float64()))], names=["bi", "bj", "rows", "cols", "data"])

    parts = both.mapInArrow(run, "bi int, bj int, rows int, cols int, data array<double>")
    sums = parts.select("bi", "bj", "rows", "cols", F.posexplode("data").alias("k", "v")).groupBy("bi", "bj", "rows", "cols", "k").agg(F.sum("v").alias("v"))
    whole = sums.groupBy("bi", "bj", "rows", "cols").agg(F.array_sort(F.collect_list(F.struct("k", "v"))).alias("d"))
    return whole.select("bi", "bj", "rows", "cols", F.transform("d", lambda x: x["v"]).alias("data"))


def eigen(m: DataFrame) -> DataFrame:
    """Eigenvectors of a symmetric matrix as columns (i, j, v) and their eigenvalues w, j from 0 by rising w.

    One task holds the matrix: for up to some thousand functions; beyond, purify.
    """

    def run(pdf):
        import numpy as np
        import pandas as pd

        ids = np.unique(np.concatenate((pdf["i"], pdf["j"])))
        a = np.zeros((len(ids), len(ids)))
        a[np.searchsorted(ids, pdf["i"]), np.searchsorted(ids, pdf["j"])] = pdf["v"]
        w, u = np.linalg.eigh(a)
        n = len(ids)
        return pd.DataFrame({"i": np.repeat(ids, n), "j": np.tile(np.arange(n), n), "v": u.ravel(), "w": np.tile(w, n)})

    return m.groupBy(F.lit(0).alias("_one")).applyInPandas(lambda pdf: run(pdf), "i long, j long, v double, w double")


def transform_x(s: DataFrame, *, drop: float = 1e-8) -> DataFrame:
    """X = U diag(w^-1/2), so that X^T S X = 1; directions with an eigenvalue below drop are left out."""
    return eigen(s).where(F.col("w") >= drop).select("i", "j", (F.col("v") / F.sqrt("w")).alias("v"))


def density_eigen(fp: DataFrame, occupied: int) -> tuple[DataFrame, DataFrame]:
    """(the projector on the lowest eigenvectors, all eigenvectors) of a matrix in an orthogonal basis."""
    c = kept(eigen(fp).select("i", "j", "v"))
    return density_from_c(c, occupied), c


def canonical_step(d: DataFrame, d2: DataFrame, d3: DataFrame, t1: float, t2: float, t3: float) -> DataFrame:
    """The next density of the canonical polynomial, from D, D^2, D^3 and their traces."""
    c = (t2 - t3) / (t1 - t2)
    return axpy((1 + 1 / c, d2), (-1 / c, d3)) if c >= 0.5 else axpy(((1 - 2 * c) / (1 - c), d), ((1 + c) / (1 - c), d2), (-1 / (1 - c), d3))


def traces(*ms: DataFrame) -> list[float]:
    """Traces of some matrices, by one job."""
    rows = None
    for k, m in enumerate(ms):
        one = m.where("i = j").select(F.lit(k).alias("k"), F.col("v").cast("double").alias("v"))
        rows = one if rows is None else rows.unionByName(one)
    got = {r["k"]: r["t"] for r in rows.groupBy("k").agg(F.sum("v").alias("t")).collect()}  # one row a matrix
    return [got.get(k, 0.0) for k in range(len(ms))]


def purify(f: DataFrame, n: int, occupied: int, *, tol: float = 1e-12, most: int = 100) -> tuple[DataFrame, int]:
    """The projector on the lowest ``occupied`` eigenvectors of a symmetric matrix in an orthogonal basis, and the steps taken.

    The canonical trace-keeping polynomial; traces go to the driver, matrices never do. Each step is
    written to the shared folder and replaces the one before, so neither plans nor disk grow with the
    iterations. No convergence within ``most`` steps is an error.
    """
    spark = f.sparkSession
    ends = gershgorin(f).first()
    mu = trace(f).first()[0] / n
    scale = min(occupied / max(ends.high - mu, 1e-300), (n - occupied) / max(mu - ends.low, 1e-300))
    first = f.agg(F.min("i")).first()[0]
    one = spark.range(n).select((F.col("id") + first).alias("i")).select("i", F.col("i").alias("j"), F.lit(1.0).alias("v"))
    d = kept(axpy((-scale / n, f), (scale * mu / n + occupied / n, one)))
    for step in range(most):
        d2 = kept(matmul(d, d))
        d3 = kept(matmul(d2, d))
        t1, t2, t3 = traces(d, d2, d3)
        if abs(t1 - t2) < tol:
            return d, step
        d = kept(canonical_step(d, d2, d3, t1, t2, t3), d, d2, d3)
    raise RuntimeError(f"no convergence in {most} steps: tr(D - D^2) = {t1 - t2}")
