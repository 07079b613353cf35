"""From quartets and a density to Coulomb, exchange and Fock matrices, all as rows (i, j, v)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.operators.symmetry import image_count, images


#: Weighed sums of whole numbers: they outgrow what a double, and at last a long, holds exactly.
WHOLE = "decimal(38,0)"


def _whole(matrix: DataFrame) -> bool:
    return matrix.schema["v"].dataType.simpleString().startswith(("int", "bigint", "decimal"))


def _weighed(quartets: DataFrame):
    """The value of a quartet times the number of its images."""
    v = F.col("v").cast(WHOLE) if _whole(quartets) else F.col("v")
    return image_count(*[F.col(c) for c in "ijkl"]) * v


def _with(rows: DataFrame, density: DataFrame, a: str, b: str, name: str) -> DataFrame:
    d = density.select(F.col("i").alias(a), F.col("j").alias(b), F.col("v").alias(name))
    return rows.join(d, [a, b])


def expanded(quartets: DataFrame) -> DataFrame:
    """Every index tuple of each unique quartet (i, j, k, l, v)."""
    return quartets.select(F.explode(images(*[F.col(c) for c in "ijkl"])).alias("t"), "v").select("t.*", "v")


def coulomb(quartets: DataFrame, density: DataFrame) -> DataFrame:
    return _with(expanded(quartets), density, "k", "l", "d").groupBy("i", "j").agg(F.sum(F.col("v") * F.col("d")).alias("v"))


def exchange(quartets: DataFrame, density: DataFrame) -> DataFrame:
    return _with(expanded(quartets), density, "j", "l", "d").groupBy(F.col("i"), F.col("k").alias("j")).agg(F.sum(F.col("v") * F.col("d")).alias("v"))


def _parts():
    """The six updates of a quartet: the block (a, b) that is updated by the density block (i, j)."""
    reads = [("J", "i", "j", "k", "l"), ("J", "k", "l", "i", "j"), ("K", "i", "k", "j", "l"), ("K", "j", "k", "i", "l"), ("K", "i", "l", "j", "k"), ("K", "j", "l", "i", "k")]
    return F.array(*[F.struct(F.lit(part).alias("part"), F.col(a).alias("a"), F.col(b).alias("b"), F.col(c).alias("i"), F.col(d).alias("j")) for part, a, b, c, d in reads])


def six_blocks(quartets: DataFrame, density: DataFrame, *extra: str) -> DataFrame:
    """Updates part, i, j, v: six for each quartet, weighed by its images, before they are made symmetric.

    Each update is joined to the one density block that it reads; the scatter is one aggregation with
    partial sums, so that a block leaves a task once, whatever the number of quartets that touch it.
    """
    w = quartets.withColumn("w", _weighed(quartets))
    parts = _parts()
    rows = w.select(*extra, "w", F.explode(parts).alias("t")).select(*extra, "w", "t.*").join(density.withColumnRenamed("v", "d"), ["i", "j"])
    return rows.groupBy(*extra, "part", F.col("a").alias("i"), F.col("b").alias("j")).agg(F.sum(F.col("w") * F.col("d")).alias("v"))


def direct(quartets: DataFrame, density: DataFrame) -> DataFrame:
    """six_blocks without a local buffer: every single update is sent to the block's owner, as an ablation."""
    w = quartets.withColumn("w", _weighed(quartets))
    rows = w.select("w", F.explode(_parts()).alias("t")).select("w", "t.*").join(density.withColumnRenamed("v", "d"), ["i", "j"])
    sent = rows.select("part", F.col("a").alias("i"), F.col("b").alias("j"), (F.col("w") * F.col("d")).alias("v")).repartition("part", "i", "j")
    return sent.groupBy("part", "i", "j").agg(F.sum("v").alias("v"))


def local_buffers(quartets: DataFrame, region: DataFrame, density: DataFrame, *key: str) -> DataFrame:
    """The updates of six_blocks by one group a worker: its quartets meet the density of its region, fetched once.

    quartets (key, i, j, k, l, v), region (key, row, col). A group keeps a buffer of its region and sends
    each of its blocks once, to the buffer of its worker, the first key, which is flushed once. Split a worker
    by more keys where its quartets are too many for one task, or by who runs them.
    """
    local = region.join(density.select(F.col("i").alias("row"), F.col("j").alias("col"), F.col("v").alias("d")), ["row", "col"])
    there = local.select(*[F.col(c).alias(f"{c}_") for c in key], "row", "col", "d")

    def run(group, a, b):
        import numpy as np
        import pyarrow as pa

        take = lambda t, c: t.column(c).to_numpy().astype(np.int64)
        i, j, k, l = (take(a, c) for c in "ijkl")  # noqa: E741
        ids = np.unique(np.concatenate((i, j, k, l, take(b, "row"), take(b, "col"))))
        n = len(ids)
        i, j, k, l, r, c = (np.searchsorted(ids, x) for x in (i, j, k, l, take(b, "row"), take(b, "col")))  # noqa: E741
        v, near = a.column("v").to_numpy(), b.column("d").to_numpy()
        if whole and 8 * max(map(int, np.abs(v)), default=0) * max(map(int, np.abs(near)), default=0) * 4 * max(len(v), 1) >= 2**62:
            v, near = v.astype(object), near.astype(object)
        d = np.zeros((n, n), near.dtype)
        d[r, c] = near
        same = ((i == k) & (j == l)) | ((i == l) & (j == k))
        w = v * np.where(i == j, 1, 2) * np.where(k == l, 1, 2) * np.where(same, 1, 2)
        out = []
        for part, blocks in (("J", ((i, j, k, l), (k, l, i, j))), ("K", ((i, k, j, l), (j, k, i, l), (i, l, j, k), (j, l, i, k)))):
            f = np.zeros((n, n), np.result_type(w, d))
            for x, y, p, q in blocks:
                np.add.at(f, (x, y), w * d[p, q])
            x, y = np.nonzero(f)
            v = pa.array(map(int, f[x, y]), pa.decimal128(38, 0)) if whole else pa.array(f[x, y])
            out.append(pa.table({"owner": pa.array([group[0].as_py()] * len(x), pa.int32()), "part": pa.array([part] * len(x), pa.string()), "i": ids[x].astype(np.int32), "j": ids[y].astype(np.int32), "v": v}))
        return pa.concat_tables(out)

    whole = _whole(quartets)
    kind = WHOLE if whole else quartets.schema["v"].dataType.simpleString()
    sent = quartets.groupBy(*key).cogroup(there.groupBy(*[f"{c}_" for c in key])).applyInArrow(run, f"owner int, part string, i int, j int, v {kind}")
    flushed = sent.groupBy("owner", "part", "i", "j").agg(F.sum("v").alias("v"))
    return flushed.groupBy("part", "i", "j").agg(F.sum("v").alias("v"))


def gathered(updates: DataFrame) -> DataFrame:
    """i, j, coulomb, exchange: symmetric matrices from the updates of six_blocks."""
    both = updates.select("part", F.explode(F.array(F.struct("i", "j"), F.struct(F.col("j").alias("i"), F.col("i").alias("j")))).alias("t"), "v").select("part", "t.*", "v")
    total = both.groupBy("i", "j").agg(F.sum(F.when(F.col("part") == "J", F.col("v"))).alias("cj"), F.sum(F.when(F.col("part") == "K", F.col("v"))).alias("ck"))
    # whole sums divide without a rest
    part = lambda c, n: (F.coalesce(c, F.lit(0)) / n).cast(WHOLE) if _whole(updates) else F.coalesce(c, F.lit(0)) / n
    return total.select("i", "j", part("cj", 4).alias("coulomb"), part("ck", 8).alias("exchange"))


def fock(core: DataFrame, j: DataFrame, k: DataFrame, *, exchange_scale: float | int = 1) -> DataFrame:
    """H + 2J - exchange_scale * K."""
    parts = core.unionByName(j.select("i", "j", (F.col("v") * 2).alias("v"))).unionByName(k.select("i", "j", (F.col("v") * -exchange_scale).alias("v")))
    return parts.groupBy("i", "j").agg(F.sum("v").alias("v"))
