"""Shell-pair tasks, their grid, regions and cost, and the atom-quartet tasks of the queue baseline."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quartets.operators.symmetry import parity, unique_quartet


def enumerate_tasks(shells: DataFrame, *, check=parity) -> DataFrame:
    """One task (m, n) for each ordered pair of shells that passes the check; n^2 / 2 rows are the result itself."""
    return shells.select("m").join(shells.select(F.col("m").alias("n")), check(F.col("m"), F.col("n")))


def candidates(tasks: DataFrame, neighbours: DataFrame) -> DataFrame:
    """m, p, n, q: what each task looks at, cut to the members that are computed."""
    left = neighbours
    right = neighbours.select(F.col("m").alias("n"), F.col("p").alias("q"))
    return tasks.join(left, "m").join(right, "n").where(unique_quartet(F.col("m"), F.col("p"), F.col("n"), F.col("q")))


def task_quartets(tasks: DataFrame, pairs: DataFrame) -> DataFrame:
    """The columns of tasks, bra, ket of the quartets (m p | n q) that they compute, screened by the values of (m p) and (n q).

    Which quartets survive is found by ids and values alone; what else the pairs carry is joined to the survivors.
    """
    ends = pairs.select(F.explode(F.array_distinct(F.array(F.struct("i", "j"), F.struct(F.col("j").alias("i"), F.col("i").alias("j"))))).alias("o"), F.struct("i", "j", "v").alias("pair"), "tau2")
    bra = ends.select(F.col("o.i").alias("m"), F.col("o.j").alias("p"), F.col("pair").alias("bra"), "tau2")
    ket = ends.select(F.col("o.i").alias("n"), F.col("o.j").alias("q"), F.col("pair").alias("ket"))
    left = tasks.join(bra, "m").where(parity(F.col("m"), F.col("p")))
    right = ket.where(parity(F.col("n"), F.col("q"))).withColumnRenamed("n", "n_")
    tie = (F.col("m") != F.col("n")) | parity(F.col("p"), F.col("q"))
    rows = left.join(right, (F.col("n") == F.col("n_")) & tie & parity(F.col("m"), F.col("n")) & (F.col("bra.v").cast("double") * F.col("ket.v").cast("double") >= F.col("tau2"))).drop("n_")
    if [c for c in pairs.columns if c not in ("i", "j", "v", "tau2")]:
        for side in ("bra", "ket"):
            whole = pairs.select(F.struct(*[c for c in pairs.columns if c != "tau2"]).alias("_whole"))
            rows = rows.join(whole, (F.col(f"{side}.i") == F.col("_whole.i")) & (F.col(f"{side}.j") == F.col("_whole.j"))).withColumn(side, F.col("_whole")).drop("_whole")
    return rows


def position(index: Column, n: int, parts: int) -> Column:
    """Which of the ranges [k n / parts, (k + 1) n / parts) has a position from 0; sizes differ by one at most."""
    return F.floor((((index + 1) * parts) - 1) / n).cast("int")


def grid(tasks: DataFrame, n: int, rows: int, cols: int, *, first: int = 1) -> DataFrame:
    """tasks with worker = row * cols + col of a static two-dimensional partition."""
    return tasks.withColumn("worker", position(F.col("m") - first, n, rows) * cols + position(F.col("n") - first, n, cols))


def square_grid(tasks: DataFrame, n: int, p: int, *, first: int = 1) -> DataFrame:
    """grid with as many rows as columns."""
    side = round(p**0.5)
    if side * side != p:
        raise ValueError(f"{p} is no square")
    return grid(tasks, n, side, side, first=first)


def oversplit(tasks: DataFrame, n: int, rows: int, cols: int, k: int, *, first: int = 1) -> DataFrame:
    """grid with k x k sub-blocks for each worker, as separate Spark tasks that idle executors may take."""
    fine = (position(F.col("m") - first, n, rows * k) % k) * k + position(F.col("n") - first, n, cols * k) % k
    return grid(tasks, n, rows, cols, first=first).withColumn("sub", fine)


def task_region(tasks: DataFrame, neighbours: DataFrame, *key: str) -> DataFrame:
    """Distinct blocks (row, col) that the tasks of each key touch: two strips and the block of two neighbour sets.

    Sets are made distinct for each key before they meet, so the work follows the region and not the tasks.
    """
    rows = tasks.select(*key, "m").distinct().join(neighbours, "m")
    cols = tasks.select(*key, F.col("n").alias("m")).distinct().join(neighbours, "m")
    strips = rows.unionByName(cols).select(*key, F.col("m").alias("row"), F.col("p").alias("col"))
    right = cols.select(*[F.col(c).alias(c + "_") for c in key], F.col("p").alias("col")).distinct()
    left = rows.select(*key, F.col("p").alias("row")).distinct()
    on = [left[c] == right[c + "_"] for c in key]
    block = left.join(right, on).select(*key, "row", "col")
    return strips.unionByName(block).distinct()


def islands(members: DataFrame, key: list[str], value: str) -> DataFrame:
    """Runs of consecutive values for each key: how many calls fetch them."""
    from pyspark.sql import Window

    w = Window.partitionBy(*key).orderBy(value)
    new = members.withColumn("_new", (F.col(value) - F.lag(value).over(w) != 1) | F.lag(value).over(w).isNull())
    return new.groupBy(*key).agg(F.sum(F.col("_new").cast("long")).alias("runs"))


def queue_tasks(atoms: DataFrame, atom_pairs: DataFrame, *, chunk: int | None = 5) -> DataFrame:
    """Tasks of the queue baseline: (a, b, c) with a >= b significant and a >= c, and chunks of the last index.

    The last index runs to c, or to b where c = a; numbered() gives the tasks their ids.
    """
    ab = atom_pairs.select("a", "b")
    rows = ab.join(atoms.select(F.col("a").alias("c")), F.col("c") <= F.col("a"))
    last = F.when(F.col("c") == F.col("a"), F.col("b")).otherwise(F.col("c"))
    n = F.ceil(last / chunk) if chunk else F.lit(1)
    return rows.withColumn("last", last).select("a", "b", "c", "last", F.explode(F.sequence(F.lit(0), n.cast("int") - 1)).alias("chunk")).withColumns(
        {"lo": F.col("chunk") * (chunk or 0) + 1, "hi": F.least(F.col("last"), (F.col("chunk") + 1) * chunk) if chunk else F.col("last")}
    )


def numbered(tasks: DataFrame) -> DataFrame:
    """Queue tasks with consecutive ids from 0, drawn or not, in the order of a, b, c, chunk."""
    from quartets.operators.geometry import ranked

    return ranked(tasks, "a", "b", "c", "chunk").withColumnRenamed("rank", "task_id")
