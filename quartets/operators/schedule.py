"""Schedules of task costs: static, cost-aware, by work stealing and from one central queue."""

from __future__ import annotations

import heapq
import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def static_only(tasks: DataFrame) -> DataFrame:
    return tasks.groupBy("worker").agg(F.count(F.lit(1)).alias("tasks"), F.sum("cost").alias("busy"))


def snake(tasks: DataFrame, p: int) -> DataFrame:
    """Tasks in order of falling cost, dealt to the workers forth and back: worker, tasks, busy.

    The order is global; its ranks are counted by cost first, so no task sorts all tasks.
    """
    sizes = tasks.groupBy("cost").agg(F.count(F.lit(1)).alias("n"))
    before = Window.orderBy(F.desc("cost")).rowsBetween(Window.unboundedPreceding, -1)  # one row a cost
    first = sizes.withColumn("first", F.coalesce(F.sum("n").over(before), F.lit(0))).select("cost", "first")
    rank = F.col("first") + F.row_number().over(Window.partitionBy("cost").orderBy("m", "n")) - 1
    turn = F.pmod(rank, F.lit(2 * p))
    dealt = tasks.join(first, "cost").withColumn("worker", F.when(turn < p, turn).otherwise(2 * p - 1 - turn).cast("int"))
    return static_only(dealt)


def load_balance(workers: DataFrame) -> DataFrame:
    """The busiest worker's time over the mean; 1 is perfect."""
    return workers.agg((F.max("busy") / F.avg("busy")).alias("balance"))


def stolen(costs: dict[int, list[float]], rows: int, cols: int, *, share: float = 0.5, count: int | None = None, fetch: dict[int, float] | None = None, flush: float = 0.0, log: list | None = None) -> pd.DataFrame:
    """Exact simulation: worker, finish, busy, tasks, steals, victims, atomics.

    The worker whose clock is least goes on: it pops its front task, or, with none left, looks along the grid
    from the start of its own row and takes a share (rounded up) or a count from the back of the first queue
    that has work. A new victim costs a copy of its buffer and a flush of the buffer held before; the first
    fetch of a worker's own buffer is on its clock from the start, a last flush at the end.
    log: takes (worker, owner, place in the owner's list) of each task in the order of their starts.
    """
    p, fetch = rows * cols, fetch or {}
    queues = {w: [(c, w, k) for k, c in enumerate(costs.get(w, []))] for w in range(p)}
    head = [0] * p
    busy, done, steals, atomics, victims = [0.0] * p, [0] * p, [0] * p, [0] * p, [[] for _ in range(p)]
    finish, current = [0.0] * p, [None] * p
    ready = [(fetch.get(w, 0.0), w) for w in range(p)]
    heapq.heapify(ready)
    while ready:
        now, w = heapq.heappop(ready)
        if head[w] >= len(queues[w]):
            start = w // cols * cols
            rich = next((v for v in ((start + k) % p for k in range(p)) if v != w and head[v] < len(queues[v])), None)
            if rich is None:
                finish[w] = now + flush
                continue
            left = len(queues[rich]) - head[rich]
            k = min(left, count) if count else max(1, math.ceil(left * share))
            queues[w], head[w] = queues[rich][len(queues[rich]) - k :], 0
            del queues[rich][len(queues[rich]) - k :]
            steals[w] += 1
            atomics[rich] += 1
            if rich != current[w]:
                now += fetch.get(rich, 0.0) + (flush if current[w] is not None else 0.0)
                current[w] = rich
                victims[w].append(rich)
        cost, *task = queues[w][head[w]]
        if log is not None:
            log.append((w, *task))
        head[w] += 1
        atomics[w] += 1
        busy[w], done[w] = busy[w] + cost, done[w] + 1
        heapq.heappush(ready, (now + cost, w))
    return pd.DataFrame({"worker": range(p), "finish": finish, "busy": busy, "tasks": done, "steals": steals, "victims": [len(set(v)) for v in victims], "atomics": atomics})


def _queued(tasks: DataFrame) -> DataFrame:
    return tasks.groupBy("worker").agg(F.array_sort(F.collect_list(F.struct("m", "n", "cost"))).alias("queue"))


def stealing(tasks: DataFrame, rows: int, cols: int, **options) -> DataFrame:
    """stolen() of a task list: it needs one clock for all, so costs alone, not tasks, go to one group."""
    lists = _queued(tasks).select("worker", F.transform("queue", lambda x: x["cost"].cast("double")).alias("costs"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return stolen({int(w): list(map(float, c)) for w, c in zip(pdf["worker"], pdf["costs"], strict=True)}, rows, cols, **options)

    return lists.groupBy(F.lit(0).alias("_one")).applyInPandas(lambda pdf: run(pdf), "worker int, finish double, busy double, tasks long, steals long, victims long, atomics long")


def runners(tasks: DataFrame, rows: int, cols: int, **options) -> DataFrame:
    """worker, m, n, ran: the worker that runs each task of a list after stealing, by the schedule of stolen()."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        queues, log = dict(zip(pdf["worker"], pdf["queue"], strict=True)), []
        stolen({w: [float(x["cost"]) for x in q] for w, q in queues.items()}, rows, cols, log=log, **options)
        return pd.DataFrame([(v, queues[v][k]["m"], queues[v][k]["n"], w) for w, v, k in log], columns=["worker", "m", "n", "ran"])

    return _queued(tasks).groupBy(F.lit(0).alias("_one")).applyInPandas(lambda pdf: run(pdf), "worker int, m int, n int, ran int")


def drawn(costs: list[float], p: int, access: float = 0.0) -> pd.DataFrame:
    """Exact simulation of one counter from which p workers draw: worker, finish, busy, draws.

    A draw holds the counter for ``access``, so draws queue up; each worker's last draw finds no task.
    """
    ready, draws, busy, finish, counter = [(0.0, w) for w in range(p)], [0] * p, [0.0] * p, [0.0] * p, 0.0
    todo = iter(costs)
    while ready:
        now, w = heapq.heappop(ready)
        counter = max(counter, now) + access
        draws[w] += 1
        cost = next(todo, None)
        if cost is None:
            finish[w] = counter
            continue
        busy[w] += float(cost)
        heapq.heappush(ready, (counter + float(cost), w))
    return pd.DataFrame({"worker": range(p), "finish": finish, "busy": busy, "draws": draws})


def central_queue(costs: DataFrame, p: int, *, order: list[str], draw_cost: float = 0.0) -> DataFrame:
    """drawn() of a task list in an order: worker, finish, busy, draws."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return drawn(pdf.sort_values(order)["cost"].astype(float).tolist(), p, draw_cost)

    return costs.select(*order, "cost").groupBy(F.lit(0).alias("_one")).applyInPandas(lambda pdf: run(pdf), "worker int, finish double, busy double, draws long")
