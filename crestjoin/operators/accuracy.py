"""Accuracy and cost measures over answers."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def recall_at_k(found: DataFrame, exact: DataFrame, ids: Sequence[str]) -> DataFrame:
    """(k, hits, recall): share of the exact answers among those found; precision is the same when both have k rows."""
    hits = found.select(*ids).join(exact.select(*ids), list(ids), "left_semi").agg(F.count("*").alias("hits"))
    return exact.agg(F.count("*").alias("k")).crossJoin(hits).select("k", "hits", F.when(F.col("k") > 0, F.col("hits") / F.col("k")).otherwise(1.0).alias("recall"))


def order_agreement(found: DataFrame, exact: DataFrame, ids: Sequence[str]) -> DataFrame:
    """(same_place): how many answers stand at the same rank in both."""
    return found.select("rank", *ids).join(exact.select("rank", *ids), ["rank", *ids]).agg(F.count("*").alias("same_place"))


def relative(part: float, whole: float) -> float:
    return 100.0 * part / whole if whole else 100.0


def cheapest_certificate(lists: Sequence[Sequence[tuple]], valid, merge, k: int) -> int:
    """Least total of rows read by sorted access that proves the k best, by trying all depths (small inputs only).

    A depth vector is a proof if k valid combinations lie inside it and none that uses an unread row can be better than
    the k-th, the unread rows of an input being bounded by its last score read (its first before any)."""
    sizes = [len(x) for x in lists]
    best = sum(sizes)
    combos = [(merge([lists[i][p][0] for i, p in enumerate(at)]), at) for at in product(*map(range, sizes)) if valid([lists[i][p] for i, p in enumerate(at)])]
    for depth in product(*[range(n + 1) for n in sizes]):
        if sum(depth) >= best:
            continue
        inside = sorted((s for s, at in combos if all(p < d for p, d in zip(at, depth))), reverse=True)
        if len(inside) < min(k, len(combos)):
            continue
        kth = inside[k - 1] if len(inside) >= k else float("-inf")
        fine = True
        # every way to use unread rows of some inputs and read rows of the others
        for unread in product((False, True), repeat=len(lists)):
            if not any(unread) or any(u and d >= n for u, d, n in zip(unread, depth, sizes)):
                continue
            last = [lists[i][depth[i] - 1][0] if depth[i] else lists[i][0][0] if sizes[i] else 0 for i in range(len(lists))]
            others = [range(depth[i]) for i in range(len(lists)) if not unread[i]]
            for at in product(*others):
                it = iter(at)
                rows = [None if u else lists[i][next(it)] for i, u in enumerate(unread)]
                if valid(rows) and merge([last[i] if r is None else r[0] for i, r in enumerate(rows)]) > kth:
                    fine = False
                    break
            if not fine:
                break
        if fine:
            best = sum(depth)
    return best


def optimality_ratio(cost: float, certificate: float) -> float:
    return cost / certificate if certificate else 1.0


def spark_measures(spark: SparkSession, work: Callable[[], object]) -> dict[str, float]:
    """What a piece of work cost the cluster: tasks, bytes read, shuffled, and seconds, from the application's own status."""
    context = spark.sparkContext._jsc.sc()

    def totals() -> dict[str, float]:
        context.listenerBus().waitUntilEmpty()
        out = dict.fromkeys(("tasks", "input_bytes", "shuffle_read_bytes", "shuffle_write_bytes"), 0)
        each = context.statusStore().executorList(False).iterator()
        while each.hasNext():
            e = each.next()
            for name, value in (("tasks", e.completedTasks()), ("input_bytes", e.totalInputBytes()), ("shuffle_read_bytes", e.totalShuffleRead()), ("shuffle_write_bytes", e.totalShuffleWrite())):
                out[name] += value
        return out

    before, began = totals(), time.time()
    work()
    took, after = time.time() - began, totals()
    return {n: after[n] - before[n] for n in before} | {"seconds": took}
