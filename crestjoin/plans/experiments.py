"""The simulation experiments: accesses and queue size against each parameter, averaged over seeded queries.

All searches of one experiment share the bands that were fetched, so the tables are read a few times only; accesses are
counted per search as if each had its own cursors."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import RankedInput, RankedNode
from ..operators.kernel import POLICIES, Search
from ..sources.bands import Cursor, PlainBands
from . import workloads as W

SHAPES = ("uniform", "exponential", "sublinear", "share_1", "share_01", "share_005")


class SharedBands:
    """Rows of one ranked input, fetched once and read by many cursors."""

    def __init__(self, source: RankedInput):
        self.plain, self.rows = PlainBands(source), []

    def view(self) -> _View:
        return _View(self)


class _View:
    def __init__(self, shared: SharedBands):
        self.shared, self.at, self.done = shared, 0, False

    def take(self, n: int) -> list[dict]:
        s = self.shared
        while len(s.rows) < self.at + n and not s.plain.done:
            s.rows += s.plain.take(max(2048, n))
        got = s.rows[self.at : self.at + n]
        self.at += n
        self.done = self.at >= len(s.rows) and s.plain.done
        return got


class Bench:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self.shared: dict[tuple, SharedBands] = {}
        self.sizes: dict[tuple, int] = {}

    def search(self, w: W.Workload, shape: str, **options: Any) -> Search:
        node = self.nodes(w, shape)
        cursors = {}
        for leaf in node.leaves:
            key = (leaf.name, shape)
            if key not in self.shared:
                self.shared[key] = SharedBands(leaf)
            cursors[leaf.name] = Cursor(self.shared[key].view(), leaf.name, leaf.score, leaf.ids)
        return Search(node, cursors, **options)

    def nodes(self, w: W.Workload, shape: str) -> RankedNode:
        return w.build(self.spark, self.sf_dir)

    def mean(self, seeds: int, make, k: int, **options: Any) -> tuple[float, float]:
        scanned = peak = 0.0
        for seed in range(seeds):
            s = self.search(*make(seed), **options)
            s.take(k)
            m = s.measures()
            scanned += m.scanned / seeds
            peak += m.queue_peak / seeds
        return scanned, peak


def _sliced(shape: str = "share_1", **more: Any):
    return lambda seed: (W.slices(shape=shape, seed=seed, **more), shape)


def by_probability(spark: SparkSession, sf_dir: str, seeds: int = 10, ds: tuple = (1, 2, 3, 5, 10, 20, 30)) -> DataFrame:
    b = Bench(spark, sf_dir)
    rows = [(regime, d, 1 / d, *b.mean(seeds, _sliced(d=d, regime=regime), 30)) for regime in W.WEIGHTS for d in ds]
    return spark.createDataFrame(rows, "weights string, d int, p double, scanned double, queue_peak double")


def by_tree(spark: SparkSession, sf_dir: str, seeds: int = 10, ms: tuple = (2, 3, 4, 5, 6, 7)) -> DataFrame:
    b = Bench(spark, sf_dir)
    rows = [(tree, m, *b.mean(seeds, _sliced(m=m, tree=tree), 30)) for tree in ("flat", "inherit", "fresh") for m in ms if tree == "flat" or m > 2]
    return spark.createDataFrame(rows, "tree string, m int, scanned double, queue_peak double")


def by_outputs(spark: SparkSession, sf_dir: str, seeds: int = 10, ks: tuple = (1, 5, 10, 20, 30, 50, 100), shapes: tuple = SHAPES) -> DataFrame:
    b = Bench(spark, sf_dir)
    rows = []
    for shape in shapes:
        at = {k: [0.0, 0.0] for k in sorted(ks)}
        for seed in range(seeds):
            run, have = b.search(*_sliced(shape)(seed)), 0
            for k, sums in at.items():  # going on from one k to the next is the same as starting anew
                run.take(k - have)
                have, m = k, run.measures()
                sums[0] += m.scanned / seeds
                sums[1] += m.queue_peak / seeds
        rows += [(shape, k, *sums) for k, sums in at.items()]
    return spark.createDataFrame(rows, "shape string, k int, scanned double, queue_peak double")


def by_size(spark: SparkSession, sf_dir: str, seeds: int = 10, shares: tuple = (1, 10, 100), k: int = 30) -> DataFrame:
    """Accesses and queue size against the size of the database: the hundredth, the tenth and the whole of each slice."""
    b = Bench(spark, sf_dir)
    rows = []
    for share in shares:
        scanned = peak = size = 0.0
        for seed in range(seeds):
            w, s = _sliced()(seed)
            node = w.build(spark, sf_dir)
            cursors = {}
            for leaf in node.leaves:
                key = (leaf.name, s, share)
                if key not in b.shared:
                    part = object.__new__(RankedInput)
                    part.__dict__ = leaf.__dict__ | {"frame": leaf.frame.filter(F.pmod(F.xxhash64(*leaf.ids), F.lit(100)) < share)}
                    b.shared[key] = SharedBands(part)
                    b.sizes[key] = part.frame.count()
                size += b.sizes[key] / seeds
                cursors[leaf.name] = Cursor(b.shared[key].view(), leaf.name, leaf.score, leaf.ids)
            run = Search(node, cursors)
            run.take(k)
            scanned += run.measures().scanned / seeds
            peak += run.measures().queue_peak / seeds
        rows.append((share, round(size), scanned, peak))
    return spark.createDataFrame(rows, "percent int, n_rows long, scanned double, queue_peak double")


def greedy(spark: SparkSession, sf_dir: str, seeds: int = 10, ks: tuple = (1, 5, 10, 20, 30, 50, 100), shape: str = "share_1") -> DataFrame:
    """Recall, accesses and space of the first-k method, relative to the exact search (per cent)."""
    b = Bench(spark, sf_dir)
    rows = []
    for k in ks:
        recall = access = space = 0.0
        for seed in range(seeds):
            w, s = _sliced(shape)(seed)
            exact, first = b.search(w, s), b.search(w, s)
            truth, got = exact.take(k), first.first_k(k)
            recall += 100 * len({a[1] for a in truth} & {a[1] for a in got}) / max(1, len(truth)) / seeds
            access += 100 * first.measures().scanned / max(1, exact.measures().scanned) / seeds
            space += 100 * first.measures().queue_peak / max(1, exact.measures().queue_peak) / seeds
        rows.append((k, recall, access, space))
    return spark.createDataFrame(rows, "k int, recall double, relative_access double, relative_space double")


def by_step(spark: SparkSession, sf_dir: str, seeds: int = 10, steps: tuple = (1, 10, 100, 1000)) -> DataFrame:
    b = Bench(spark, sf_dir)
    rows = [(s, *b.mean(seeds, _sliced(), 30, step=s)) for s in steps] + [(0, *b.mean(seeds, _sliced(), 30))]
    return spark.createDataFrame(rows, "step int, scanned double, queue_peak double")


def by_policy(spark: SparkSession, sf_dir: str, seeds: int = 10) -> DataFrame:
    b = Bench(spark, sf_dir)
    rows = []
    for policy in POLICIES:
        for eager in (False, True):
            rows.append((policy, eager, *b.mean(seeds, _sliced(), 30, order=policy, lookahead=eager)))
    return spark.createDataFrame(rows, "policy string, lookahead boolean, scanned double, queue_peak double")


def by_epsilon(spark: SparkSession, sf_dir: str, epsilons: tuple = (0.0, 0.01, 0.05, 0.1, 0.5), k: int = 30, seeds: int = 10) -> DataFrame:
    """Accesses, recall and the error reached, for both readings of the upper bound."""
    b = Bench(spark, sf_dir)
    rows = []
    for rule in ("sound", "kth_entry"):
        for e in epsilons:
            scanned = recall = reached = 0.0
            for seed in range(seeds):
                w, s = _sliced()(seed)
                run = b.search(w, s, step=16)
                got, _ = run.approximate(k, e, rule)
                reached = max(reached, run.measures().epsilon)
                truth = b.search(w, s).take(k)
                scanned += run.measures().scanned / seeds
                recall += 100 * len({a[1] for a in got} & {a[1] for a in truth}) / k / seeds
            rows.append((rule, e, reached, scanned, recall))
    return spark.createDataFrame(rows, "rule string, epsilon double, reached double, scanned double, recall double")


def anytime_trace(spark: SparkSession, sf_dir: str, k: int = 30) -> Iterator[dict]:
    b = Bench(spark, sf_dir)
    w, s = _sliced()(0)
    run = b.search(w, s, step=16)
    for upper, lower, best, over in run.snapshots(k):
        yield {"states": run.states, "scanned": run.scanned(), "upper": float(upper), "lower": float(lower), "found": len(best)}
        if over or (lower > 0 and upper <= lower):
            return
