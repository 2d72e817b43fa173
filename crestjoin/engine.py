"""The public surface: one call for all methods, a cursor, anytime answers, views and explanations."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from typing import Any

from pyspark.sql import DataFrame, SparkSession

from .model import RankedNode, flatten
from .operators import grouped, joins, keyjoin, rounds
from .operators.kernel import Measures, Search

METHODS = ("best_first", "deepening", "rounds", "sweep", "class_cap", "indexed", "grouped", "approximate", "first_k", "join_then_sort", "materialise_children", "lockstep", "key_threshold", "key_sorted_only", "key_balanced")


@dataclass
class TopKResult:
    """(rank, score, ids) as a DataFrame, and what the method counted."""

    df: DataFrame
    measures: Any
    search: Search | None = None
    node: RankedNode | None = None

    def extend(self, more: int) -> DataFrame:
        """The next ``more`` answers, continuing where the search stopped."""
        if self.search is None:
            raise ValueError("only the sequential search can go on")
        return joins.local_rows(self.df.sparkSession, self.node, self.search.take(more))

    def measures_df(self) -> DataFrame:
        m = self.measures
        row = (m.scanned, sum(m.predicate.values()), m.queue_peak, m.depth, m.states) if isinstance(m, Measures) else (m.scanned, 0, m.retained_rows, max(m.sorted.values(), default=0), m.rounds)
        return self.df.sparkSession.createDataFrame([row], "scanned long, by_condition long, queue_peak long, depth long, states long")


class Engine:
    def __init__(self, spark: SparkSession, cs: float = 1.0, cp: float = 1.0, tie: str = "total"):
        self.spark, self.cs, self.cp, self.tie = spark, cs, cp, tie
        self.views: dict[str, RankedNode] = {}

    def define_view(self, name: str, node: RankedNode) -> None:
        self.views[name] = node

    def view(self, name: str) -> RankedNode:
        return self.views[name]

    def cursor(self, node: RankedNode, **options: Any) -> Iterator[tuple]:
        """Answers one at a time, each computed when asked for."""
        return iter(Search(node, tie=self.tie, **options))

    def anytime(self, node: RankedNode, k: int, every: int = 16, **options: Any) -> Iterator[dict]:
        """Reports of the current bounds and error; the caller stops when it is satisfied."""
        s = Search(node, tie=self.tie, **{"step": 64, **options})
        for i, (upper, lower, best, over) in enumerate(s.snapshots(k)):
            if i % every == 0 or over:
                yield {"states": s.states, "cost": s.measures().cost(self.cs, self.cp), "upper": upper, "lower": lower, "epsilon": (upper - lower) / lower if lower else float("inf"), "found": len(best)}
            if lower > 0 and upper <= lower:
                return

    def explain(self, node: RankedNode, k: int, method: str = "join_then_sort") -> str:
        frames = joins.filtered(node)
        lines = [f"ranked join {node.name}: {len(node.leaves)} leaves, {len(node.conditions())} conditions, merge {node.merge.name}, method {method}"]
        lines += [f"  order of joins: {' > '.join(x.name for x in joins.join_order(node.leaves, node.conditions()))}"]
        plan = joins.best(node, joins.joined(node, frames), k)
        return "\n".join([*lines, plan._jdf.queryExecution().toString()])

    def topk(self, node: RankedNode, k: int, method: str = "rounds", **options: Any) -> TopKResult:
        if k < 0:
            raise ValueError("k must not be negative")
        if method in ("best_first", "deepening", "indexed", "first_k", "approximate"):
            if method == "deepening":
                options = {"step": 64, **options}
            epsilon, rule = options.pop("epsilon", 0.0), options.pop("rule", "sound")
            s = Search(node, **{"tie": self.tie, "cs": self.cs, "cp": self.cp, **options})
            got = s.first_k(k) if method == "first_k" else s.approximate(k, epsilon, rule)[0] if method == "approximate" else s.take(k)
            return TopKResult(joins.local_rows(self.spark, node, got), s.measures(), s, node)
        if method in ("rounds", "lockstep"):
            df, progress = (rounds.rounds if method == "rounds" else rounds.lockstep)(node, k, **({"tie": self.tie} if method == "rounds" else {}), **options)
            return TopKResult(df, progress)
        if method in ("key_threshold", "key_sorted_only", "key_balanced"):
            df, measures = getattr(keyjoin, method)(node, options.pop("key"), k, **options)
            return TopKResult(df, measures)
        if method == "grouped":
            df, visited = grouped.grouped(node, k, **options)
            return TopKResult(df, Measures({}, {}, 0, visited))
        if method in ("sweep", "class_cap", "join_then_sort", "materialise_children"):
            return TopKResult(getattr(joins, method)(node, k, **options), Measures())
        raise ValueError(f"unknown method {method}; there are {', '.join(METHODS)}")


__all__ = ["METHODS", "Engine", "TopKResult", "flatten"]
