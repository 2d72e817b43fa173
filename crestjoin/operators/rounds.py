"""Distributed rounds: iterative deepening recast as delta joins of score prefixes.

Each round deepens every open input by one band, joins what is new with all prefixes (term i takes the new rows of input
i, the grown prefixes before it and the old ones after it, so no combination appears twice), keeps the k best and
compares the k-th score with the best that any unread row could still reach.  An input whose own bound can't reach the
k-th score is frozen.  Only prefixes are joined, as tables; whatever lies below them is represented by one number per input.

``bound='corner'`` takes the inputs' bare tops; ``bound='feasible'`` takes, for every set of unread inputs, the best
valid partial combination of the other prefixes, which is tighter when top rows don't join each other.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations
from typing import Any

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RankedInput, RankedNode
from ..sources.scratch import materialised
from .joins import capped_join, filtered, joined, local_rows
from .places import PlacedTable


class Prefix:
    """The rows of one leaf read so far, always as tables: old and new ones of this round.

    The first band is a top-k scan.  A query that needs more gets the leaf laid out once in score order; from then on a
    prefix is a range of places, which row-group statistics cut out of the layout.  ``layout`` gives one that is there already.  Only counts and the last row's score come to the driver."""

    def __init__(self, leaf: RankedInput, frame: DataFrame, layout: PlacedTable | None = None):
        self.leaf, self.source, self.table = leaf, frame, layout
        self.band: DataFrame | None = None
        self.count = self.old_count = 0
        self.first: Any = None
        self.last: Any = None
        self.exhausted = self.frozen = False

    def deepen(self, n: int) -> None:
        self.old_count = self.count
        if self.frozen or self.exhausted:
            return
        if self.table is None and not self.count:
            self.band = materialised(self.source.orderBy(*self.leaf.order()).limit(n), "band")
            self.count, self.first, self.last = self.band.agg(F.count("*"), F.max(self.leaf.score), F.min(self.leaf.score)).first()
            self.exhausted = self.count < n
            return
        if self.table is None:
            self.table = PlacedTable.write(self.leaf, self.source)
        self.count = min(self.count + n, self.table.rows)
        self.exhausted = self.count >= self.table.rows
        if self.count:
            self.first, self.last = self.table.score_at(0) if self.first is None else self.first, self.table.score_at(self.count - 1)

    def frame(self, low: int, high: int) -> DataFrame:
        if self.table is None:
            return self.band if high > low else self.source.limit(0)
        return self.table.read(low, high)

    @property
    def old(self) -> DataFrame:
        return self.frame(0, self.old_count)

    @property
    def new(self) -> DataFrame:
        return self.frame(self.old_count, self.count)

    @property
    def all(self) -> DataFrame:
        return self.frame(0, self.count)


@dataclass
class Progress:
    """What a run of rounds did: rows read per leaf, rounds, rows and candidates retained, and one record per round."""

    sorted: dict[str, int] = field(default_factory=dict)
    rounds: int = 0
    retained_rows: int = 0
    trace: list[dict] = field(default_factory=list)

    @property
    def scanned(self) -> int:
        return sum(self.sorted.values())


def frontier(node: RankedNode, prefixes: dict[str, Prefix], how: str) -> dict[str, float]:
    """Per leaf with unread rows, the best score of a combination that uses one of them."""
    tops = {n: p.first for n, p in prefixes.items()}
    out: dict[str, float] = {}
    if any(t is None for t in tops.values()):  # an input is empty
        return out
    open_ = [n for n, p in prefixes.items() if not p.exhausted]
    if how == "corner":
        return {n: node.merged_scalar(tops | {n: prefixes[n].last}) for n in open_}
    for size in range(1, len(open_) + 1):
        for unread in combinations(open_, size):
            rest = [leaf for leaf in node.leaves if leaf.name not in unread]
            last = {n: prefixes[n].last for n in unread}
            if not rest:
                value = node.merged_scalar(last)
            else:
                have = {leaf.name for leaf in rest}
                part = RankedNode("_part", rest, [c for c in node.conditions() if c.aliases <= have], type(node.merge)("_", node.merge.column, node.merge.scalar))
                rows = joined(part, {n: prefixes[n].all for n in have})
                for n, x in last.items():
                    rows = rows.withColumn(f"{n}__score", F.lit(x))
                value = rows.agg(F.max(node.merged())).first()[0]
            if value is not None:
                for n in unread:
                    out[n] = max(out.get(n, value), value)
    return out


def rounds(node: RankedNode, k: int, step: int = 64, growth: float = 4.0, bound: str = "corner", tie: str = "total", freeze: bool = True, epsilon: float | None = None, layouts: dict[str, PlacedTable] | None = None) -> tuple[DataFrame, Progress]:
    """The k best combinations as (rank, score, ids), and what it took.

    With ``growth`` over 1 the rounds are logarithmic in the depth, so even a query that must read everything joins
    little more than one ordinary plan does."""
    if k < 0:
        raise ValueError("k must not be negative")
    frames = filtered(node)
    spark = next(iter(frames.values())).sparkSession
    prefixes = {leaf.name: Prefix(leaf, frames[leaf.name], (layouts or {}).get(leaf.name)) for leaf in node.leaves}
    progress = Progress()
    best: list[tuple] = []
    size = step
    while k:
        with ThreadPoolExecutor(len(prefixes)) as pool:  # jobs of different inputs run side by side
            list(pool.map(lambda p: p.deepen(int(size)), prefixes.values()))
        terms = []
        for i, leaf in enumerate(node.leaves):
            if prefixes[leaf.name].count == prefixes[leaf.name].old_count:
                continue
            part = {x.name: prefixes[x.name].new if j == i else prefixes[x.name].all if j < i else prefixes[x.name].old for j, x in enumerate(node.leaves)}
            if all(prefixes[x.name].count if j <= i else prefixes[x.name].old_count for j, x in enumerate(node.leaves)):
                terms.append(capped_join(node, part, k).withColumn("score", node.merged()).select("score", *node.ids))
        if terms:
            found = reduce(DataFrame.unionByName, terms)
            if len(best) == k:
                found = found.filter(F.col("score") >= F.lit(best[-1][0]))
            best += [(r["score"], tuple(r[c] for c in node.ids)) for r in found.orderBy(*node.order()).limit(k).collect()]  # k rows
            best = sorted(best, key=lambda b: (-b[0], b[1]))[:k]
        progress.rounds += 1
        edge = frontier(node, prefixes, bound)
        upper = max(edge.values(), default=None)
        kth = best[-1][0] if len(best) == k else None
        progress.trace.append({"round": progress.rounds, "scanned": sum(p.count for p in prefixes.values()), "lower": kth, "upper": upper})
        if upper is None:
            break
        if kth is not None:
            if kth > upper or (tie == "any" and kth == upper) or (epsilon is not None and kth > 0 and max(upper, kth) <= (1 + epsilon) * kth):
                break
            if freeze:
                for n, value in edge.items():
                    prefixes[n].frozen = value < kth
        size *= growth
    progress.sorted = {n: p.count for n, p in prefixes.items()}
    progress.retained_rows = progress.scanned + len(best)
    return local_rows(spark, node, best), progress


def lockstep(node: RankedNode, k: int, batch: int = 64) -> tuple[DataFrame, Progress]:
    """Baseline: all inputs are scanned at an equal pace until the frontier test holds, without choosing any."""
    return rounds(node, k, batch, 1.0, freeze=False)
