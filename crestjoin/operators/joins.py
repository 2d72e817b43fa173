"""Ranked joins as Spark plans: join then sort, seed and sweep, class cap, and the pieces that they share.

The conditions stay declarative, so Catalyst turns equalities into hash or merge joins and pushes one-input conditions
and score bounds to the file scans.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import Condition, Groups, RankedInput, RankedNode
from ..sources.scratch import materialised


def filtered(node: RankedNode) -> dict[str, DataFrame]:
    """The leaves with the conditions that look at one input alone."""
    out = {leaf.name: leaf.frame for leaf in node.leaves}
    for c in node.conditions():
        if len(c.aliases) == 1:
            (alias,) = c.aliases
            out[alias] = out[alias].filter(c.column)
    return out


def join_order(leaves: Sequence[RankedInput], theta: Sequence[Condition]) -> list[RankedInput]:
    """Leaves so that each, if possible, shares a condition (an equality first) with those before it."""
    rest, out = list(leaves), []
    while rest:
        have = {x.name for x in out}

        def rank(leaf: RankedInput) -> tuple:
            due = [c for c in theta if leaf.name in c.aliases and len(c.aliases) > 1 and c.aliases <= have | {leaf.name}]
            return (not any(c.sides for c in due), not due)

        best = min(rest, key=rank) if out else rest[0]
        out.append(best)
        rest.remove(best)
    return out


def due_now(theta: Sequence[Condition], before: set[str], name: str, known: Groups) -> list[Condition]:
    """The conditions that fall due when an input joins, without equalities that follow from those applied already."""
    due = [c for c in theta if name in c.aliases and len(c.aliases) > 1 and c.aliases <= before | {name}]
    return [c for c in sorted(due, key=lambda c: c.implied) if not c.sides or known.unite(*[s.key for s in c.sides])]


def join_on(left: DataFrame, right: DataFrame, name: str, due: Sequence[Condition], bins: bool = True) -> DataFrame:
    """left and right where all conditions hold.  With a range but no equality the range's bins are joined, since the
    engine would compare all pairs otherwise (as it does without ``bins``)."""
    if not due:
        return left.crossJoin(right)
    on = reduce(lambda a, b: a & b, [c.column for c in due])
    span = next((c.span for c in due if c.span and c.aliases == {c.span.a, c.span.b}), None)
    if span is None or not bins or any(c.sides for c in due):
        return left.join(right, on)
    width = max(1, span.high - span.low)
    first = F.floor((span.at_a + F.lit(span.low)) / F.lit(width))
    of_a, of_b = F.explode(F.array(first, first + 1)), F.floor(span.at_b / F.lit(width))
    of_right, of_left = (of_a, of_b) if name == span.a else (of_b, of_a)
    return left.withColumn("_bin", of_left).join(right.withColumn("_bin", of_right), "_bin").filter(on).drop("_bin")


def joined(node: RankedNode, frames: dict[str, DataFrame], bins: bool = True) -> DataFrame:
    """All valid combinations of the given leaf rows."""
    theta = node.conditions()
    done: set[str] = set()
    known = Groups()
    out: DataFrame | None = None
    for leaf in join_order(node.leaves, theta):
        out = frames[leaf.name] if out is None else join_on(out, frames[leaf.name], leaf.name, due_now(theta, done, leaf.name, known), bins)
        done.add(leaf.name)
    return out


def best(node: RankedNode, combinations: DataFrame, k: int) -> DataFrame:
    """(rank, score, ids) of the k best: a distributed take-ordered, then ranks over k rows."""
    if k < 0:
        raise ValueError("k must not be negative")
    top = combinations.withColumn("score", node.merged()).orderBy(*node.order()).limit(k)
    return ranked(top, node.order()).select("rank", "score", *node.ids)


def ranked(few: DataFrame, order: list) -> DataFrame:
    return few.withColumn("rank", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*order)))


def join_then_sort(node: RankedNode, k: int) -> DataFrame:
    """Baseline: the regular join, ordered and cut."""
    return best(node, joined(node, filtered(node)), k)


def materialise_children(node: RankedNode, k: int) -> DataFrame:
    """Baseline: every nested node is computed in full, ordered and written before its parent joins it."""

    def rows(n: RankedNode) -> DataFrame:
        frames: list[tuple[set, DataFrame]] = []
        for c in n.children:
            frames.append(({leaf.name for leaf in c.leaves}, materialised(rows(c).orderBy(F.col(c.score).desc())) if isinstance(c, RankedNode) else filtered(RankedNode("_", [c], [x for x in node.conditions() if x.aliases == {c.name}], n.merge.__class__("_", n.merge.column, n.merge.scalar)))[c.name]))
        names, out = frames[0]
        for more, df in frames[1:]:
            due = [c for c in n.theta if c.aliases <= names | more and not c.aliases <= names and not c.aliases <= more]
            names = names | more
            out = out.join(df, reduce(lambda a, b: a & b, [c.column for c in due])) if due else out.crossJoin(df)
        return out.withColumn(n.score, n.merge.column([F.col(c.score) for c in n.children]))

    top = rows(node).withColumn("score", F.col(node.score)).orderBy(*node.order()).limit(k)
    return ranked(top, node.order()).select("rank", "score", *node.ids)


def tops(frames: dict[str, DataFrame], node: RankedNode) -> dict[str, tuple]:
    """(greatest, least) score of each leaf; one aggregation each, served by file statistics where those exist."""
    out = {}
    for leaf in node.leaves:
        hi, lo = frames[leaf.name].agg(F.max(leaf.score), F.min(leaf.score)).first()
        out[leaf.name] = (hi, lo)
    return out


def least_scores(node: RankedNode, extremes: dict[str, tuple], wanted: float) -> dict[str, float]:
    """Per leaf, the least score of a row that can still be part of a combination of score ``wanted``."""
    out = {}
    for leaf in node.leaves:
        high = {n: t[0] for n, t in extremes.items()}
        low, top = extremes[leaf.name][1], extremes[leaf.name][0]

        def at(x: float) -> float:
            return node.merged_scalar(high | {leaf.name: x})

        if at(low) >= wanted:
            out[leaf.name] = low
            continue
        whole = isinstance(low, int) and isinstance(top, int)
        for _ in range(200):
            middle = (low + top) // 2 if whole else (low + top) / 2
            if middle in (low, top):
                break
            low, top = (low, middle) if at(middle) >= wanted else (middle, top)
        out[leaf.name] = top if whole else low
    return out


def sweep(node: RankedNode, k: int, seed_rows: int = 256) -> DataFrame:
    """Seed and sweep: the best rows of each input give a floor under the k-th score; one join of the rows whose potential
    reaches it gives the exact answer.  The floor is a literal, so it is pushed to the scans.

    Without a floor (too few combinations among the seeds) the seeds are widened, at last to everything."""
    frames = filtered(node)
    extremes = tops(frames, node)
    if k == 0 or any(t[0] is None for t in extremes.values()):
        return best(node, joined(node, frames), k)
    floor, most, rows = None, 1 << 20, seed_rows
    while floor is None and rows <= most:
        seeds = {leaf.name: frames[leaf.name].orderBy(*leaf.order()).limit(rows) for leaf in node.leaves}
        capped = capped_join(node, seeds, k)
        got = [r["score"] for r in capped.withColumn("score", node.merged()).select("score").orderBy(F.col("score").desc()).limit(k).collect()]  # k numbers
        floor = got[-1] if len(got) == k else None
        rows *= 16
    if floor is None:
        return best(node, joined(node, frames), k)
    bounds = least_scores(node, extremes, floor)
    swept = {leaf.name: frames[leaf.name].filter(F.col(leaf.score) >= F.lit(bounds[leaf.name])) for leaf in node.leaves}
    return best(node, capped_join(node, swept, k), k)


#: Rows of a broadcast table at most.
BROADCAST_ROWS = 1 << 18


def broadcast_sweep(node: RankedNode, side: str, k: int, bins: bool = True, seed_rows: int = 256, most: int | None = None) -> DataFrame:
    """The k best of a two-input join whose input ``side`` is broadcast, in tables of at most about ``most`` rows.

    A floor under the k-th score, from the best rows of each input, leaves the rows that can still reach it; without
    ``bins`` (all pairs are compared) the seeds are widened while the pairs left are far more than those of the seeds.
    What is left of ``side`` is broadcast whole if it is small, else in parts, one job each, whose answers raise the floor
    for the parts that follow.  No row that can be part of an answer is left out."""
    most = most or BROADCAST_ROWS
    frames = filtered(node)
    extremes = tops(frames, node)
    other = next(n for n in frames if n != side)
    if k == 0 or any(t[0] is None for t in extremes.values()):
        return best(node, joined(node, frames | {side: frames[side].hint("broadcast")}, bins), k)

    def swept(floor) -> dict[str, DataFrame]:
        if floor is None:
            return frames
        bounds = least_scores(node, extremes, floor)
        return {leaf.name: frames[leaf.name].filter(F.col(leaf.score) >= F.lit(bounds[leaf.name])) for leaf in node.leaves}

    def answers(of: dict[str, DataFrame]) -> list[tuple]:
        return [(r["score"], tuple(r[c] for c in node.ids)) for r in best(node, joined(node, of | {side: of[side].hint("broadcast")}, bins), k).collect()]  # k rows

    size = {n: f.count() for n, f in frames.items()}
    total, rows, floor, left = dict(size), seed_rows, None, size
    while rows <= most and max(total.values()) > rows and (floor is None or (not bins and left[side] * left[other] > 16 * rows * rows)):
        got = answers({leaf.name: frames[leaf.name].orderBy(*leaf.order()).limit(rows) for leaf in node.leaves})
        floor = got[-1][0] if len(got) == k else None
        if floor is not None:
            left = {n: f.count() for n, f in swept(floor).items()}
        rows *= 4 if not bins else 16
    parts = -(-left[side] // most)
    if parts <= 1:
        now = swept(floor)
        return best(node, joined(node, now | {side: now[side].hint("broadcast")}, bins), k)
    leaf, found = next(x for x in node.leaves if x.name == side), []
    for part in range(parts):
        now = swept(floor)
        found = sorted(found + answers(now | {side: now[side].filter(F.pmod(F.xxhash64(*leaf.ids), F.lit(parts)) == part)}), key=lambda a: (-a[0], a[1]))[:k]
        floor = found[-1][0] if len(found) == k else floor
    return local_rows(leaf.frame.sparkSession, node, found)


def looked_at(node: RankedNode, alias: str) -> list[str]:
    """The columns of an input that conditions with other inputs look at, as they stand in joined rows."""
    leaf = next(x for x in node.leaves if x.name == alias)
    named = [f"{alias}__{c}" for c in leaf.columns]
    return [c for c in named if c not in leaf.ids] or []


def classes(node: RankedNode, alias: str, attributes: dict[str, list] | None) -> list | None:
    if attributes is None:
        return None
    return attributes.get(alias)


def capped_join(node: RankedNode, frames: dict[str, DataFrame], k: int, attributes: dict[str, list] | None = None) -> DataFrame:
    """The join with interchangeable rows capped: rows of one input that agree in all that conditions look at can stand
    for each other, so only the k best of each such class matter; the same holds for partial combinations after each
    join.  ``attributes`` gives those Columns per alias (default: the node's own, if it has them)."""
    attributes = attributes or getattr(node, "attributes", None)
    if attributes is None or any(isinstance(c, RankedNode) for c in node.children):
        return joined(node, frames)
    weights = dict(zip([c.name for c in node.children], node.children))
    theta = node.conditions()
    out, names, known = None, [], Groups()
    leaves = join_order(node.leaves, theta)
    for leaf in leaves:
        own = frames[leaf.name]
        by = attributes[leaf.name]
        if by:
            place = F.row_number().over(Window.partitionBy(*by).orderBy(*leaf.order()))
            own = own.withColumn("_place", place).filter(F.col("_place") <= k).drop("_place")
        if out is None:
            out, names = own, [leaf.name]
            continue
        out = join_on(out, own, leaf.name, due_now(theta, set(names), leaf.name, known))
        names.append(leaf.name)
        if len(names) < len(leaves) and node.merge.name == "weighted_sum":
            part = reduce(lambda a, b: a + b, [F.col(weights[n].score) * F.lit(node.merge.weights[[c.name for c in node.children].index(n)]) for n in names])
            ids = [F.col(c).asc() for x in node.leaves if x.name in names for c in x.ids]
            by = [a for n in names for a in attributes[n]]
            place = F.row_number().over(Window.partitionBy(*by).orderBy(part.desc(), *ids))
            out = out.withColumn("_place", place).filter(F.col("_place") <= k).drop("_place")
    return out


def class_cap(node: RankedNode, k: int, attributes: dict[str, list] | None = None) -> DataFrame:
    return best(node, capped_join(node, filtered(node), k, attributes), k)


def local_rows(spark: SparkSession, node: RankedNode, answers: list) -> DataFrame:
    """Answers of the kernel as (rank, score, ids)."""
    types = {f.name: f.dataType for leaf in node.leaves for f in leaf.frame.schema.fields}
    from pyspark.sql import types as T

    whole = all(isinstance(a[0], int) for a in answers)
    schema = T.StructType([T.StructField("rank", T.IntegerType()), T.StructField("score", T.LongType() if whole else T.DoubleType()), *[T.StructField(c, types[c]) for c in node.ids]])
    return spark.createDataFrame([(i + 1, a[0] if whole else float(a[0]), *a[1]) for i, a in enumerate(answers)], schema)
