"""Group-local search: if all inputs must agree in some columns, each group is solved on its own by the kernel in a task.

Groups are visited in descending order of the best score that they could hold, a batch at a time; the visit stops when
the next group's potential lies under the k-th score found.
"""

from __future__ import annotations


from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RankedNode, flatten
from ..sources.bands import Cursor
from ..sources.scratch import materialised
from .joins import filtered, local_rows
from .kernel import Search


class RowBands:
    """Rows that are already at hand as a source for ``Cursor``."""

    def __init__(self, rows: list[dict]):
        self.rows, self.at, self.done = rows, 0, False

    def take(self, n: int) -> list[dict]:
        got = self.rows[self.at : self.at + n]
        self.at += n
        self.done = self.at >= len(self.rows)
        return got


class _Leaf:
    def __init__(self, name: str, score: str, ids: list[str]):
        self.name, self.score, self.ids, self.score_range = name, score, ids, None
        self.leaves = [self]


def group_tops(node: RankedNode, frames: dict[str, DataFrame], by: dict[str, list[str]]) -> DataFrame:
    """(g0.., potential) of every group that has rows of all inputs."""
    parts = []
    for leaf in node.leaves:
        keys = [F.col(c).alias(f"g{i}") for i, c in enumerate(by[leaf.name])]
        parts.append(frames[leaf.name].groupBy(*keys).agg(F.max(leaf.score).alias(leaf.score)))
    names = [f"g{i}" for i in range(len(by[node.leaves[0].name]))]
    both = reduce(lambda a, b: a.join(b, names), parts)
    return both.select(*names, node.merged().alias("potential"))


def grouped(node: RankedNode, k: int, by: dict[str, list[str]], batch: int = 256) -> tuple[DataFrame, int]:
    """The k best, and how many groups were visited.  ``by`` names, per alias, the columns that must agree."""
    if any(isinstance(c, RankedNode) for c in node.children):
        node = flatten(node)
    frames = filtered(node)
    tops = materialised(group_tops(node, frames, by), "tops")
    names = tops.columns[:-1]
    spark = tops.sparkSession
    leaves = [_Leaf(x.name, x.score, x.ids) for x in node.leaves]
    plain = object.__new__(RankedNode)
    plain.__dict__ = {"name": node.name, "children": leaves, "theta": [c for c in node.conditions() if len(c.aliases) > 1], "merge": node.merge, "_leaves": leaves}
    # Columns stay on the driver; tasks need the scalar forms only
    plain.theta = [type(c)(c.aliases, None, c.fn) for c in plain.theta]
    merge = type(node.merge)(node.merge.name, None, node.merge.scalar, node.merge.weights)
    plain.merge = merge
    answers: list[tuple] = []
    visited, cut = 0, None
    order = [F.col("potential").desc(), *[F.col(n).asc() for n in names]]
    while True:
        due = tops if cut is None else tops.filter(cut)
        some = due.orderBy(*order).limit(batch).collect()  # one batch of group keys
        if not some or (len(answers) == k and some[0]["potential"] < answers[-1][0]) or not k:
            break
        visited += len(some)
        chosen = spark.createDataFrame(some, tops.schema).select(*names)
        rows = []
        for leaf in node.leaves:
            wide = frames[leaf.name].select(*[F.col(c).alias(f"g{i}") for i, c in enumerate(by[leaf.name])], F.lit(leaf.name).alias("leaf"), F.struct(*[F.col(c) for c in frames[leaf.name].columns]).alias(leaf.name))
            rows.append(wide.join(F.broadcast(chosen), names))
        together = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), rows)
        types = {f.name: f.dataType.simpleString() for leaf in node.leaves for f in leaf.frame.schema.fields}
        whole = all(types[leaf.score] in ("bigint", "int") for leaf in node.leaves)
        schema = f"score {'bigint' if whole else 'double'}, " + ", ".join(f"{c} {types[c]}" for c in node.ids)
        empty = pa.schema([("score", pa.int64() if whole else pa.float64()), *[(f.name, _arrow(f)) for leaf in node.leaves for f in leaf.frame.schema.fields if f.name in leaf.ids]])

        found = together.groupBy(*names).applyInArrow(_solver(plain, k, node.ids, [x.name for x in node.leaves], empty), schema)
        answers += [(r["score"], tuple(r[c] for c in node.ids)) for r in found.orderBy(*node.order()).limit(k).collect()]
        answers = sorted(answers, key=lambda a: (-a[0], a[1]))[:k]
        last = some[-1]
        later = F.lit(False)
        for i in reversed(range(len(names))):
            same = F.lit(True)
            for n in names[:i]:
                same = same & (F.col(n) == F.lit(last[n]))
            later = later | (same & (F.col(names[i]) > F.lit(last[names[i]])))
        cut = (F.col("potential") < F.lit(last["potential"])) | ((F.col("potential") == F.lit(last["potential"])) & later)
    return local_rows(spark, node, answers), visited


def _solver(plain, k: int, ids: list[str], aliases: list[str], empty: pa.Schema):
    def run(table: pa.Table) -> pa.Table:
        data: dict[str, list] = {a: [] for a in aliases}
        for r in table.to_pylist():
            data[r["leaf"]].append(r[r["leaf"]])
        cursors = {}
        for leaf in plain._leaves:
            rows = sorted(data[leaf.name], key=lambda r: (-r[leaf.score], tuple(r[c] for c in leaf.ids)))  # noqa: B023
            cursors[leaf.name] = Cursor(RowBands(rows), leaf.name, leaf.score, leaf.ids)
        got = Search(plain, cursors).take(k)
        columns = [pa.array([g[0] for g in got], empty.field(0).type), *[pa.array([g[1][i] for g in got], empty.field(i + 1).type) for i in range(len(ids))]]
        return pa.Table.from_arrays(columns, schema=empty)

    return run


def _arrow(f):
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(f.dataType)


