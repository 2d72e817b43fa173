"""Ranked inputs, conditions and the tree of ranked joins."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .merge import Merge


def named(alias: str, column: str) -> str:
    """The name that a column of an input has in joined rows."""
    return f"{alias}__{column}"


class RankedInput:
    """A table ordered by a score (descending, ties by id ascending) under an alias.

    Rows whose score is null or NaN are rejected (``on_null='error'`` raises instead when the input is read).  ``columns``
    are those that conditions look at or that the result should carry; only these are read from the source.
    """

    def __init__(self, name: str, df: DataFrame, score: Column | str, id: Sequence[str] | str, columns: Sequence[str] = (), score_range: tuple | None = None, unique: Sequence[str] | None = None, on_null: str = "drop"):
        if "__" in name:
            raise ValueError("an alias can't contain two underscores in a row")
        self.name = name
        self.id = [id] if isinstance(id, str) else list(id)
        self.columns = list(dict.fromkeys([*self.id, *columns]))
        self.score_range, self.unique = score_range, unique
        by = F.col(score) if isinstance(score, str) else score
        kept = df.select(by.alias("_score"), *self.columns)
        if on_null == "error":
            kept = kept.withColumn("_score", F.when(F.col("_score").isNull() | F.isnan(F.col("_score").cast("double")), F.raise_error(F.lit(f"{name}: a row has no score"))).otherwise(F.col("_score")))
        else:
            kept = kept.filter(F.col("_score").isNotNull() & ~F.isnan(F.col("_score").cast("double")))
        self.frame = kept.select(F.col("_score").alias(named(name, "score")), *[F.col(c).alias(named(name, c)) for c in self.columns])

    @classmethod
    def unranked(cls, name: str, df: DataFrame, id: Sequence[str] | str, columns: Sequence[str] = (), **more: Any) -> RankedInput:
        """An unordered table: every row scores 1."""
        return cls(name, df, F.lit(1).cast("long"), id, columns, **more)

    @property
    def leaves(self) -> list[RankedInput]:
        return [self]

    @property
    def score(self) -> str:
        return named(self.name, "score")

    @property
    def ids(self) -> list[str]:
        return [named(self.name, c) for c in self.id]

    def order(self) -> list[Column]:
        return [F.col(self.score).desc(), *[F.col(c).asc() for c in self.ids]]


@dataclass(frozen=True)
class Side:
    """One side of an equality: a value computed from one input, named by ``key`` so that equal sides can be told."""

    alias: str
    key: str
    column: Column
    fn: Callable[[dict], Any]
    place: tuple[str, str] | None = None


@dataclass(frozen=True)
class Span:
    """low <= b - a <= high for two numbers, each computed from one input: what a join can bin by."""

    a: str
    b: str
    at_a: Column
    at_b: Column
    low: int
    high: int


@dataclass(frozen=True)
class Condition:
    """A Boolean condition over rows of the given aliases.

    ``column`` is its Spark form over joined rows; ``fn`` takes a dict from ``alias__column`` to value and is used by
    the search kernel.  ``target``, if set, is the (alias, column) that an index can serve once the other aliases are
    bound; ``bound`` then gives, from such a dict, the wanted value or the (low, high) range.  ``factor`` is the share of
    the target's rows that a fetch is expected to return, if the caller knows it.  ``sides`` are those of an equality:
    equalities are transitive, so ``closed`` can add the pairs that follow, marked ``implied``.  ``span`` is set for a range.
    """

    aliases: frozenset
    column: Column
    fn: Callable[[dict], bool]
    target: tuple[str, str] | None = None
    bound: Callable[[dict], Any] | None = None
    factor: float | None = None
    equal: tuple[str, str] | None = None
    sides: tuple[Side, Side] | None = None
    implied: bool = False
    span: Span | None = None

    def reversed(self) -> Condition | None:
        """An equality with its sides exchanged as target and bound."""
        if not self.equal:
            return None
        a, b = self.equal
        return Condition(self.aliases, self.column, self.fn, (a.split("__")[0], a.split("__", 1)[1]), lambda r: r[b], self.factor, (b, a))


def equality(a: Side, b: Side, factor: float | None = None, implied: bool = False) -> Condition:
    """Equal values on both sides; as in SQL a null is equal to nothing."""

    left, right = a.fn, b.fn  # Columns must not travel to tasks with the scalar form

    def holds(r: dict) -> bool:
        x = left(r)
        return x is not None and x == right(r)

    plain = (named(*a.place), named(*b.place)) if a.place and b.place else None
    return Condition(frozenset((a.alias, b.alias)), a.column == b.column, holds, b.place if plain else None, a.fn if plain else None, factor, plain, (a, b), implied)


class Groups:
    """Disjoint groups of names."""

    def __init__(self) -> None:
        self.parent: dict[Any, Any] = {}

    def find(self, x: Any) -> Any:
        while (up := self.parent.get(x, x)) != x:
            x = up
        return x

    def unite(self, x: Any, y: Any) -> bool:
        """False if they were together already."""
        x, y = self.find(x), self.find(y)
        self.parent[x] = y
        return x != y


def closed(theta: Sequence[Condition]) -> list[Condition]:
    """The conditions with every equality between two inputs that follows from the given ones."""
    groups, sides, have = Groups(), {}, set()
    for c in theta:
        if c.sides:
            groups.unite(*[s.key for s in c.sides])
            sides |= {s.key: s for s in c.sides}
            have.add(frozenset(s.key for s in c.sides))
    out = list(theta)
    names = list(sides)
    for i, x in enumerate(names):
        for y in names[i + 1 :]:
            if sides[x].alias != sides[y].alias and frozenset((x, y)) not in have and groups.find(x) == groups.find(y):
                out.append(equality(sides[x], sides[y], implied=True))
    return out


@dataclass
class RankedNode:
    """A ranked join of inputs or of other nodes; its rows are ordered by the merged score and can be joined again."""

    name: str
    children: list
    theta: list[Condition]
    merge: Merge
    _leaves: list[RankedInput] = field(default_factory=list, init=False)

    def __post_init__(self) -> None:
        if not self.children:
            raise ValueError("a node needs a child")
        self._leaves = [leaf for c in self.children for leaf in c.leaves]
        names = [leaf.name for leaf in self._leaves]
        if len(set(names)) != len(names):
            raise ValueError("aliases must differ")
        for c in self.theta:
            if not c.aliases <= set(names):
                raise ValueError(f"unknown alias in {sorted(c.aliases)}")
        if self.merge.weights and len(self.merge.weights) != len(self.children):
            raise ValueError("one weight for each child")

    @property
    def leaves(self) -> list[RankedInput]:
        return self._leaves

    @property
    def score(self) -> str:
        return named(self.name, "score")

    @property
    def ids(self) -> list[str]:
        return [c for leaf in self.leaves for c in leaf.ids]

    def stated(self) -> list[Condition]:
        """The conditions of this node and of all nodes below, as they were given."""
        return [*self.theta, *[c for child in self.children if isinstance(child, RankedNode) for c in child.stated()]]

    def conditions(self) -> list[Condition]:
        """``stated`` and the equalities that follow from them."""
        return closed(self.stated())

    def merged(self) -> Column:
        """The score of joined leaf rows, through all levels."""
        return self.merge.column([c.merged() if isinstance(c, RankedNode) else F.col(c.score) for c in self.children])

    def merged_scalar(self, scores: dict[str, float]) -> float:
        return self.merge.scalar([c.merged_scalar(scores) if isinstance(c, RankedNode) else scores[c.name] for c in self.children])

    def order(self) -> list[Column]:
        return [F.col("score").desc(), *[F.col(c).asc() for c in self.ids]]


def flatten(node: RankedNode) -> RankedNode:
    """The same query in a single level, if all merges are weighted sums: weights multiply, conditions are conjoined."""
    from .merge import weighted_sum

    def weights(n: RankedNode, by: float) -> list:
        out = []
        for c, w in zip(n.children, n.merge.weights):
            out += weights(c, by * w) if isinstance(c, RankedNode) else [by * w]
        return out

    def check(n: RankedNode) -> None:
        if n.merge.name != "weighted_sum":
            raise ValueError("only weighted sums compose into one level")
        for c in n.children:
            if isinstance(c, RankedNode):
                check(c)

    check(node)
    return RankedNode(node.name, node.leaves, node.stated(), weighted_sum(weights(node, 1)))


def balanced(name: str, inputs: Sequence[Any], theta: Callable[[list[str], list[str]], list[Condition]], merge: Callable[[int], Merge]) -> RankedNode:
    """A balanced binary tree over the inputs; ``theta`` gives the conditions between the leaf aliases of two halves."""

    def build(part: list, label: str) -> Any:
        if len(part) == 1:
            return part[0]
        middle = (len(part) + 1) // 2
        left, right = build(part[:middle], label + "l"), build(part[middle:], label + "r")
        return RankedNode(label, [left, right], theta([x.name for x in left.leaves], [x.name for x in right.leaves]), merge(2))

    return build(list(inputs), name)
