"""The condition library: every condition in its Spark form and in its scalar form.

A place is written "alias.column".  Conditions are ordinary Boolean Columns, so Catalyst extracts equalities for hash
joins, and ordinary Python predicates for the search kernel.
"""

from __future__ import annotations

import json
import re
from collections.abc import Callable, Sequence
from datetime import timedelta
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import Condition, Side, Span, equality, named


def _at(place: str) -> tuple[str, str, str]:
    alias, column = place.split(".", 1)
    return alias, column, named(alias, column)


def of(places: Sequence[str], column: Callable[..., Column], fn: Callable[..., bool], **more: Any) -> Condition:
    """A condition of the caller's own over some places, in both forms."""
    at = [_at(p) for p in places]
    return Condition(frozenset(a for a, _, _ in at), column(*[F.col(n) for _, _, n in at]), lambda r: bool(fn(*[r[n] for _, _, n in at])), **more)


def _keep(fn: Callable[..., bool]) -> Callable[..., bool]:
    """As in SQL, a null on either side is no match."""
    return lambda *v: all(x is not None for x in v) and fn(*v)


def side(place: str, what: str = "", column: Callable[[Column], Column] | None = None, fn: Callable[[Any], Any] | None = None) -> Side:
    """A column, or a value computed from it; ``what`` names the computation."""
    alias, own, name = _at(place)
    if column is None:
        return Side(alias, name, F.col(name), lambda r: r[name], (alias, own))
    return Side(alias, f"{what}({name})", column(F.col(name)), lambda r: None if r[name] is None else fn(r[name]))


def equal(a: str, b: str, factor: float | None = None) -> Condition:
    return equality(side(a), side(b), factor)


def null_safe_equal(a: str, b: str) -> Condition:
    return of([a, b], lambda x, y: x.eqNullSafe(y), lambda x, y: x == y)


def remainder(place: str, d: int, add: int = 0) -> Side:
    return side(place, f"{add} mod {d}", lambda x: F.pmod(x + add, F.lit(d)), lambda x: (x + add) % d)


def same_mod(a: str, b: str, d: int, add_a: int = 0, add_b: int = 0) -> Condition:
    """Equal remainders: a join attribute of d values, met with probability 1/d."""
    return equality(remainder(a, d, add_a), remainder(b, d, add_b), 1 / d)


def less(a: str, b: str) -> Condition:
    """a < b: above, before, left of, smaller."""
    return of([a, b], lambda x, y: x < y, _keep(lambda x, y: x < y))


above = before = left_of = smaller = less


def greater(a: str, b: str) -> Condition:
    return less(b, a)


below = after = right_of = bigger = greater


def _span(a: str, b: str, low: float, high: float, number: Callable[[Column], Column] = lambda x: x) -> Span:
    (x, _, p), (y, _, q) = _at(a), _at(b)
    return Span(x, y, number(F.col(p)), number(F.col(q)), low, high)


def near(a: str, b: str, distance: float) -> Condition:
    first = _at(a)[2]
    return of([a, b], lambda x, y: F.abs(x - y) <= distance, _keep(lambda x, y: abs(x - y) <= distance), target=_at(b)[:2], bound=lambda r: (r[first] - distance, r[first] + distance), span=_span(a, b, -distance, distance))


def within(a: str, b: str, low: float, high: float) -> Condition:
    """low <= b - a <= high."""
    first = _at(a)[2]
    return of([a, b], lambda x, y: (y - x).between(low, high), _keep(lambda x, y: low <= y - x <= high), target=_at(b)[:2], bound=lambda r: (r[first] + low, r[first] + high), span=_span(a, b, low, high))


def within_time(a: str, b: str, seconds: int, least: int = 0) -> Condition:
    """b comes ``least`` to ``seconds`` seconds after a."""
    first = _at(a)[2]
    return of(
        [a, b],
        lambda x, y: (y >= x + F.make_dt_interval(secs=F.lit(least))) & (y <= x + F.make_dt_interval(secs=F.lit(seconds))),
        _keep(lambda x, y: timedelta(seconds=least) <= y - x <= timedelta(seconds=seconds)),
        target=_at(b)[:2],
        bound=lambda r: (r[first] + timedelta(seconds=least), r[first] + timedelta(seconds=seconds)),
        span=_span(a, b, least * 1_000_000, seconds * 1_000_000, lambda x: F.unix_micros(x.cast("timestamp"))),
    )


def same_group_above_near(a: str, b: str, group: str, depth: str, gap: int) -> list[Condition]:
    """Two rows of one group, a above b by at most ``gap``: an equality and a range, so that the join can hash."""
    return [equal(f"{a}.{group}", f"{b}.{group}"), within(f"{a}.{depth}", f"{b}.{depth}", 1, gap)]


def inside_box(point: str, low: float, high: float) -> Condition:
    return of([point], lambda x: x.between(low, high), _keep(lambda x: low <= x <= high))


def overlaps(a_from: str, a_to: str, b_from: str, b_to: str) -> Condition:
    return of([a_from, a_to, b_from, b_to], lambda p, q, r, s: (p <= s) & (r <= q), _keep(lambda p, q, r, s: p <= s and r <= q))


def contains_text(text: str, part: str) -> Condition:
    return of([text, part], lambda x, y: x.contains(y), _keep(lambda x, y: y in x))


def like(text: str, pattern: str) -> Condition:
    rule = re.compile("".join(".*" if c == "%" else "." if c == "_" else re.escape(c) for c in pattern), re.S)
    return of([text], lambda x: x.like(pattern), _keep(lambda x: rule.fullmatch(x) is not None))


def regex_match(text: str, pattern: str) -> Condition:
    return of([text], lambda x: x.rlike(pattern), _keep(lambda x: re.search(pattern, x) is not None))


HOST = "^[a-zA-Z]+://([^/?#]+)"


def same_host(a: str, b: str) -> Condition:
    host = lambda x: (m := re.match(HOST, x)) and m[1] or ""
    return equality(*[side(p, "host", lambda x: F.regexp_extract(x, HOST, 1), host) for p in (a, b)])


def shares_item(a: str, b: str) -> Condition:
    return of([a, b], lambda x, y: F.arrays_overlap(x, y), _keep(lambda x, y: bool(set(x) & set(y))))


def similar(a: str, b: str, least: float) -> Condition:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, p: s + p)
    return of([a, b], lambda x, y: dot(x, y) >= least, _keep(lambda x, y: sum(p * q for p, q in zip(x, y)) >= least))


def json_equal(a: str, b: str, path: str) -> Condition:
    value = lambda x: json.loads(x).get(path)
    return equality(*[side(p, f"json {path}", lambda x: F.get_json_object(x, f"$.{path}"), value) for p in (a, b)])


def all_of(*parts: Condition) -> Condition:
    column = parts[0].column
    for p in parts[1:]:
        column = column & p.column
    return Condition(frozenset().union(*[p.aliases for p in parts]), column, lambda r: all(p.fn(r) for p in parts))


def any_of(*parts: Condition) -> Condition:
    column = parts[0].column
    for p in parts[1:]:
        column = column | p.column
    return Condition(frozenset().union(*[p.aliases for p in parts]), column, lambda r: any(p.fn(r) for p in parts))


def negate(part: Condition) -> Condition:
    return Condition(part.aliases, ~part.column, lambda r: not part.fn(r))


def udp(fn: Callable[..., bool], places: Sequence[str]) -> Condition:
    """An arbitrary Python predicate: an Arrow-batched pandas UDF in Spark, a plain call in the kernel."""
    import pandas as pd
    from pyspark.sql.functions import PandasUDFType

    def batched(*columns):
        return pd.Series([bool(fn(*row)) for row in zip(*columns)], dtype=bool)

    in_spark = F.pandas_udf(batched, "boolean", PandasUDFType.SCALAR)
    return of(places, lambda *c: in_spark(*c), fn)
