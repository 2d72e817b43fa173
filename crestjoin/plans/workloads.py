"""The experiment workloads on the given tables, each as a tree of ranked inputs and as the SQL that it must equal."""

from __future__ import annotations

import random
from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import merge as M
from ..functions import conditions as C
from ..functions import shapes
from ..model import RankedInput, RankedNode, balanced

LINE = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def cents(column: str) -> str:
    return f"CAST(round({column} * 100) AS BIGINT)"


@dataclass(frozen=True)
class Part:
    """One input in SQL: alias, rows, score, ids, θ-columns for the capped form."""

    alias: str
    rows: str
    score: str
    ids: tuple
    classes: tuple = ()


def topk_sql(parts: list[Part], where: str, merged: str, k: int, cap: bool = False) -> str:
    """Join, order, cut.  With ``cap`` the rows of each class, and partial combinations after each join, are cut to the k
    best first, since rows that agree in all that conditions look at are interchangeable."""
    ids = [f'"{p.alias}__{i}"' for p in parts for i in p.ids]
    order = ", ".join(["score DESC", *ids])
    head = f"SELECT CAST(row_number() OVER (ORDER BY {order}) AS INTEGER) AS rank, CAST(score AS BIGINT) AS score, {', '.join(ids)} FROM"
    if not cap:
        sources = ", ".join(f"(SELECT *, {p.score} AS score FROM {p.rows} r) {p.alias}" for p in parts)
        chosen = ", ".join(f'{p.alias}.{i} AS "{p.alias}__{i}"' for p in parts for i in p.ids)
        return f"{head} (SELECT {merged} AS score, {chosen} FROM {sources} WHERE {where}) t ORDER BY {order} LIMIT {k}"
    # merged is a list of whole weights here, where the class columns c0.. must be equal
    weights = [int(w) for w in merged.split(",")]
    steps = []
    for p in parts:
        own = ", ".join(f'{i} AS "{p.alias}__{i}"' for i in p.ids)
        classes = ", ".join(f"{c} AS {p.alias}_c{n}" for n, c in enumerate(p.classes))
        by = ", ".join(f"{p.alias}_c{n}" for n in range(len(p.classes)))
        steps.append(f"in_{p.alias} AS (SELECT * FROM (SELECT {p.score} AS {p.alias}_score, {own}, {classes} FROM {p.rows} r) t QUALIFY row_number() OVER (PARTITION BY {by} ORDER BY {p.alias}_score DESC, {', '.join(f'\"{p.alias}__{i}\"' for i in p.ids)}) <= {k})")
    sofar = f"in_{parts[0].alias}"
    conditions = where.split(" ;; ") if where else [""] * (len(parts) - 1)
    for n, p in enumerate(parts[1:], 1):
        part = " + ".join(f"{weights[i]} * {q.alias}_score" for i, q in enumerate(parts[: n + 1]))
        by = ", ".join(f"{q.alias}_c{x}" for q in parts[: n + 1] for x in range(len(q.classes)))
        have = ", ".join(f'"{q.alias}__{i}"' for q in parts[: n + 1] for i in q.ids)
        steps.append(f"j{n} AS (SELECT * FROM {sofar}, in_{p.alias} WHERE {conditions[n - 1]} QUALIFY row_number() OVER (PARTITION BY {by} ORDER BY {part} DESC, {have}) <= {k})")
        sofar = f"j{n}"
    total = " + ".join(f"{w} * {p.alias}_score" for w, p in zip(weights, parts))
    return f"WITH {', '.join(steps)} {head} (SELECT {total} AS score, {', '.join(ids)} FROM {sofar}) t ORDER BY {order} LIMIT {k}"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Workload:
    name: str
    build: Callable[[SparkSession, str], RankedNode]
    sql: Callable[[int], str]
    k: int
    by: dict | None = None
    #: (parts, where, weights) of two-input workloads, for SQL that needs more than the answers
    pieces: tuple | None = None


def lockstep_sql(w: Workload, k: int, batch: int) -> str:
    """(rounds, rows read) of two inputs read at an equal pace: the first multiple of the batch at which the k-th best
    combination among the rows read beats every combination that uses an unread row, or at which all is read."""
    (a, b), where, (wa, wb) = w.pieces
    rows = lambda p: f"(SELECT *, {p.score} AS score, row_number() OVER (ORDER BY {p.score} DESC, {', '.join(p.ids)}) AS place FROM {p.rows} r)"
    return f"""
WITH ra AS {rows(a)}, rb AS {rows(b)}, pairs AS (SELECT greatest({a.alias}.place, {b.alias}.place) AS depth, {wa} * {a.alias}.score + {wb} * {b.alias}.score AS score FROM ra {a.alias}, rb {b.alias} WHERE {where}
), sizes AS (SELECT (SELECT count(*) FROM ra) AS na, (SELECT count(*) FROM rb) AS nb
), turns AS (SELECT i AS turn, least(i * {batch}, na) AS da, least(i * {batch}, nb) AS db, i * {batch} > na AS ea, i * {batch} > nb AS eb FROM sizes, LATERAL (SELECT unnest(range(1, CAST(greatest(na, nb) // {batch} + 3 AS BIGINT))) AS i) x
), edges AS (SELECT t.*, greatest(CASE WHEN ea THEN NULL ELSE {wa} * x.score + {wb} * tb.score END, CASE WHEN eb THEN NULL ELSE {wa} * ta.score + {wb} * y.score END) AS upper
  FROM turns t JOIN ra x ON x.place = t.da JOIN rb y ON y.place = t.db JOIN ra ta ON ta.place = 1 JOIN rb tb ON tb.place = 1
), found AS (SELECT e.turn, e.da, e.db, e.upper, (SELECT count(*) FROM pairs p WHERE p.depth <= e.turn * {batch} AND p.score > e.upper) AS beaten FROM edges e)
SELECT CAST(turn AS INTEGER) AS rounds, CAST(da + db AS BIGINT) AS scanned FROM found WHERE upper IS NULL OR beaten >= {k} ORDER BY turn LIMIT 1"""


def _rock(spark: SparkSession, sf_dir: str, alias: str, flag: str) -> RankedInput:
    lines = table(spark, sf_dir, "lineitem").filter(F.col("l_returnflag") == flag)
    return RankedInput(alias, lines, F.expr(cents("l_extendedprice")), LINE)


def _rock_sql(alias: str, flag: str) -> Part:
    return Part(alias, f"(SELECT * FROM lineitem WHERE l_returnflag = '{flag}')", cents("l_extendedprice"), tuple(LINE))


def layers(k: int = 30) -> Workload:
    """A layer of one kind above another in the same hole, at most two apart."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        return RankedNode("layers", [_rock(spark, sf_dir, "a", "R"), _rock(spark, sf_dir, "b", "A")], C.same_group_above_near("a", "b", "l_orderkey", "l_linenumber", 2), M.weighted_sum([700, 300]))

    where = "a.l_orderkey = b.l_orderkey AND b.l_linenumber - a.l_linenumber BETWEEN 1 AND 2"
    return Workload("layers", build, lambda k: topk_sql([_rock_sql("a", "R"), _rock_sql("b", "A")], where, "700 * a.score + 300 * b.score", k), k, {"a": ["a__l_orderkey"], "b": ["b__l_orderkey"]})


def _delta_theta() -> list:
    return [*C.same_group_above_near("a", "b", "l_orderkey", "l_linenumber", 2)], [*C.same_group_above_near("b", "c", "l_orderkey", "l_linenumber", 2)]


DELTA_WHERE = "a.l_orderkey = b.l_orderkey AND b.l_linenumber - a.l_linenumber BETWEEN 1 AND 2 AND b.l_orderkey = c.l_orderkey AND c.l_linenumber - b.l_linenumber BETWEEN 1 AND 2"
DELTA_BY = {x: [f"{x}__l_orderkey"] for x in "abc"}


def _delta_sql(k: int) -> str:
    return topk_sql([_rock_sql("a", "R"), _rock_sql("b", "A"), _rock_sql("c", "N")], DELTA_WHERE, "500 * a.score + 300 * b.score + 200 * c.score", k)


def delta_flat(k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        ab, bc = _delta_theta()
        return RankedNode("delta", [_rock(spark, sf_dir, "a", "R"), _rock(spark, sf_dir, "b", "A"), _rock(spark, sf_dir, "c", "N")], ab + bc, M.weighted_sum([500, 300, 200]))

    return Workload("delta_flat", build, _delta_sql, k, DELTA_BY)


def delta_nested(k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        ab, bc = _delta_theta()
        upper = RankedNode("upper", [_rock(spark, sf_dir, "a", "R"), _rock(spark, sf_dir, "b", "A")], ab, M.weighted_sum([5, 3]))
        return RankedNode("delta", [upper, _rock(spark, sf_dir, "c", "N")], bc, M.weighted_sum([100, 200]))

    return Workload("delta_nested", build, _delta_sql, k, DELTA_BY)


KINDS = {"a": ("PROMO", "LARGE"), "b": ("MEDIUM", "STANDARD"), "c": ("SMALL", "ECONOMY")}


def delta_views(k: int = 30) -> Workload:
    """The leaves are views themselves: lines with their part, of a class of types, scored by both prices."""

    def leaf(spark: SparkSession, sf_dir: str, alias: str) -> RankedInput:
        both = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).filter(F.col("p_type").isin(*KINDS[alias]))
        return RankedInput(alias, both, F.expr(f"7 * {cents('l_extendedprice')} + 3 * {cents('p_retailprice')}"), LINE)

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        ab, bc = _delta_theta()
        return RankedNode("views", [leaf(spark, sf_dir, x) for x in "abc"], ab + bc, M.weighted_sum([500, 300, 200]))

    def sql(k: int) -> str:
        parts = [Part(x, f"(SELECT * FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_type IN {KINDS[x]})", f"7 * {cents('l_extendedprice')} + 3 * {cents('p_retailprice')}", tuple(LINE)) for x in "abc"]
        return topk_sql(parts, DELTA_WHERE, "500 * a.score + 300 * b.score + 200 * c.score", k)

    return Workload("delta_views", build, sql, k, DELTA_BY)


def turns(k: int = 30) -> Workload:
    def leaf(spark: SparkSession, sf_dir: str, alias: str, role: str) -> RankedInput:
        return RankedInput(alias, table(spark, sf_dir, "conversations").filter(F.col("role") == role), F.length("text").cast("long"), ["conv_id", "turn"])

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        return RankedNode("turns", [leaf(spark, sf_dir, "u", "user"), leaf(spark, sf_dir, "s", "assistant")], [C.equal("u.conv_id", "s.conv_id"), C.within("u.turn", "s.turn", 1, 1)], M.weighted_sum([700, 300]))

    parts = [Part(x, f"(SELECT * FROM conversations WHERE role = '{r}')", "CAST(length(text) AS BIGINT)", ("conv_id", "turn")) for x, r in (("u", "user"), ("s", "assistant"))]
    return Workload("turns", build, lambda k: topk_sql(parts, "u.conv_id = s.conv_id AND s.turn - u.turn = 1", "700 * u.score + 300 * s.score", k), k, {"u": ["u__conv_id"], "s": ["s__conv_id"]}, (tuple(parts), "u.conv_id = s.conv_id AND s.turn - u.turn = 1", (700, 300)))


#: By name, a merge of two inputs and its SQL over scores x and y.
MERGES = {
    "weighted_mean": (lambda: M.weighted_mean([3, 1]), "{x} * CAST(0.75 AS DOUBLE) + {y} * CAST(0.25 AS DOUBLE)"),
    "total": (lambda: M.total(2), "{x} + {y}"),
    "minimum": (M.minimum, "least({x}, {y})"),
    "maximum": (M.maximum, "greatest({x}, {y})"),
    "product": (M.product, "{x} * {y}"),
    "geometric_mean": (lambda: M.geometric_mean([1, 3]), "pow({x}, CAST(0.25 AS DOUBLE)) * pow({y}, CAST(0.75 AS DOUBLE))"),
    "power_mean": (lambda: M.power_mean(2, [1, 1]), "pow(pow({x}, 2) * CAST(0.5 AS DOUBLE) + pow({y}, 2) * CAST(0.5 AS DOUBLE), CAST(0.5 AS DOUBLE))"),
    "custom": (lambda: M.custom(2, lambda c: c[0] * 2 + F.least(c[0], c[1]), lambda v: v[0] * 2 + min(v)), "2 * {x} + least({x}, {y})"),
}


def merged_turns(merge: str, k: int = 30) -> Workload:
    """The turns of a conversation under another merge; scores are compared as whole millionths."""
    make, text = MERGES[merge]

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        node = turns().build(spark, sf_dir)
        made = make()
        whole = M.Merge(made.name, lambda c: F.round(made.column(c) * 1_000_000).cast("long"), lambda v: round(made.scalar(v) * 1_000_000))
        return RankedNode("turns", node.children, node.theta, whole)

    parts, where, _ = turns().pieces
    score = f"CAST(round(({text.format(x='u.score', y='s.score')}) * 1000000) AS BIGINT)"
    return Workload(f"merge_{merge}", build, lambda k: topk_sql(list(parts), where, score, k), k)


def _pairs(name: str, table_name: str, score: str, ids: tuple, columns: tuple, theta: Callable[[], list], where: str, only: str = "true") -> Workload:
    """Two roles over one table, joined under a condition of the library."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        rows = table(spark, sf_dir, table_name).filter(only)
        return RankedNode(name, [RankedInput(x, rows, F.expr(score), list(ids), list(columns)) for x in "ab"], theta(), M.weighted_sum([700, 300]))

    parts = [Part(x, f"(SELECT * FROM {table_name} WHERE {only})", score, ids) for x in "ab"]
    return Workload(name, build, lambda k: topk_sql(parts, where, "700 * a.score + 300 * b.score", k), 30)


_SUPPLIER = ("supplier", cents("s_acctbal") + " + 100000", ("s_suppkey",), ("s_nationkey",))
_LESS = "a.s_suppkey < b.s_suppkey"


def _suppliers(name: str, theta: Callable[[], list], where: str) -> Workload:
    return _pairs(name, *_SUPPLIER, lambda: [*theta(), C.less("a.s_suppkey", "b.s_suppkey")], f"{where} AND {_LESS}")


CONDITIONS = {
    "null_safe_equal": _suppliers("nse", lambda: [C.null_safe_equal("a.s_nationkey", "b.s_nationkey")], "a.s_nationkey IS NOT DISTINCT FROM b.s_nationkey"),
    "inside_box": _suppliers("box", lambda: [C.inside_box("a.s_nationkey", 3, 9), C.equal("a.s_nationkey", "b.s_nationkey")], "a.s_nationkey BETWEEN 3 AND 9 AND a.s_nationkey = b.s_nationkey"),
    "near": _suppliers("near", lambda: [C.near("a.s_nationkey", "b.s_nationkey", 1)], "abs(a.s_nationkey - b.s_nationkey) <= 1"),
    "overlaps": _suppliers("laps", lambda: [C.overlaps("a.s_nationkey", "a.s_suppkey", "b.s_nationkey", "b.s_suppkey"), C.equal("a.s_nationkey", "b.s_nationkey")], "a.s_nationkey <= b.s_suppkey AND b.s_nationkey <= a.s_suppkey AND a.s_nationkey = b.s_nationkey"),
    "any_of": _suppliers("any", lambda: [C.any_of(C.same_mod("a.s_nationkey", "b.s_nationkey", 7), C.near("a.s_suppkey", "b.s_suppkey", 2))], "(a.s_nationkey % 7 = b.s_nationkey % 7 OR abs(a.s_suppkey - b.s_suppkey) <= 2)"),
    "all_of": _suppliers("all", lambda: [C.all_of(C.same_mod("a.s_nationkey", "b.s_nationkey", 7), C.less("a.s_nationkey", "b.s_nationkey"))], "a.s_nationkey % 7 = b.s_nationkey % 7 AND a.s_nationkey < b.s_nationkey"),
    "negate": _suppliers("not", lambda: [C.negate(C.equal("a.s_nationkey", "b.s_nationkey")), C.same_mod("a.s_nationkey", "b.s_nationkey", 5)], "NOT (a.s_nationkey = b.s_nationkey) AND a.s_nationkey % 5 = b.s_nationkey % 5"),
    "udp": _suppliers("udp", lambda: [C.udp(lambda x, y: (x * y) % 11 == 3, ["a.s_nationkey", "b.s_nationkey"]), C.same_mod("a.s_nationkey", "b.s_nationkey", 2)], "(a.s_nationkey * b.s_nationkey) % 11 = 3 AND a.s_nationkey % 2 = b.s_nationkey % 2"),
    "like": _pairs("like", "pages", "CAST(length(html) AS BIGINT)", ("page_id",), ("url",), lambda: [C.like("a.url", "http%/en/%"), C.same_host("a.url", "b.url")], f"a.url LIKE 'http%/en/%' AND regexp_extract(a.url, '{C.HOST}', 1) = regexp_extract(b.url, '{C.HOST}', 1)"),
    "regex_match": _pairs("regex", "pages", "CAST(length(html) AS BIGINT)", ("page_id",), ("url",), lambda: [C.regex_match("a.url", "[0-9]$"), C.same_host("a.url", "b.url")], f"regexp_matches(a.url, '[0-9]$') AND regexp_extract(a.url, '{C.HOST}', 1) = regexp_extract(b.url, '{C.HOST}', 1)"),
    "similar": _pairs("similar", "embeddings", "CAST(1000 + label AS BIGINT)", ("vec_id",), ("embedding", "label"), lambda: [C.similar("a.embedding", "b.embedding", 0.25), C.equal("a.label", "b.label"), C.less("a.vec_id", "b.vec_id")], "list_sum(list_transform(range(1, 65), lambda i: CAST(a.embedding[i] AS DOUBLE) * CAST(b.embedding[i] AS DOUBLE))) >= 0.25 AND a.label = b.label AND a.vec_id < b.vec_id", "vec_id < 400"),
}


def shares_item(k: int = 30) -> Workload:
    """Two documents whose first words have one in common, as arrays."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        docs = table(spark, sf_dir, "documents").filter("lang = 'fr'").withColumn("words", F.slice(F.split("text", " "), 1, 2))
        return RankedNode("items", [RankedInput(x, docs, "n_chars", "doc_id", ["words"]) for x in "ab"], [C.shares_item("a.words", "b.words"), C.less("a.doc_id", "b.doc_id")], M.weighted_sum([700, 300]))

    parts = [Part(x, "(SELECT doc_id, n_chars, list_slice(string_split(text, ' '), 1, 2) AS words FROM documents WHERE lang = 'fr')", "n_chars", ("doc_id",)) for x in "ab"]
    return Workload("shares_item", build, lambda k: topk_sql(parts, "list_has_any(a.words, b.words) AND a.doc_id < b.doc_id", "700 * a.score + 300 * b.score", k), k)


CONDITIONS["shares_item"] = shares_item()


def _events(spark: SparkSession, sf_dir: str, alias: str, kind: str, columns: tuple = ("ts", "user_id", "props")) -> RankedInput:
    return RankedInput(alias, table(spark, sf_dir, "events").filter(F.col("event_type") == kind), F.expr(cents("value")), "event_id", columns)


def _event_part(alias: str, kind: str) -> Part:
    return Part(alias, f"(SELECT * FROM events WHERE event_type = '{kind}')", cents("value"), ("event_id",))


def view_purchase(user: bool, seconds: int, k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        theta = [C.within_time("v.ts", "p.ts", seconds, 0), C.before("v.ts", "p.ts")] + ([C.equal("v.user_id", "p.user_id")] if user else [])
        return RankedNode("shop", [_events(spark, sf_dir, "v", "view"), _events(spark, sf_dir, "p", "purchase")], theta, M.weighted_sum([700, 300]))

    where = f"v.ts < p.ts AND p.ts <= v.ts + INTERVAL {seconds} SECOND" + (" AND v.user_id = p.user_id" if user else "")
    return Workload("view_purchase_user" if user else "view_then_purchase", build, lambda k: topk_sql([_event_part("v", "view"), _event_part("p", "purchase")], where, "700 * v.score + 300 * p.score", k), k, {"v": ["v__user_id"], "p": ["p__user_id"]} if user else None)


def json_pairs(k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        return RankedNode("json", [_events(spark, sf_dir, "v", "view"), _events(spark, sf_dir, "p", "purchase")], [C.json_equal("v.props", "p.props", "k")], M.weighted_sum([700, 300]))

    where = "json_extract_string(v.props, '$.k') = json_extract_string(p.props, '$.k')"
    return Workload("json_pairs", build, lambda k: topk_sql([_event_part("v", "view"), _event_part("p", "purchase")], where, "700 * v.score + 300 * p.score", k), k)


# ------------------------------------------------------------------------------------------------------ unique keys
def key_part(three: bool = False, k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        part, lines = table(spark, sf_dir, "part"), table(spark, sf_dir, "lineitem")
        sums = lines.groupBy("l_partkey").agg(F.sum(F.expr(cents("l_extendedprice"))).alias("revenue"), F.sum(F.expr("CAST(l_quantity AS BIGINT)")).alias("quantity")).withColumnRenamed("l_partkey", "p_partkey")
        inputs = [RankedInput("p", part, F.expr(cents("p_retailprice")), "p_partkey", unique=["p_partkey"]), RankedInput("r", sums, "revenue", "p_partkey", unique=["p_partkey"])]
        theta = [C.equal("p.p_partkey", "r.p_partkey")]
        if three:
            inputs.append(RankedInput("q", sums, "quantity", "p_partkey", unique=["p_partkey"]))
            theta.append(C.equal("p.p_partkey", "q.p_partkey"))
        return RankedNode("parts", inputs, theta, M.weighted_sum([3000, 10] + [50000] * three))

    sums = f"(SELECT l_partkey AS p_partkey, CAST(sum({cents('l_extendedprice')}) AS BIGINT) AS revenue, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem GROUP BY l_partkey)"
    parts = [Part("p", "part", cents("p_retailprice"), ("p_partkey",)), Part("r", sums, "revenue", ("p_partkey",))] + ([Part("q", sums, "quantity", ("p_partkey",))] if three else [])
    where = "p.p_partkey = r.p_partkey" + (" AND p.p_partkey = q.p_partkey" if three else "")
    by = {x: [f"{x}__p_partkey"] for x in ("p", "r", "q")[: 2 + three]}
    return Workload("key_part3" if three else "key_part", build, lambda k: topk_sql(parts, where, "3000 * p.score + 10 * r.score" + (" + 50000 * q.score" if three else ""), k), k, by)


def key_customer(k: int = 30) -> Workload:
    """Balances can be negative: they are shifted to start at 0."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        bought = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.sum(F.expr(cents("o_totalprice"))).alias("spent"))
        inputs = [RankedInput("c", table(spark, sf_dir, "customer"), F.expr(cents("c_acctbal") + " + 100000"), "c_custkey", unique=["c_custkey"]), RankedInput("o", bought, "spent", "c_custkey", unique=["c_custkey"])]
        return RankedNode("customers", inputs, [C.equal("c.c_custkey", "o.c_custkey")], M.weighted_sum([300, 1]))

    parts = [Part("c", "customer", cents("c_acctbal") + " + 100000", ("c_custkey",)), Part("o", f"(SELECT o_custkey AS c_custkey, CAST(sum({cents('o_totalprice')}) AS BIGINT) AS spent FROM orders GROUP BY o_custkey)", "spent", ("c_custkey",))]
    return Workload("key_customer", build, lambda k: topk_sql(parts, "c.c_custkey = o.c_custkey", "300 * c.score + o.score", k), k, {x: [f"{x}__c_custkey"] for x in "co"}, (tuple(parts), "c.c_custkey = o.c_custkey", (300, 1)))


def similarity(probe: list[float]):
    terms = F.zip_with("embedding", F.array(*[F.lit(float(x)) for x in probe]), lambda a, b: a.cast("double") * b)
    return F.round(F.aggregate(terms, F.lit(0.0), lambda s, x: s + x) * 1_000_000).cast("long")


SIMILARITY = "CAST(round(list_sum(list_transform(range(1, 65), lambda i: CAST(embedding[i] AS DOUBLE) * CAST(probe[i] AS DOUBLE))) * 1000000) AS BIGINT)"


def _near(spark: SparkSession, sf_dir: str, alias: str, probe_id: int) -> RankedInput:
    vectors = table(spark, sf_dir, "embeddings")
    found = vectors.filter(F.col("vec_id") == probe_id).select("embedding").head(1)  # one probe vector
    return RankedInput(alias, vectors, similarity(found[0][0] if found else [0.0] * 64), "vec_id", ["label"])


def _near_part(alias: str, probe_id: int) -> Part:
    return Part(alias, f"(SELECT e.*, p.embedding AS probe FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = {probe_id}) p)", SIMILARITY, ("vec_id",))


def vectors(same: str, k: int = 30) -> Workload:
    """Two similarity rankings, of one vector (unique key) or of two vectors of one label."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        theta = [C.equal("a.vec_id", "b.vec_id")] if same == "key" else [C.equal("a.label", "b.label"), C.less("a.vec_id", "b.vec_id")]
        return RankedNode("vectors", [_near(spark, sf_dir, "a", 0), _near(spark, sf_dir, "b", 7)], theta, M.weighted_sum([600, 400]))

    where = "a.vec_id = b.vec_id" if same == "key" else "a.label = b.label AND a.vec_id < b.vec_id"
    by = {x: [f"{x}__{'vec_id' if same == 'key' else 'label'}"] for x in "ab"}
    return Workload("key_vectors" if same == "key" else "vector_pair", build, lambda k: topk_sql([_near_part("a", 0), _near_part("b", 7)], where, "600 * a.score + 400 * b.score", k), k, by)


# -------------------------------------------------------------------------------------------------- other domains
def order_line(late: bool = False, k: int = 30) -> Workload:
    """One partner each in a large table, the extreme of selectivity; ``late`` also asks for shipping before the order."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [RankedInput("o", table(spark, sf_dir, "orders"), F.expr(cents("o_totalprice")), "o_orderkey", ["o_orderdate"]), RankedInput("l", table(spark, sf_dir, "lineitem"), F.expr(cents("l_extendedprice")), LINE, ["l_shipdate"])]
        theta = [C.equal("o.o_orderkey", "l.l_orderkey")] + ([C.before("l.l_shipdate", "o.o_orderdate")] if late else [])
        return RankedNode("ship", inputs, theta, M.weighted_sum([500, 500]))

    parts = [Part("o", "orders", cents("o_totalprice"), ("o_orderkey",)), Part("l", "lineitem", cents("l_extendedprice"), tuple(LINE))]
    where = "o.o_orderkey = l.l_orderkey" + (" AND l.l_shipdate < o.o_orderdate" if late else "")
    return Workload("order_line_late" if late else "order_line", build, lambda k: topk_sql(parts, where, "500 * o.score + 500 * l.score", k), k, {"o": ["o__o_orderkey"], "l": ["l__l_orderkey"]})


def hybrid_nation(k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [
            RankedInput("c", table(spark, sf_dir, "customer"), F.expr(cents("c_acctbal")), "c_custkey", ["c_nationkey"]),
            RankedInput.unranked("n", table(spark, sf_dir, "nation"), "n_nationkey", ["n_regionkey"]),
            RankedInput.unranked("r", table(spark, sf_dir, "region"), "r_regionkey"),
        ]
        return RankedNode("nations", inputs, [C.equal("c.c_nationkey", "n.n_nationkey"), C.equal("n.n_regionkey", "r.r_regionkey")], M.weighted_sum([1000, 1, 1]))

    one = "CAST(1 AS BIGINT)"
    parts = [Part("c", "customer", cents("c_acctbal"), ("c_custkey",)), Part("n", "nation", one, ("n_nationkey",)), Part("r", "region", one, ("r_regionkey",))]
    return Workload("hybrid_nation", build, lambda k: topk_sql(parts, "c.c_nationkey = n.n_nationkey AND n.n_regionkey = r.r_regionkey", "1000 * c.score + n.score + r.score", k), k)


def hybrid_labels(k: int = 30) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [RankedInput("d", table(spark, sf_dir, "documents"), "n_chars", "doc_id"), RankedInput.unranked("q", table(spark, sf_dir, "labels").filter("quality = 1"), "doc_id")]
        return RankedNode("labelled", inputs, [C.equal("d.doc_id", "q.doc_id")], M.weighted_sum([1, 1]))

    parts = [Part("d", "documents", "n_chars", ("doc_id",)), Part("q", "(SELECT * FROM labels WHERE quality = 1)", "CAST(1 AS BIGINT)", ("doc_id",))]
    return Workload("hybrid_labels", build, lambda k: topk_sql(parts, "d.doc_id = q.doc_id", "d.score + q.score", k), k)


def all_ones(k: int = 30) -> Workload:
    """Every score 1: the ordinary join, in the order of its ids."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [RankedInput.unranked("s", table(spark, sf_dir, "supplier"), "s_suppkey", ["s_nationkey"]), RankedInput.unranked("n", table(spark, sf_dir, "nation"), "n_nationkey")]
        return RankedNode("ones", inputs, [C.equal("s.s_nationkey", "n.n_nationkey")], M.weighted_sum([1, 1]))

    parts = [Part(a, t, "CAST(1 AS BIGINT)", (i,)) for a, t, i in (("s", "supplier", "s_suppkey"), ("n", "nation", "n_nationkey"))]
    return Workload("all_ones", build, lambda k: topk_sql(parts, "s.s_nationkey = n.n_nationkey", "s.score + n.score", k), k)


def doc_passage(k: int = 30) -> Workload:
    """A non-equality over texts: a long document that contains a piece of a long benchmark passage."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        items = table(spark, sf_dir, "benchmark").withColumn("piece", F.substring("text", 20, 40))
        inputs = [RankedInput("d", table(spark, sf_dir, "documents"), "n_chars", "doc_id", ["text"]), RankedInput("b", items, F.length("text").cast("long"), "item_id", ["piece"])]
        return RankedNode("leaks", inputs, [C.contains_text("d.text", "b.piece")], M.weighted_sum([1, 20]))

    parts = [Part("d", "documents", "n_chars", ("doc_id",)), Part("b", "(SELECT item_id, text, substr(text, 20, 40) AS piece FROM benchmark)", "CAST(length(text) AS BIGINT)", ("item_id",))]
    return Workload("doc_passage", build, lambda k: topk_sql(parts, "contains(d.text, b.piece)", "d.score + 20 * b.score", k), k)


def page_host(k: int = 30) -> Workload:
    def leaf(spark: SparkSession, sf_dir: str, alias: str) -> RankedInput:
        return RankedInput(alias, table(spark, sf_dir, "pages"), F.length("html").cast("long"), "page_id", ["url"])

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        return RankedNode("hosts", [leaf(spark, sf_dir, "a"), leaf(spark, sf_dir, "b")], [C.same_host("a.url", "b.url"), C.less("a.page_id", "b.page_id")], M.weighted_sum([1, 1]))

    host = lambda x: f"regexp_extract({x}.url, '{C.HOST}', 1)"
    parts = [Part(x, "pages", "CAST(length(html) AS BIGINT)", ("page_id",)) for x in "ab"]
    return Workload("page_host", build, lambda k: topk_sql(parts, f"{host('a')} = {host('b')} AND a.page_id < b.page_id", "a.score + b.score", k), k)


def alloc(k: int = 30) -> Workload:
    """Who should deliver what: a solvent supplier, a dear part and a large offer that links them."""

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [
            RankedInput("s", table(spark, sf_dir, "supplier"), F.expr(cents("s_acctbal") + " + 100000"), "s_suppkey"),
            RankedInput("p", table(spark, sf_dir, "part"), F.expr(cents("p_retailprice")), "p_partkey"),
            RankedInput("l", table(spark, sf_dir, "lineitem"), F.expr(cents("l_extendedprice")), LINE),
        ]
        return RankedNode("alloc", inputs, [C.equal("l.l_suppkey", "s.s_suppkey"), C.equal("l.l_partkey", "p.p_partkey")], M.weighted_sum([5, 40, 1]))

    parts = [Part("s", "supplier", cents("s_acctbal") + " + 100000", ("s_suppkey",)), Part("p", "part", cents("p_retailprice"), ("p_partkey",)), Part("l", "lineitem", cents("l_extendedprice"), tuple(LINE))]
    return Workload("alloc", build, lambda k: topk_sql(parts, "l.l_suppkey = s.s_suppkey AND l.l_partkey = p.p_partkey", "5 * s.score + 40 * p.score + l.score", k), k)


# ---------------------------------------------------------------------------------- slices with an attribute of d values
@lru_cache(maxsize=64)
def slice_input(spark: SparkSession, sf_dir: str, i: int, shape: str, columns: tuple = ("l_partkey",)) -> RankedInput:
    rows, score = shapes.shaped(table(spark, sf_dir, "lineitem").filter(F.col("l_linenumber") == i), shape, LINE)
    return RankedInput(f"s{i}", rows, score, LINE, columns)


def slice_part(i: int, shape: str, classes: tuple) -> Part:
    rows, score = shapes.shaped_sql(f"(SELECT * FROM lineitem WHERE l_linenumber = {i})", shape, LINE)
    return Part(f"s{i}", rows, score, tuple(LINE), classes)


WEIGHTS = {"random": None, "decaying": (571, 286, 143), "equal": (333, 333, 333)}


def weights_for(regime: str, m: int, seed: int) -> list[int]:
    """Whole per-mille weights of m inputs."""
    if regime == "equal":
        return [1000 // m] * m
    raw = [2.0 ** -i for i in range(m)] if regime == "decaying" else [random.Random(f"{seed}/{m}").random() + 0.01] + [random.Random(f"{seed}/{m}/{i}").random() + 0.01 for i in range(1, m)]
    return [max(1, round(1000 * x / sum(raw))) for x in raw]


def slices(m: int = 3, d: int = 2, regime: str = "random", shape: str = "share_1", seed: int = 0, tree: str = "flat", k: int = 30, key: str = "l_partkey", offsets: tuple | None = None) -> Workload:
    """m slices whose rows carry an attribute of d values; all pairs must agree, so a combination is valid with
    probability 1/d for each join.  ``tree``: flat, or a balanced binary tree whose inner nodes inherit the attribute or
    get a fresh one (the sum of their leaves' supplier keys)."""
    names = [f"s{i}" for i in range(1, m + 1)]
    off = offsets or (0,) * m
    weights = weights_for(regime, m, seed)

    def agree(a: str, b: str):
        return C.same_mod(f"{a}.{key}", f"{b}.{key}", d, off[int(a[1:]) - 1], off[int(b[1:]) - 1])

    def fresh(left: list[str], right: list[str]):
        if len(left) == 1 and len(right) == 1:
            return [agree(left[0], right[0])]
        places = [f"{n}.l_suppkey" if len(side) > 1 else f"{n}.{key}" for side in (left, right) for n in side]
        cut = len(left)
        return [C.of(places, lambda *c: F.pmod(sum(c[1:cut], c[0]), F.lit(d)) == F.pmod(sum(c[cut + 1 :], c[cut]), F.lit(d)), lambda *v: sum(v[:cut]) % d == sum(v[cut:]) % d)]

    def build(spark: SparkSession, sf_dir: str) -> RankedNode:
        inputs = [slice_input(spark, sf_dir, i, shape, (key, "l_suppkey")) for i in range(1, m + 1)]
        if tree == "flat":
            node = RankedNode("slices", inputs, [agree(names[0], n) for n in names[1:]], M.weighted_sum(weights))
        else:
            theta = fresh if tree == "fresh" else lambda left, right: [agree(left[0], right[0])]
            node = balanced("tree", inputs, theta, lambda n: M.weighted_sum([1] * n))
            node = weigh(node, dict(zip(names, weights)))
        classes = [f"pmod({{n}}__{key} + {{o}}, {d})"] + (["pmod({n}__l_suppkey, " + str(d) + ")"] if tree == "fresh" else [])
        node.attributes = {n: [F.expr(c.format(n=n, o=off[i])) for c in classes] for i, n in enumerate(names)}
        return node

    def sql(k: int) -> str:
        own = lambda i: (f"(({key} + {off[i - 1]}) % {d})",) + ((f"(l_suppkey % {d})",) if tree == "fresh" else ())
        parts = [slice_part(i, shape, own(i)) for i in range(1, m + 1)]
        where = []
        for n in range(1, m):
            if tree != "fresh":
                where.append(f"s1_c0 = s{n + 1}_c0")
            else:
                where.append(" AND ".join(fresh_sql(list(range(1, m + 1)), d, n + 1)) or "1 = 1")
        return topk_sql(parts, " ;; ".join(where), ",".join(map(str, weights)), k, cap=True)

    suffix = {"flat": "flat", "inherit": "balanced_inherit", "fresh": "balanced_fresh"}[tree]
    return Workload(f"{suffix}_{m}", build, sql, k, None)


def fresh_sql(names: list[int], d: int, upto: int) -> list[str]:
    """Conditions of the balanced tree with fresh attributes that fall due when input ``upto`` joins (in order)."""
    out: list[str] = []

    def walk(part: list[int]) -> None:
        if len(part) == 1:
            return
        middle = (len(part) + 1) // 2
        left, right = part[:middle], part[middle:]
        if max(part) == upto:
            if len(part) == 2:
                out.append(f"s{left[0]}_c0 = s{right[0]}_c0")
            else:
                side = lambda s: "(" + " + ".join(f"s{i}_c{1 if len(s) > 1 else 0}" for i in s) + f") % {d}"
                out.append(f"{side(left)} = {side(right)}")
        walk(left)
        walk(right)

    walk(names)
    return out


def weigh(node: RankedNode, weights: dict[str, int]) -> RankedNode:
    """The tree with each leaf's weight applied where the leaf joins; inner nodes count once."""
    children = [weigh(c, weights) if isinstance(c, RankedNode) else c for c in node.children]
    return RankedNode(node.name, children, node.theta, M.weighted_sum([1 if isinstance(c, RankedNode) else weights[c.name] for c in children]))


def random_query(seed: int, k: int = 30) -> Workload:
    """A query of fixed tree and random parameters: slices, key column, offsets, weights."""
    rnd = random.Random(seed)
    key = rnd.choice(["l_partkey", "l_suppkey", "l_orderkey"])
    w = slices(3, 2, "random", "share_1", seed, "flat", k, key, tuple(rnd.randrange(2) for _ in range(3)))
    return Workload(f"random_query_{seed}", w.build, w.sql, k)
