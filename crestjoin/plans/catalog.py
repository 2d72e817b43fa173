"""All registered queries of the ranked-join engine, with the SQL that each must equal where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..engine import Engine
from ..model import flatten
from ..operators import accuracy, joins
from ..operators.kernel import POLICIES, Search
from ..sources import scratch
from ..sources.bands import KeyIndex
from ..streaming import events
from . import experiments, surrounding
from . import workloads as W

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def by_method(name: str, w: W.Workload, method: str, k: int | None = None, **options) -> None:
    k = w.k if k is None else k

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return Engine(spark).topk(w.build(spark, sf_dir), k, method, **options).df

    register(name, query, w.sql(k))


def indexed(name: str, w: W.Workload, places: list[tuple[str, str]], k: int, budget, step: int | None = None, order: str = "fixed") -> None:
    """A search that may fetch by condition through indexes on the given (alias, column) places."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        node = w.build(spark, sf_dir)
        leaves = {x.name: x for x in node.leaves}
        indexes: dict[str, list[KeyIndex]] = {}
        for alias, column in places:
            index = KeyIndex.build(leaves[alias], column, scratch.path(spark, "index"))
            leaves[alias].frame = index.frame  # sorted access reads the copy too, so an input that is computed is computed once
            indexes.setdefault(alias, []).append(index)
        return Engine(spark).topk(node, k, "indexed", indexes=indexes, budget=budget, step=step, order=order).df

    register(name, query, w.sql(k))


# -- every workload by join-then-sort, rounds and sweep
WORKLOADS = [
    W.layers(), W.delta_flat(), W.delta_nested(), W.delta_views(), W.turns(), W.view_purchase(False, 3600), W.view_purchase(True, 21600), W.key_part(), W.key_part(True), W.key_customer(),
    W.vectors("key"), W.vectors("label"), W.order_line(), W.order_line(True), W.hybrid_nation(), W.hybrid_labels(), W.all_ones(), W.doc_passage(), W.page_host(), W.alloc(),
]
for _w in WORKLOADS:
    by_method(_w.name, _w, "rounds", step=256, growth=8)
    by_method(f"sweep_{_w.name}", _w, "sweep")
    by_method(f"jts_{_w.name}", _w, "join_then_sort")

# -- the sequential search on inputs where few rows decide
for _w in (W.turns(), W.view_purchase(False, 3600), W.vectors("label"), W.hybrid_labels(), W.all_ones(), W.page_host()):
    by_method(f"bf_{_w.name}", _w, "best_first")
    by_method(f"deep_{_w.name}", _w, "deepening")
by_method("bf_layers", W.layers(), "best_first", k=3, order="max_drop")
by_method("deep_layers", W.layers(), "deepening", k=3, step=512)
by_method("lockstep_turns", W.turns(), "lockstep", batch=256)
by_method("lockstep_key_customer", W.key_customer(), "lockstep", batch=512)
by_method("rounds_feasible_turns", W.turns(), "rounds", bound="feasible")
by_method("mat_delta", W.delta_nested(), "materialise_children")
for _w in (W.layers(), W.delta_flat(), W.delta_nested(), W.key_part(), W.order_line()):
    by_method(f"grouped_{_w.name}", _w, "grouped", by=_w.by)
for _w, _key in ((W.key_part(), "p_partkey"), (W.key_customer(), "c_custkey"), (W.vectors("key"), "vec_id")):
    for _m in ("key_threshold", "key_sorted_only", "key_balanced"):
        by_method(f"{_m}_{_w.name}", _w, _m, key=_key, batch=256)
by_method("key_gradient_part", W.key_part(), "best_first", k=3, order="expected_drop")

# -- access by condition
indexed("pa_order_line", W.order_line(True), [("l", "l_orderkey")], 30, "credit")
# both inputs have an index, so the search may start from either: the one whose scores fall faster
indexed("pa_unique", W.key_part(), [("r", "p_partkey"), ("p", "p_partkey")], 30, "always", order="expected_drop")
indexed("pa_time_near", W.view_purchase(False, 3600), [("p", "ts")], 30, "always")
indexed("pa_deep", W.order_line(), [("l", "l_orderkey")], 30, "credit", step=64)
indexed("pa_layers", W.layers(), [("b", "l_orderkey")], 30, "credit")
indexed("pa_fixed", W.order_line(), [("l", "l_orderkey")], 30, 50)

# -- the simulated queries
for _d in (1, 2, 3, 5, 10, 20, 30):
    for _regime in W.WEIGHTS:
        by_method(f"p_sweep_{_d}_{_regime}", W.slices(3, _d, _regime), "class_cap" if _d in (1, 10) else "best_first" if _d in (2, 5, 30) else "rounds")
by_method("cap_p_sweep", W.slices(3, 2), "class_cap")
for _m in range(2, 8):
    by_method(f"flat_{_m}", W.slices(_m, 2), "best_first" if _m < 5 else "class_cap")
    if _m > 2:
        by_method(f"balanced_inherit_{_m}", W.slices(_m, 2, tree="inherit"), "best_first" if _m < 6 else "deepening")
        by_method(f"balanced_fresh_{_m}", W.slices(_m, 2, tree="fresh", k=10), "best_first")
for _shape in experiments.SHAPES:
    for _k in (1, 10, 30, 100):
        by_method(f"shape_{_shape}_{_k}", W.slices(shape=_shape), "best_first" if _k < 100 else "rounds", k=_k)
for _seed in range(10):
    by_method(f"random_query_{_seed}", W.random_query(_seed), "best_first" if _seed % 2 else "rounds")


# -- emission on demand, nesting, policies
def bf_extend(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Thirty answers, then thirty more without starting again."""
    node = W.turns().build(spark, sf_dir)
    first = Engine(spark).topk(node, 30, "best_first")
    more = first.extend(30).withColumn("rank", (F.col("rank") + 30).cast("int"))
    return first.df.unionByName(more)


register("bf_extend", bf_extend, W.turns().sql(60))


def flattened_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    node = flatten(W.delta_nested().build(spark, sf_dir))
    return joins.sweep(node, 30)


register("flattened_delta", flattened_delta, W.delta_nested().sql(30))


def order_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The answer must not depend on the policy that picks the next input."""
    rows, truth = [], None
    bench = experiments.Bench(spark, sf_dir)
    for policy in POLICIES:
        got = [a[:2] for a in bench.search(W.slices(), "share_1", order=policy).take(30)]
        truth = truth or got
        rows.append((policy, got == truth))
    return spark.createDataFrame(rows, "policy string, same boolean")


register("order_ablation", order_ablation, "SELECT * FROM (VALUES " + ", ".join(f"('{p}', true)" for p in POLICIES) + ") t(policy, same)")


# -- approximation
def _guarantee(w: W.Workload, epsilon: float, use_index: bool):
    """What was promised, against the exact answers, whose scores are in the result so that SQL vouches for them."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        node = w.build(spark, sf_dir)
        options = {"indexes": {x.name: [KeyIndex.build(x, x.id[0], scratch.path(spark, "index"))] for x in node.leaves[1:]}} if use_index else {}
        search = Search(node, step=32, **options)
        got, reached = search.approximate(10, epsilon)
        found = {a[1] for a in got}
        exact = [(r["score"], tuple(r[c] for c in node.ids)) for r in joins.class_cap(node, 20).collect()]
        left_out = max((s for s, i in exact if i not in found), default=0)
        least = min((a[0] for a in got), default=0)
        row = (len(got), bool(left_out <= (1 + epsilon) * least), bool(reached <= epsilon and search.measures().epsilon == reached), exact[9][0], sum(s for s, _ in exact))
        return spark.createDataFrame([row], "n int, within boolean, reached boolean, exact_tenth long, exact_twenty long")

    return query


def _guarantee_sql(w: W.Workload) -> str:
    return f"SELECT CAST(10 AS INTEGER) AS n, true AS within, true AS reached, CAST(max(CASE WHEN rank = 10 THEN score END) AS BIGINT) AS exact_tenth, CAST(sum(score) AS BIGINT) AS exact_twenty FROM ({w.sql(20)}) t"


for _e in (0, 5, 20):
    register(f"eps_guarantee_{_e}", _guarantee(W.turns(), _e / 100, False), _guarantee_sql(W.turns()))
register("eps_zero_slices", _guarantee(W.slices(), 0.0, False), _guarantee_sql(W.slices()))
register("eps_pa_guarantee", _guarantee(W.vectors("key"), 0.05, True), _guarantee_sql(W.vectors("key")))


def eps_zero(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Engine(spark).topk(W.turns().build(spark, sf_dir), 30, "approximate", epsilon=0.0, step=32).df


register("eps_zero", eps_zero, W.turns().sql(30))


def eps_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The relaxed stop of the distributed rounds at an error of zero."""
    return Engine(spark).topk(W.key_customer().build(spark, sf_dir), 30, "rounds", epsilon=0.0).df


register("eps_rounds", eps_rounds, W.key_customer().sql(30))


def anytime_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds tighten and accesses grow from report to report, and the last report is exact."""
    trace = list(experiments.anytime_trace(spark, sf_dir))
    pairs = list(zip(trace, trace[1:]))
    row = (all(a["lower"] <= b["lower"] for a, b in pairs), all(a["scanned"] <= b["scanned"] for a, b in pairs), trace[-1]["upper"] <= trace[-1]["lower"])
    return spark.createDataFrame([row], "lower_rises boolean, cost_rises boolean, ends_exact boolean")


register("anytime_trace", anytime_trace, "SELECT true AS lower_rises, true AS cost_rises, true AS ends_exact")


def greedy_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    node = W.slices().build(spark, sf_dir)
    first = Engine(spark).topk(node, 30, "first_k").df
    exact = joins.class_cap(node, 30)
    return accuracy.recall_at_k(first, exact, node.ids).crossJoin(accuracy.order_agreement(first, exact, node.ids))


register("greedy_overlap", greedy_overlap, None)


# -- how deep the lock-step scan goes, which SQL can work out from the ranks
def _lockstep_cost(w: W.Workload, batch: int):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        progress = Engine(spark).topk(w.build(spark, sf_dir), 30, "lockstep", batch=batch).measures
        return spark.createDataFrame([(progress.rounds, progress.scanned)], "rounds int, scanned long")

    return query


register("lockstep_cost_turns", _lockstep_cost(W.turns(), 256), W.lockstep_sql(W.turns(), 30, 256))
register("lockstep_cost_key_customer", _lockstep_cost(W.key_customer(), 512), W.lockstep_sql(W.key_customer(), 30, 512))


# -- every merge function and the rest of the condition library
for _m in W.MERGES:
    for _how in ("best_first", "join_then_sort"):
        by_method(f"merge_{_m}_{_how}", W.merged_turns(_m), _how)
for _c, _w in W.CONDITIONS.items():
    by_method(f"theta_{_c}", _w, "join_then_sort")
    by_method(f"theta_{_c}_rounds", _w, "rounds", step=256, growth=8)

# -- cost tables (means over seeded queries)
register("cost_by_probability", lambda spark, sf: experiments.by_probability(spark, sf, ds=tuple(range(1, 31))), None)
register("cost_by_tree", experiments.by_tree, None)
register("cost_by_outputs", experiments.by_outputs, None)
register("cost_by_size", experiments.by_size, None)
register("greedy_recall", experiments.greedy, None)
register("deep_step_sweep", experiments.by_step, None)
register("cost_by_policy", experiments.by_policy, None)
register("eps_rule_compare", experiments.by_epsilon, None)



def cost_on_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tasks, bytes and seconds of each distributed method on one workload."""
    rows = []
    for method, options in (("join_then_sort", {}), ("sweep", {}), ("rounds", {"step": 256, "growth": 8}), ("grouped", {"by": W.layers().by})):
        node = W.layers().build(spark, sf_dir)
        m = accuracy.spark_measures(spark, lambda: Engine(spark).topk(node, 30, method, **options).df.collect())  # noqa: B023
        rows.append((method, int(m["tasks"]), int(m["input_bytes"]), int(m["shuffle_read_bytes"]), int(m["shuffle_write_bytes"]), m["seconds"]))
    return spark.createDataFrame(rows, "method string, tasks long, input_bytes long, shuffle_read_bytes long, shuffle_write_bytes long, seconds double")


register("cost_on_cluster", cost_on_cluster, None)

# -- streaming and the operators around
for _name, (_query, _sql) in events.QUERIES.items():
    register(_name, _query, _sql)
for _name, _query, _sql in surrounding.ENTRIES:
    register(_name, _query, _sql)

