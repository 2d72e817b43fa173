"""Queries for the operators around ranked joins: scans, joins, windows, aggregations, functions, statistics, sinks.

Each entry is (name, Spark query, equivalent SQL or None)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import merge as M
from ..functions import conditions as C
from ..functions import shapes
from ..model import RankedInput, RankedNode
from ..operators import binning
from ..operators.joins import best, broadcast_sweep, filtered, joined
from ..operators.places import placed
from ..sources import scratch
from ..sources.bands import BandedTable, KeyIndex, RankedBands, write_bands
from . import workloads as W
from .workloads import LINE, cents, table

ENTRIES: list[tuple] = []


def entry(sql: str | None):
    def add(f):
        ENTRIES.append((f.__name__, f, sql))
        return f

    return add


ORDER = ", ".join(LINE)
PRICE, TOTAL = cents("l_extendedprice"), cents("o_totalprice")
L1 = "lineitem WHERE l_linenumber = 1"
LAYER_WHERE = "a.l_orderkey = b.l_orderkey AND b.l_linenumber - a.l_linenumber BETWEEN 1 AND 2"


def lines(spark: SparkSession, sf: str, where: str | None = None) -> DataFrame:
    df = table(spark, sf, "lineitem")
    return df.filter(where) if where else df


# ------------------------------------------------------------------------------------------- layouts and pushdown
@entry(f"SELECT o_orderkey, {TOTAL} AS score FROM orders ORDER BY score DESC, o_orderkey LIMIT 300")
def band_scan(spark, sf):
    source = RankedInput("o", table(spark, sf, "orders"), F.expr(TOTAL), "o_orderkey")
    path = scratch.path(spark, "bands")
    write_bands(source, path, first=100)
    laid = BandedTable(spark, path)
    return laid.read(0, laid.bands_for(300)).orderBy(*source.order()).limit(300).select(F.col("o__o_orderkey").alias("o_orderkey"), F.col("o__score").alias("score"))


@entry(f"SELECT CAST(least(9, floor((l_extendedprice - 900) / 10410)) AS BIGINT) AS band, CAST(count(*) AS BIGINT) AS n_rows, min({PRICE}) AS low, max({PRICE}) AS high FROM lineitem GROUP BY 1")
def band_manifest(spark, sf):
    band = F.expr("CAST(least(9, floor((l_extendedprice - 900) / 10410)) AS BIGINT)")
    return lines(spark, sf).groupBy(band.alias("band")).agg(F.count("*").alias("n_rows"), F.min(F.expr(PRICE)).alias("low"), F.max(F.expr(PRICE)).alias("high"))


@entry(f"SELECT l_linenumber AS slice, max({PRICE}) AS top, min({PRICE}) AS floor FROM lineitem WHERE l_linenumber <= 3 GROUP BY l_linenumber")
def tops_scalar(spark, sf):
    return lines(spark, sf, "l_linenumber <= 3").groupBy(F.col("l_linenumber").alias("slice")).agg(F.max(F.expr(PRICE)).alias("top"), F.min(F.expr(PRICE)).alias("floor"))


@entry(f"SELECT {ORDER}, l_extendedprice FROM {L1} AND l_extendedprice >= 104000")
def potential_filter(spark, sf):
    return lines(spark, sf, "l_linenumber = 1 AND l_extendedprice >= 104000").select(*LINE, "l_extendedprice")


# --------------------------------------------------------------------------------------------------- join strategies
def _hinted(hint: str):
    def query(spark, sf):
        node = W.layers().build(spark, sf)
        if hint == "broadcast":
            return broadcast_sweep(node, "b", 30)
        frames = filtered(node)
        return best(node, joined(node, {"a": frames["a"], "b": frames["b"].hint(hint)}), 30)

    return query


for _name, _hint in (("bhj_layers", "broadcast"), ("smj_layers", "merge"), ("shj_layers", "shuffle_hash")):
    ENTRIES.append((_name, _hinted(_hint), W.layers().sql(30)))

TIME_SQL = W.view_purchase(False, 3600).sql(30)


@entry(TIME_SQL)
def bnl_time(spark, sf):
    node = W.view_purchase(False, 3600).build(spark, sf)
    return broadcast_sweep(node, "p", 30, bins=False)


@entry(TIME_SQL)
def binned_time(spark, sf):
    node = W.view_purchase(False, 3600).build(spark, sf)
    f = filtered(node)
    residual = reduce(lambda a, b: a & b, [c.column for c in node.theta])
    return best(node, binning.binned_join(f["v"], f["p"], binning.micros("v__ts"), binning.micros("p__ts"), 3_600_000_000, residual), 30)


@entry("SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v, events p WHERE v.event_type = 'view' AND p.event_type = 'purchase' AND v.ts >= p.ts AND v.ts <= p.ts + INTERVAL 1 HOUR")
def interval_join(spark, sf):
    e = table(spark, sf, "events")
    p = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("ts").alias("p_ts"))
    v = e.filter("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("ts").alias("v_ts"))
    inside = (F.col("v_ts") >= F.col("p_ts")) & (F.col("v_ts") <= F.col("p_ts") + F.expr("INTERVAL 1 HOUR"))
    return binning.binned_join(p, v, binning.micros("p_ts"), binning.micros("v_ts"), 3_600_000_000, inside).select("view_id", "purchase_id")


@entry("SELECT p.event_id AS purchase_id, (SELECT max_by(v.event_id, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS view_id FROM events p WHERE p.event_type = 'purchase'")
def asof_join(spark, sf):
    e = table(spark, sf, "events")
    p = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", "ts")
    v = e.filter("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("v_ts"))
    return binning.as_of(p, v, ["user_id"], "ts", "v_ts", ["view_id"]).select("purchase_id", "view_id")


def _semi(how: str):
    def query(spark, sf):
        o = table(spark, sf, "orders").select("o_orderkey", F.expr(TOTAL).alias("score"))
        r = lines(spark, sf, "l_returnflag = 'R' AND l_extendedprice > 90000")
        return o.join(r, F.col("o_orderkey") == F.col("l_orderkey"), how).orderBy(F.col("score").desc(), "o_orderkey").limit(50)

    return query


for _name, _how, _not in (("semi_ranked", "left_semi", ""), ("anti_ranked", "left_anti", "NOT ")):
    ENTRIES.append((_name, _semi(_how), f"SELECT o_orderkey, {TOTAL} AS score FROM orders WHERE {_not}EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R' AND l_extendedprice > 90000) ORDER BY score DESC, o_orderkey LIMIT 50"))


@entry(f"SELECT o_orderkey, score, best FROM (SELECT o_orderkey, {TOTAL} AS score FROM orders ORDER BY score DESC, o_orderkey LIMIT 50) o LEFT JOIN (SELECT l_orderkey, max({PRICE}) AS best FROM lineitem GROUP BY l_orderkey) l ON l_orderkey = o_orderkey")
def left_partner(spark, sf):
    top = table(spark, sf, "orders").select("o_orderkey", F.expr(TOTAL).alias("score")).orderBy(F.col("score").desc(), "o_orderkey").limit(50)
    return top.join(lines(spark, sf), F.col("o_orderkey") == F.col("l_orderkey"), "left").groupBy("o_orderkey", "score").agg(F.max(F.expr(PRICE)).alias("best"))


@entry(f"SELECT r_name, s_suppkey FROM region, (SELECT s_suppkey FROM supplier ORDER BY {cents('s_acctbal')} DESC, s_suppkey LIMIT 5) s")
def cross_small(spark, sf):
    top = table(spark, sf, "supplier").orderBy(F.expr(cents("s_acctbal")).desc(), "s_suppkey").limit(5)
    return table(spark, sf, "region").crossJoin(top).select("r_name", "s_suppkey")


@entry(f"SELECT o_orderkey, l_linenumber, l_partkey, price FROM (SELECT o_orderkey, l_linenumber, l_partkey, {PRICE} AS price, row_number() OVER (PARTITION BY o_orderkey ORDER BY {PRICE} DESC, {ORDER}) AS n FROM (SELECT * FROM orders ORDER BY {TOTAL} DESC, o_orderkey LIMIT 50) o JOIN lineitem ON l_orderkey = o_orderkey) t WHERE n <= 2")
def lateral_best(spark, sf):
    top = table(spark, sf, "orders").orderBy(F.expr(TOTAL).desc(), "o_orderkey").limit(50)
    inner = lines(spark, sf).filter(F.col("l_orderkey") == F.col("o_orderkey").outer()).select("l_linenumber", "l_partkey", F.expr(PRICE).alias("price")).orderBy(F.col("price").desc(), "l_linenumber", "l_partkey").limit(2)
    return top.lateralJoin(inner).select("o_orderkey", "l_linenumber", "l_partkey", "price")


# --------------------------------------------------------------------------------------- aggregation and windows
@entry(f"SELECT {ORDER}, l_partkey % 10 AS class FROM {L1} QUALIFY row_number() OVER (PARTITION BY l_partkey % 10 ORDER BY {PRICE} DESC, {ORDER}) <= 30")
def class_cap_rows(spark, sf):
    place = F.row_number().over(Window.partitionBy("class").orderBy(F.expr(PRICE).desc(), *LINE))
    return lines(spark, sf, "l_linenumber = 1").withColumn("class", F.expr("l_partkey % 10")).withColumn("n", place).filter("n <= 30").select(*LINE, "class")


@entry(f"SELECT l_orderkey, max(CASE WHEN l_returnflag = 'R' THEN {PRICE} END) AS r, max(CASE WHEN l_returnflag = 'A' THEN {PRICE} END) AS a, 700 * max(CASE WHEN l_returnflag = 'R' THEN {PRICE} END) + 300 * max(CASE WHEN l_returnflag = 'A' THEN {PRICE} END) AS potential FROM lineitem GROUP BY l_orderkey")
def group_tops(spark, sf):
    best_of = lambda flag: F.max(F.when(F.col("l_returnflag") == flag, F.expr(PRICE)))
    return lines(spark, sf).groupBy("l_orderkey").agg(best_of("R").alias("r"), best_of("A").alias("a")).withColumn("potential", 700 * F.col("r") + 300 * F.col("a"))


@entry("SELECT l_linenumber, CAST(count(DISTINCT l_partkey % 30) AS BIGINT) AS classes FROM lineitem GROUP BY l_linenumber")
def distinct_classes(spark, sf):
    return lines(spark, sf).groupBy("l_linenumber").agg(F.count_distinct(F.expr("l_partkey % 30")).alias("classes"))


def _sets(kind: str):
    def query(spark, sf):
        lines(spark, sf).createOrReplaceTempView("crest_lineitem")
        return spark.sql(f"SELECT l_returnflag, l_linestatus, sum({PRICE}) AS revenue FROM crest_lineitem GROUP BY {kind}")

    return query


for _name, _kind in (("rollup_cost", "ROLLUP (l_returnflag, l_linestatus)"), ("cube_status", "CUBE (l_returnflag, l_linestatus)"), ("sets_status", "GROUPING SETS ((l_returnflag), (l_linestatus), ())")):
    ENTRIES.append((_name, _sets(_kind), f"SELECT l_returnflag, l_linestatus, CAST(sum({PRICE}) AS BIGINT) AS revenue FROM lineitem GROUP BY {_kind}"))

RETAIL = cents("p_retailprice")


@entry(f"SELECT p_partkey, CAST(row_number() OVER (ORDER BY {RETAIL} DESC, p_partkey) AS INTEGER) AS n, CAST(rank() OVER (ORDER BY {RETAIL} DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (ORDER BY {RETAIL} DESC) AS INTEGER) AS d FROM part")
def rank_three_ways(spark, sf):
    rows, _ = placed(table(spark, sf, "part").select("p_partkey", F.expr(RETAIL).alias("price")), [F.col("price").desc()], [F.col("p_partkey")])
    return rows.select("p_partkey", *[(F.col(c) + 1).cast("int").alias(x) for c, x in (("place", "n"), ("first", "r"), ("dense", "d"))])


TOP100 = f"(SELECT {ORDER}, {PRICE} AS price FROM {L1} ORDER BY price DESC, {ORDER} LIMIT 100)"


def _top100(spark, sf):
    return lines(spark, sf, "l_linenumber = 1").select(*LINE, F.expr(PRICE).alias("price")).orderBy(F.col("price").desc(), *LINE).limit(100)


@entry(f"SELECT {ORDER}, price, price - lead(price) OVER (ORDER BY price DESC, {ORDER}) AS fall, lag(price) OVER (ORDER BY price DESC, {ORDER}) AS before FROM {TOP100} t")
def gradient_lag(spark, sf):
    w = Window.partitionBy(F.lit(0)).orderBy(F.col("price").desc(), *LINE)
    return _top100(spark, sf).withColumn("fall", F.col("price") - F.lead("price").over(w)).withColumn("before", F.lag("price").over(w))


@entry(f"SELECT {ORDER}, min(price) OVER (ORDER BY price DESC, {ORDER} ROWS UNBOUNDED PRECEDING) AS frontier, CAST(sum(price) OVER (ORDER BY price DESC, {ORDER} ROWS UNBOUNDED PRECEDING) AS BIGINT) AS mass FROM {TOP100} t")
def running_frontier(spark, sf):
    w = Window.partitionBy(F.lit(0)).orderBy(F.col("price").desc(), *LINE).rowsBetween(Window.unboundedPreceding, 0)
    return _top100(spark, sf).select(*LINE, F.min("price").over(w).alias("frontier"), F.sum("price").over(w).alias("mass"))


@entry("SELECT event_id, CAST(count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM events")
def near_count(spark, sf):
    # an hour's events of one kind and those of the hour before: no window grows with the table
    hour = F.floor(F.col("us") / 3_600_000_000)
    e = table(spark, sf, "events").select("event_id", "event_type", binning.micros("ts").alias("us"))
    both = e.withColumn("hour", F.explode(F.array(hour, hour + 1)))
    w = Window.partitionBy("event_type", "hour").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return both.withColumn("n", F.count("*").over(w)).filter(F.col("hour") == hour).select("event_id", "n")


@entry(f"SELECT bucket, CAST(count(*) AS BIGINT) AS n, min(score) AS low, max(score) AS high FROM (SELECT CAST(ntile(20) OVER (ORDER BY {TOTAL} DESC, o_orderkey) AS INTEGER) AS bucket, {TOTAL} AS score FROM orders) t GROUP BY bucket")
def ntile_hist(spark, sf):
    rows, n = placed(table(spark, sf, "orders").select("o_orderkey", F.expr(TOTAL).alias("score")), [F.col("score").desc()], [F.col("o_orderkey")])
    small, wide = n // 20, n % 20  # the first n % 20 buckets have a row more
    bucket = F.expr(f"case when place < {wide * (small + 1)} then place div {small + 1} else {wide} + (place - {wide * (small + 1)}) div {max(1, small)} end + 1")
    return rows.select(bucket.cast("int").alias("bucket"), "score").groupBy("bucket").agg(F.count("*").alias("n"), F.min("score").alias("low"), F.max("score").alias("high"))


@entry(f"SELECT p_partkey, round(percent_rank() OVER (ORDER BY {RETAIL} DESC), 6) AS share FROM part")
def pct_rank(spark, sf):
    rows, n = placed(table(spark, sf, "part").select("p_partkey", F.expr(RETAIL).alias("price")), [F.col("price").desc()])
    return rows.select("p_partkey", F.round(F.col("first") / max(1, n - 1), 6).alias("share"))


# ------------------------------------------------------------------------------------------------- sets and paging
def _prefix_sql(flag: str, n: int) -> str:
    return f"(SELECT * FROM lineitem WHERE l_returnflag = '{flag}' ORDER BY {PRICE} DESC, {ORDER} LIMIT {n})"


@entry(f'SELECT a.l_orderkey AS "a__l_orderkey", a.l_linenumber AS "a__l_linenumber", b.l_linenumber AS "b__l_linenumber", a.l_partkey AS "a__l_partkey", b.l_partkey AS "b__l_partkey" FROM {_prefix_sql("R", 2000)} a, {_prefix_sql("A", 2000)} b WHERE {LAYER_WHERE}')
def delta_union(spark, sf):
    node = W.layers().build(spark, sf)
    a, b = node.leaves
    cut = {x.name: (x.frame.orderBy(*x.order()).limit(1000), x.frame.orderBy(*x.order()).limit(2000)) for x in (a, b)}
    new = {n: full.exceptAll(old) for n, (old, full) in cut.items()}
    terms = [joined(node, {"a": cut["a"][0], "b": cut["b"][0]}), joined(node, {"a": new["a"], "b": cut["b"][0]}), joined(node, {"a": cut["a"][1], "b": new["b"]})]
    return reduce(DataFrame.unionByName, terms).select("a__l_orderkey", "a__l_linenumber", "b__l_linenumber", "a__l_partkey", "b__l_partkey")


def _two(spark, sf):
    node = W.layers().build(spark, sf)
    other = RankedNode("other", node.children, node.theta, M.weighted_sum([300, 700]))
    return [best(n, joined(n, filtered(n)), 100).select(*node.ids) for n in (node, other)]


_IDS = ", ".join(f'"{a}__{c}"' for a in "ab" for c in LINE)
_PAIR = [W.topk_sql([W._rock_sql("a", "R"), W._rock_sql("b", "A")], LAYER_WHERE, m, 100) for m in ("700 * a.score + 300 * b.score", "300 * a.score + 700 * b.score")]


@entry(f"SELECT {_IDS} FROM ({_PAIR[0]}) x INTERSECT SELECT {_IDS} FROM ({_PAIR[1]}) y")
def recall_intersect(spark, sf):
    x, y = _two(spark, sf)
    return x.intersect(y)


@entry(f"SELECT {_IDS} FROM ({_PAIR[0]}) x EXCEPT SELECT {_IDS} FROM ({_PAIR[1]}) y")
def diff_except(spark, sf):
    x, y = _two(spark, sf)
    return x.exceptAll(y)


@entry(f"SELECT {_IDS}, score FROM ({W.layers().sql(60)}) t WHERE rank > 30")
def sort_offset(spark, sf):
    node = W.layers().build(spark, sf)
    return joined(node, filtered(node)).withColumn("score", node.merged()).orderBy(*node.order()).offset(30).limit(30).select(*node.ids, "score")


# ------------------------------------------------------------------------------------------------ scalar functions
@entry("SELECT page_id, regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1) AS host, CAST(length(html) AS BIGINT) AS size, lower(substr(url, 1, 12)) AS head FROM pages")
def text_scalars(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.regexp_extract("url", C.HOST, 1).alias("host"), F.length("html").cast("long").alias("size"), F.lower(F.substring("url", 1, 12)).alias("head"))


@entry("SELECT event_id, CAST(epoch_us(date_trunc('hour', ts)) AS BIGINT) AS hour_us, CAST(epoch_us(ts + INTERVAL 90 MINUTE) AS BIGINT) AS later_us FROM events")
def time_scalars(spark, sf):
    e = table(spark, sf, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.select("event_id", F.unix_micros(F.date_trunc("hour", "t")).alias("hour_us"), F.unix_micros(F.col("t") + F.expr("INTERVAL 90 MINUTE")).alias("later_us"))


@entry(f"SELECT {ORDER}, " + ", ".join(f"{shapes.whole(e)} AS {n}" for n, e in shapes.SHAPES.items()) + f" FROM {L1}")
def math_scalars(spark, sf):
    return lines(spark, sf, "l_linenumber = 1").select(*LINE, *[F.expr(shapes.whole(e)).alias(n) for n, e in shapes.SHAPES.items()])


@entry(f"SELECT vec_id, {W.SIMILARITY} AS score FROM (SELECT e.*, p.embedding AS probe FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0) p) t")
def vector_score(spark, sf):
    v = W._near(spark, sf, "a", 0).frame
    return v.select(F.col("a__vec_id").alias("vec_id"), F.col("a__score").alias("score"))


@entry(f"SELECT {ORDER}, {PRICE} * (CASE l_returnflag WHEN 'R' THEN 500 WHEN 'A' THEN 300 ELSE 200 END) AS score FROM {L1}")
def map_weights(spark, sf):
    weights = F.map_from_arrays(F.array(*map(F.lit, "RAN")), F.array(*map(F.lit, (500, 300, 200))))
    return lines(spark, sf, "l_linenumber = 1").select(*LINE, (F.expr(PRICE) * F.element_at(weights, F.col("l_returnflag"))).alias("score"))


@entry(W.json_pairs().sql(30))
def json_pairs(spark, sf):
    node = W.json_pairs().build(spark, sf)
    return best(node, joined(node, filtered(node)), 30)


# --------------------------------------------------------------------------------------- user-defined predicates
@entry(W.layers().sql(30))
def sql_udf_layers(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION crest_above(x INT, y INT) RETURNS BOOLEAN RETURN x < y")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION crest_near(x INT, y INT) RETURNS BOOLEAN RETURN abs(x - y) <= 2")
    node = W.layers().build(spark, sf)
    f = filtered(node)
    on = F.expr("a__l_orderkey = b__l_orderkey AND crest_above(a__l_linenumber, b__l_linenumber) AND crest_near(a__l_linenumber, b__l_linenumber)")
    return best(node, f["a"].join(f["b"], on), 30)


@entry(W.layers().sql(30))
def pandas_udf_layers(spark, sf):
    node = W.layers().build(spark, sf)
    close = C.udp(lambda x, y: 1 <= y - x <= 2, ["a.l_linenumber", "b.l_linenumber"])
    f = filtered(node)
    return best(node, f["a"].join(f["b"], F.col("a__l_orderkey") == F.col("b__l_orderkey")).filter(close.column), 30)


@entry(f"SELECT l_returnflag, price FROM (SELECT l_returnflag, {PRICE} AS price, row_number() OVER (PARTITION BY l_returnflag ORDER BY {PRICE} DESC) AS n FROM lineitem) t WHERE n <= 5")
def udaf_topk(spark, sf):
    from pyspark.sql.functions import PandasUDFType

    five_best = F.pandas_udf(lambda v: v.nlargest(5).tolist(), "array<bigint>", PandasUDFType.GROUPED_AGG)

    # partial top lists first, so that no group meets in one place whole
    part = lines(spark, sf).select("l_returnflag", F.expr(PRICE).alias("price"), F.expr("l_orderkey % 16").alias("salt"))
    some = part.groupBy("l_returnflag", "salt").agg(five_best("price").alias("p")).select("l_returnflag", F.explode("p").alias("price"))
    return some.groupBy("l_returnflag").agg(five_best("price").alias("p")).select("l_returnflag", F.explode("p").alias("price"))


@entry(f"SELECT l_orderkey, a_line, b_line, score FROM (SELECT a.l_orderkey, a.l_linenumber AS a_line, b.l_linenumber AS b_line, 700 * {PRICE.replace('l_ext', 'a.l_ext')} + 300 * {PRICE.replace('l_ext', 'b.l_ext')} AS score FROM lineitem a, lineitem b WHERE a.l_returnflag = 'R' AND b.l_returnflag = 'A' AND {LAYER_WHERE}) t ORDER BY score DESC, l_orderkey, a_line, b_line LIMIT 30")
def udtf_group_pairs(spark, sf):
    from pyspark.sql.functions import udtf

    @udtf(returnType="l_orderkey bigint, a_line int, b_line int, score bigint")
    class CrestPairs:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["l_orderkey"], row["l_linenumber"], row["l_returnflag"], row["price"]))

        def terminate(self):
            for o, x, f, p in self.rows:
                if f == "R":
                    for _, y, g, q in self.rows:
                        if g == "A" and 1 <= y - x <= 2:
                            yield o, x, y, 700 * p + 300 * q

    spark.udtf.register("crest_pairs", CrestPairs)
    lines(spark, sf).select("l_orderkey", "l_linenumber", "l_returnflag", F.expr(PRICE).alias("price")).createOrReplaceTempView("crest_lines")
    return spark.sql("SELECT * FROM crest_pairs(TABLE(crest_lines) PARTITION BY l_orderkey)").orderBy(F.col("score").desc(), "l_orderkey", "a_line", "b_line").limit(30)


# ------------------------------------------------------------------------------------------------------ statistics
@entry(None)
def sample_selectivity(spark, sf):
    from ..operators.stats import sampled_selectivity

    return sampled_selectivity(W.layers().build(spark, sf), share=0.1, seed=7)


@entry(None)
def sketch_distinct(spark, sf):
    return lines(spark, sf).agg(F.approx_count_distinct("l_partkey").alias("about"), F.count_distinct("l_partkey").alias("exact"))


@entry(None)
def sketch_hot(spark, sf):
    lines(spark, sf).createOrReplaceTempView("crest_lineitem")
    return spark.sql("SELECT item.item AS l_suppkey, item.count AS n FROM (SELECT explode(approx_top_k(l_suppkey, 10)) AS item FROM crest_lineitem)")


# ------------------------------------------------------------------------------------------------ sources and sinks
@entry(f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum({TOTAL}) AS BIGINT) AS mass, max({TOTAL}) AS top FROM orders")
def write_read_bands(spark, sf):
    path = scratch.path(spark, "bands")
    write_bands(RankedInput("o", table(spark, sf, "orders"), F.expr(TOTAL), "o_orderkey"), path, first=256)
    laid = BandedTable(spark, path)
    return laid.read(0, len(laid.manifest)).agg(F.count("*").alias("n"), F.sum("o__score").alias("mass"), F.max("o__score").alias("top"))


@entry(f"SELECT {ORDER} FROM lineitem WHERE l_orderkey IN (3, 77, 1033)")
def bucket_lookup(spark, sf):
    source = RankedInput("l", lines(spark, sf), F.expr(PRICE), LINE)
    index = KeyIndex.build(source, "l_orderkey", scratch.path(spark, "index"), 8)
    return index.frame.filter(F.col("l__l_orderkey").isin(3, 77, 1033)).select(*[F.col(f"l__{c}").alias(c) for c in LINE])


@entry(f"SELECT CAST(n // ((count(*) OVER () + 3) // 4) AS INTEGER) AS band, id, score FROM (SELECT o_orderkey AS id, {TOTAL} AS score, row_number() OVER (ORDER BY {TOTAL} DESC, o_orderkey) - 1 AS n FROM orders) t")
def ranked_bands_source(spark, sf):
    """The orders in four bands of equal size by falling price, laid out once and read by the Python data source."""
    rows, n = placed(table(spark, sf, "orders").select("o_orderkey", F.expr(TOTAL).alias("score")), [F.col("score").desc()], [F.col("o_orderkey")])
    path = scratch.path(spark, "bands")
    rows.select((F.col("place") / F.lit(max(1, -(-n // 4)))).cast("int").alias("band"), "o_orderkey", "score").write.partitionBy("band").parquet(path)
    spark.dataSource.register(RankedBands)
    return spark.read.format("ranked_bands").option("path", path).option("id", "o_orderkey").option("score", "score").load()
