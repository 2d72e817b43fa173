"""URL filtering by link-graph propagation, in DataFrame operations only.

Rules name a host and a path prefix and hold for the host and its subdomains; the longest that fits decides.  For all
other pages the host decides.  Hosts with an allowed page are trusted seeds, hosts with a blocked page distrusted seeds,
each in proportion to its pages.  Trust flows along links between hosts, distrust against them (who links to a blocked
host loses), both as personalised PageRank with a fixed number of rounds.  A host is blocked if its distrust reaches
``LEAST`` and exceeds its trust ``RATIO`` times.  Scores are whole numbers (floor division), so the result does not
depend on the order of sums.

A null url or one without ``://`` has an empty host and path, fits no rule and is allowed.  Null html has no links.
Links without a host of their own stay on their host and say nothing here.  Repeated rows are judged alike, and the graph
takes each pair of hosts once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, lookup

#: Fixed values: (verdict, host, path prefix).
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
ROUNDS, DAMPING, UNIT, LEAST, RATIO = 10, 85, 1_000_000_000, 1_000_000, 2
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LINK = r"""href\s*=\s*["']?(?:[hH][tT][tT][pP][sS]?:)?//([^/?#"'\s>]+)"""


def parsed(pages: DataFrame) -> DataFrame:
    rest = F.expr("case when instr(url, '://') > 0 then substring(url, instr(url, '://') + 3) else '' end")
    host = F.regexp_extract("rest", "^[^/?#]*", 0)
    return pages.withColumn("rest", F.coalesce(rest, F.lit(""))).withColumn("raw", host).withColumn("host", F.translate("raw", UPPER, LOWER)).withColumn("path", F.regexp_extract(F.expr("substring(rest, length(raw) + 1)"), "^[^?#]*", 0))


def rule_of(rules: tuple) -> Column:
    """(rule, verdict) of the longest rule that fits, or null."""
    found = F.lit(None).cast("struct<rule: string, verdict: string>")
    for verdict, host, path in sorted(rules, key=lambda r: (len(r[1] + r[2]), r)):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        found = F.when(fits, F.struct(F.lit(host + path).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(found)
    return found


def host_scores(scratch: Scratch, judged: DataFrame, rounds: int) -> DataFrame:
    """(host, trust, distrust) for hosts that have any."""
    seeds = judged.filter("host <> ''").groupBy("host").agg(F.count("*").alias("pages"), F.sum(F.when(F.col("verdict") == "allow", 1).otherwise(0)).alias("good"), F.sum(F.when(F.col("verdict") == "block", 1).otherwise(0)).alias("bad"))
    seeds = seeds.select("host", F.expr(f"stack(2, 'trust', good * {UNIT} div pages, 'distrust', bad * {UNIT} div pages) as (kind, seed)")).filter("seed > 0")
    seeds = scratch.put(seeds)
    links = judged.filter("host <> ''").select("host", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(LINK), F.lit(1)))).alias("target"))
    pairs = scratch.put(links.select("host", F.translate("target", UPPER, LOWER).alias("target")).filter("host <> target").distinct())
    if not pairs.limit(1).count():
        rounds = 0
    edges = pairs.select(F.lit("trust").alias("kind"), F.col("host").alias("source"), F.col("target")).unionByName(pairs.select(F.lit("distrust").alias("kind"), F.col("target").alias("source"), F.col("host").alias("target")))
    state = seeds.select("kind", "host", F.col("seed").alias("rank"))
    if rounds:
        edges = scratch.put(edges.withColumn("at", F.struct("kind", "source")).select("kind", "target", "at"))
        total = edges.count()
        degree = scratch.put(edges.groupBy("at").agg(F.count("*").alias("degree")))
    for _ in range(rounds):
        # a host that most others link to has many edges one way: those of hot hosts are met by a broadcast
        sent = state.select(F.struct("kind", F.col("host").alias("source")).alias("at"), "rank").join(degree, "at").select("at", "degree", F.expr(f"rank * {DAMPING} div (100 * degree)").alias("part"))
        got = lookup(edges, sent, "at", "degree", total).select("kind", F.col("target").alias("host"), "part")
        kept = seeds.select("kind", "host", F.expr(f"seed * {100 - DAMPING} div 100").alias("part"))
        state = scratch.put(got.unionByName(kept).groupBy("kind", "host").agg(F.sum("part").alias("rank")))
    value = lambda kind: F.coalesce(F.sum(F.when(F.col("kind") == kind, F.col("rank"))), F.lit(0))
    return state.groupBy("host").agg(value("trust").alias("trust"), value("distrust").alias("distrust"))


def judge(pages: DataFrame, rules: tuple = RULES, rounds: int = ROUNDS) -> DataFrame:
    """(page_id, host, path, rule, verdict, trust, distrust) of every page."""
    scratch = Scratch(pages.sparkSession, "links")
    ruled = parsed(pages.select("page_id", "url", "html")).withColumn("found", rule_of(rules)).select("page_id", "host", "path", "found.rule", "found.verdict", "html")
    scores = host_scores(scratch, ruled, rounds)
    # one host may hold a third of the pages: hot hosts are met by a broadcast
    sizes = ruled.groupBy("host").agg(F.count("*").alias("n"))
    marked = scratch.put(sizes.join(scores, "host").withColumn("bad", F.expr(f"distrust >= {LEAST} and distrust > {RATIO} * trust")))
    out = lookup(ruled.drop("html"), marked, "host", "n", ruled.count(), "left")
    verdict = F.coalesce("verdict", F.when(F.col("bad"), "block").otherwise("allow"))
    return out.select("page_id", "host", "path", "rule", verdict.alias("verdict"), F.coalesce("trust", F.lit(0)).alias("trust"), F.coalesce("distrust", F.lit(0)).alias("distrust"))


def oracle(rounds: int = ROUNDS) -> str:
    whens = " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h}{p}|{v}'" for v, h, p in sorted(RULES, key=lambda r: (-len(r[1] + r[2]), r)))
    link = LINK.replace("'", "''")
    steps = "".join(
        f""", deg{i} AS (SELECT e.kind, e.target AS host, s.rank * {DAMPING} // (100 * d.degree) AS part FROM edges e JOIN state{i} s ON s.kind = e.kind AND s.host = e.source JOIN degree d ON d.kind = e.kind AND d.source = e.source)
, state{i + 1} AS (SELECT kind, host, CAST(sum(part) AS BIGINT) AS rank FROM (SELECT * FROM deg{i} UNION ALL SELECT kind, host, CASE WHEN (SELECT count(*) FROM edges) > 0 THEN seed * {100 - DAMPING} // 100 ELSE seed END FROM seeds) t GROUP BY kind, host)"""
        for i in range(rounds)
    )
    return f"""
WITH p1 AS (SELECT page_id, html, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
), p2 AS (SELECT page_id, html, rest, regexp_extract(rest, '^[^/?#]*') AS raw FROM p1
), p3 AS (SELECT page_id, html, translate(raw, '{UPPER}', '{LOWER}') AS host, regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM p2
), judged AS (SELECT page_id, html, host, path, CASE {whens} END AS found FROM p3
), per AS (SELECT host, count(*) AS pages, sum(CASE WHEN found LIKE '%|allow' THEN 1 ELSE 0 END) AS good, sum(CASE WHEN found LIKE '%|block' THEN 1 ELSE 0 END) AS bad FROM judged WHERE host <> '' GROUP BY host
), seeds AS (SELECT * FROM (SELECT 'trust' AS kind, host, CAST(good * {UNIT} // pages AS BIGINT) AS seed FROM per UNION ALL SELECT 'distrust', host, CAST(bad * {UNIT} // pages AS BIGINT) FROM per) t WHERE seed > 0
), pairs AS (SELECT DISTINCT host, translate(target, '{UPPER}', '{LOWER}') AS target FROM (SELECT host, unnest(regexp_extract_all(html, '{link}', 1)) AS target FROM judged WHERE host <> '') t WHERE host <> translate(target, '{UPPER}', '{LOWER}')
), edges AS (SELECT 'trust' AS kind, host AS source, target FROM pairs UNION ALL SELECT 'distrust', target, host FROM pairs
), degree AS (SELECT kind, source, count(*) AS degree FROM edges GROUP BY kind, source
), state0 AS (SELECT kind, host, seed AS rank FROM seeds){steps}
, scores AS (SELECT host, CAST(coalesce(sum(CASE WHEN kind = 'trust' THEN rank END), 0) AS BIGINT) AS trust, CAST(coalesce(sum(CASE WHEN kind = 'distrust' THEN rank END), 0) AS BIGINT) AS distrust FROM state{rounds} GROUP BY host)
SELECT page_id, j.host, path, split_part(found, '|', 1) AS rule, coalesce(split_part(found, '|', 2), CASE WHEN distrust >= {LEAST} AND distrust > {RATIO} * trust THEN 'block' ELSE 'allow' END) AS verdict, coalesce(trust, 0) AS trust, coalesce(distrust, 0) AS distrust
FROM judged j LEFT JOIN scores s ON s.host = j.host
"""
