"""Line dedup by an exact set-similarity join, in DataFrame operations only.

A line is the set of its lower-cased words.  Words are ordered by rarity (counted over the whole corpus in a fixed number
of hash buckets, ties by hash), so that two sets of Jaccard similarity 0.8 or more must share a word among the first few
of each: the longer set looks with n - ceil(0.8 n) + 1 words, the shorter is found by n - ceil(8 n / 9) + 1.  Candidates
must also pass the length filter, the positional filter and a bound on the symmetric difference from parity maps (64 bits that
words toggle, 128 for long sets: the maps of two sets differ in no more bits than the sets in words);
what is left is verified on the whole sets.  A line is removed if an earlier line (by doc_id, then line number) matches.

Equal lines are found by grouping their digests, so copies never meet in the join.  Only the prefixes of the sets travel:
verification reads the words of the candidates' lines again.  Groups of near-copies are settled in linear time first: each
line meets two lines of the same size that share one of its ``LEADING`` rarest words with ``CROWD`` lines or more: the least
one, and the one with the most copies, which is what variants differ from in the fewest words.  Then the unsettled lines are
joined with all earlier ones, in ``PARTS`` shares of the words, so that the prefixes of one share at a time are on disk.

Lines without a word are kept as they are, null and empty texts too.  Rows with the same doc_id and text are one and the
same document; rows without a doc_id keep their lines.  Extra columns pass through ``remove_lines`` untouched.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, lookup, sieved

BUCKETS = 1 << 18
LEADING = 3
CROWD = 4
PARTS = 2
LONG = 80
SIEVE = 1 << 20
SPACES = "[\\x20\\x09-\\x0D]+"
LOOKING, FOUND_BY = "n - cast(ceil(4 * n / 5) as int) + 1", "n - cast(ceil(8 * n / 9) as int) + 1"


def hashes(text: Column) -> Column:
    """The distinct words as 64-bit hashes."""
    return F.array_remove(F.array_distinct(F.transform(F.split(F.lower(text), SPACES), lambda t: F.xxhash64(t))), F.xxhash64(F.lit("")))


def rarity(docs: DataFrame) -> list[int]:
    """Rarity class of each hash bucket of words: 8 steps to a doubling of its count; a table of fixed size."""
    words = docs.select(F.explode(F.split(F.lower("text"), SPACES)).alias("word"))  # hashed after the explode, in generated code
    counted = words.select(F.xxhash64("word").bitwiseAND(BUCKETS - 1).cast("int").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"))
    table = [0] * BUCKETS
    for r in counted.select("bucket", F.least(F.lit(255), F.floor(F.log2(F.col("n")) * 8)).cast("int").alias("level")).toLocalIterator():
        table[r["bucket"]] = r["level"]
    return table


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc_id, line, body, d1, d2) of the lines that hold a word; the digests together have 128 bits."""
    lines = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "body")).filter(F.col("body").rlike("[^\\x20\\x09-\\x0D]"))
    return lines.select("doc_id", "line", "body", F.xxhash64("body").alias("d1"), F.xxhash64(F.lit("second"), "body").alias("d2"))


def with_prefix(lines: DataFrame, levels: list[int]) -> DataFrame:
    """Adds n, the parity maps (the second one for sets over ``LONG`` words, else 0), and the first keys of each line's set, rare words first."""
    # classes from -128: Java holds one object of each such number, so that the table stays in the cache
    table = f"cast(split('{','.join(str(x - 128) for x in levels)}', ',') as array<bigint>)"
    keyed = lines.withColumn("words", hashes(F.col("body"))).withColumn("n", F.size("words"))
    toggled = "m ^ shiftleft(1L, hash(h))"  # a shift looks at the lowest 6 bits
    two = f"case when h & 524288 = 0 then m else {toggled} end"
    keys = f"sort_array(transform(words, h -> shiftleft(get({table}, cast(h & {BUCKETS - 1} as int)), 55) | shiftrightunsigned(h, 9)))"
    return keyed.withColumn("map", F.expr(f"aggregate(words, 0L, (m, h) -> {toggled})")).withColumn("map2", F.expr(f"case when n <= {LONG} then 0L else aggregate(words, 0L, (m, h) -> {two}) end")).withColumn("keys", F.expr(f"slice({keys}, 1, {LOOKING})")).drop("words", "body")


def prefix(sets: DataFrame, length: str, *more: str) -> DataFrame:
    return sets.select("doc_id", "line", "n", "map", "map2", *more, F.posexplode(F.expr(f"slice(keys, 1, {length})")).alias("at", "word"))


#: x: the longer set, y: the shorter or equal one.  Needed overlap, then the positional filter, then the word maps.
NEED = "ceil(4 * (x.n + y.n) / 9)"
FITS = f"x.n >= y.n and 4 * x.n <= 5 * y.n and 1 + least(x.n - x.at - 1, y.n - y.at - 1) >= {NEED} and bit_count(x.map ^ y.map) <= x.n + y.n - 2 * {NEED} and (least(x.n, y.n) <= {LONG} or bit_count(x.map ^ y.map ^ x.map2 ^ y.map2) + bit_count(x.map2 ^ y.map2) <= x.n + y.n - 2 * {NEED})"
X_FIRST = "(x.doc_id < y.doc_id or (x.doc_id = y.doc_id and x.line < y.line))"
OTHER = "(x.doc_id <> y.doc_id or x.line <> y.line)"
Y_FIRST = "(y.doc_id < x.doc_id or (y.doc_id = x.doc_id and y.line < x.line))"


def ordered(pairs: DataFrame) -> DataFrame:
    """(later, earlier) as structs of document and line."""
    a, b = F.struct(F.col("x.doc_id"), F.col("x.line")), F.struct(F.col("y.doc_id"), F.col("y.line"))
    return pairs.select(F.greatest(a, b).alias("later"), F.least(a, b).alias("earlier"))


def verified(docs: DataFrame, pairs: DataFrame, scratch: Scratch) -> DataFrame:
    """Later lines (doc_id, line) of the pairs whose whole sets reach the similarity.

    A broadcast of at most SIEVE hash values of the lines in question keeps the words of other lines out of the shuffle."""
    pairs = scratch.put(pairs.distinct())
    sieve = lambda c: F.pmod(F.xxhash64(c), F.lit(SIEVE)).cast("int").alias("sieve")
    asked = pairs.select(sieve(F.col("later"))).union(pairs.select(sieve(F.col("earlier")))).distinct()
    lines = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "body")).select(F.struct("doc_id", "line").alias("id"), "body")
    keyed = lines.withColumn("sieve", sieve(F.col("id"))).join(F.broadcast(asked), "sieve", "left_semi").select("id", hashes(F.col("body")).alias("keys"))
    keyed = scratch.put(keyed)
    both = pairs.join(keyed.select(F.col("id").alias("later"), F.col("keys").alias("k1")), "later").join(keyed.select(F.col("id").alias("earlier"), F.col("keys").alias("k2")), "earlier")
    sized = both.select("later", F.size(F.array_intersect("k1", "k2")).alias("same"), (F.size("k1") + F.size("k2")).alias("total"))
    out = scratch.put(sized.filter("5 * same >= 4 * (total - same)").select("later.doc_id", "later.line").distinct())
    scratch.drop(pairs, keyed)
    return out


def matching_lines(docs: DataFrame) -> tuple[Scratch, DataFrame]:
    """(doc_id, line) of every line that matches an earlier one."""
    scratch = Scratch(docs.sparkSession, "lines")
    docs = docs.select("doc_id", "text").filter("doc_id is not null")
    lines = lines_of(docs)
    at = F.struct("doc_id", "line")
    first = F.min(F.struct("doc_id", "line", "n", "map", "map2", "keys")).alias("least")
    sets = scratch.put(with_prefix(lines, rarity(docs)).groupBy("d1", "d2").agg(first, F.count("*").alias("copies")).select("d1", "d2", "copies", "least.*"))
    total = max(1, int(sets.agg(F.sum("copies")).first()[0] or 0))
    repeated = sets.filter("copies > 1").select(F.struct("d1", "d2").alias("digest"), "copies", at.alias("first"))
    again = scratch.put(sieved(lines.select("doc_id", "line", F.struct("d1", "d2").alias("digest")), repeated, "digest"))
    copies = scratch.put(lookup(again, repeated, "digest", "copies", total).filter(at != F.col("first")).select("doc_id", "line"))
    scratch.drop(again)

    leading = prefix(sets, f"least({LEADING}, {LOOKING})", "copies").withColumn("group", F.struct("word", "n"))
    crowds = scratch.put(leading.groupBy("word", "n").agg(F.count("*").alias("rows")).filter(f"rows >= {CROWD}").select(F.struct("word", "n").alias("group")))
    met = scratch.put(sieved(leading, crowds, "group").select("group", "copies", "doc_id", "line", F.struct("doc_id", "line", "n", "map", "map2", "at").alias("x")))
    heads = met.groupBy("group").agg(F.count("*").alias("rows"), F.min("x").alias("least"), F.max(F.struct("copies", (-F.col("doc_id")).alias("d"), (-F.col("line")).alias("l"), "x")).alias("most")).filter(f"rows >= {CROWD}")
    heads = scratch.put(heads.select("group", "rows", F.array_distinct(F.array("least", "most.x")).alias("heads")))
    fitting = F.expr(f"filter(heads, y -> {OTHER} and {FITS})")
    led = lookup(met.select("group", "x"), heads, "group", "rows", total).select("x", fitting.alias("heads")).filter("size(heads) > 0")
    near = verified(docs, ordered(led.select("x", F.explode("heads").alias("y"))), scratch)
    scratch.drop(crowds, met, heads)

    # few lines are settled: only those that may be are joined with ``near``
    plain = sets.select("doc_id", "line", "n", "map", "map2", "keys", at.alias("id"))
    ids = near.select(at.alias("id"))
    looked_up = scratch.put(sieved(plain, ids, "id").join(ids.withColumn("settled", F.lit(True)), "id", "left").drop("id"))
    tagged = sieved(plain, ids, "id", "left_anti").drop("id").withColumn("settled", F.lit(None).cast("boolean")).unionByName(looked_up)

    # an unsettled line is the later of a pair: as the longer set it looks, as the shorter it is found
    free, settled = tagged.filter("settled is null"), looked_up.filter("settled")
    found = []
    for part in range(PARTS):
        own = F.pmod("word", F.lit(PARTS)) == part
        x, y = prefix(free, LOOKING).filter(own).alias("x"), prefix(tagged, FOUND_BY, "settled").filter(own).alias("y")
        as_longer = x.join(y, F.expr(f"x.word = y.word and {FITS} and ({Y_FIRST} or ({OTHER} and x.n > y.n and y.settled is null))"))
        x = prefix(settled, LOOKING).filter(own)
        y = sieved(prefix(free, FOUND_BY).filter(own), x, "word").alias("y")
        as_shorter = x.alias("x").join(y, F.expr(f"x.word = y.word and {FITS} and {X_FIRST} and x.n > y.n"))
        found.append(scratch.put(ordered(as_longer).unionByName(ordered(as_shorter)).distinct()))
        del x, y, as_longer, as_shorter
        scratch.release()
    near2 = verified(docs, reduce(DataFrame.unionByName, found), scratch)
    out = scratch.put(copies.unionByName(near).unionByName(near2).distinct())
    scratch.drop(sets, looked_up, copies, near, near2, *found)
    scratch.release()
    return scratch, out


def remove_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with ``text`` without the matching lines, and the numbers of the removed lines (from 0) in ``removed_lines``;
    a column of that name that ``docs`` has already is replaced."""
    _, lines = matching_lines(docs)
    gone = lines.groupBy("doc_id").agg(F.array_sort(F.collect_list("line")).alias("removed_lines"))
    docs = docs.drop("removed_lines")
    joined = sieved(docs, gone, "doc_id").join(gone, "doc_id", "left").unionByName(sieved(docs, gone, "doc_id", "left_anti").withColumn("removed_lines", F.lit(None).cast("array<int>")))
    rebuilt = F.expr(
        "transform(array(split(text, '\\n')), ls -> array_join(transform(array_except(sequence(0, size(ls) - 1), removed_lines), i -> ls[i]), '\\n'))[0]"
    )
    return joined.withColumn("text", F.when(F.col("removed_lines").isNull(), F.col("text")).otherwise(rebuilt)).withColumn("removed_lines", F.coalesce("removed_lines", F.expr("cast(array() as array<int>)")))


ORACLE_SQL = r"""
WITH lines AS (
  SELECT doc_id, CAST(i - 1 AS INTEGER) AS line, parts[i] AS body
  FROM (SELECT doc_id, string_split(text, chr(10)) AS parts FROM documents) t, LATERAL (SELECT unnest(range(1, len(parts) + 1)) AS i) u
), tokens AS (
  SELECT DISTINCT doc_id, line, w FROM (SELECT doc_id, line, unnest(regexp_split_to_array(lower(body), '[\x20\x09-\x0D]+')) AS w FROM lines) t WHERE w <> ''
), df AS (SELECT w, count(*) AS f FROM tokens GROUP BY w
), ranked AS (
  SELECT t.doc_id, t.line, t.w, row_number() OVER (PARTITION BY t.doc_id, t.line ORDER BY f, t.w) AS pos, count(*) OVER (PARTITION BY t.doc_id, t.line) AS n
  FROM tokens t JOIN df USING (w)
), firsts AS (SELECT * FROM ranked WHERE pos <= n - CAST(ceil(4 * n / 5.0) AS BIGINT) + 1
), cand AS (
  SELECT DISTINCT a.doc_id AS d1, a.line AS l1, b.doc_id AS d2, b.line AS l2, a.n AS n1, b.n AS n2
  FROM firsts a JOIN firsts b ON a.w = b.w AND (b.doc_id < a.doc_id OR (b.doc_id = a.doc_id AND b.line < a.line)) AND 5 * a.n >= 4 * b.n AND 5 * b.n >= 4 * a.n
), same AS (
  SELECT d1, l1, d2, l2, any_value(n1) AS n1, any_value(n2) AS n2, count(*) AS c
  FROM cand JOIN tokens x ON x.doc_id = d1 AND x.line = l1 JOIN tokens y ON y.doc_id = d2 AND y.line = l2 AND y.w = x.w GROUP BY d1, l1, d2, l2
), gone AS (SELECT DISTINCT d1 AS doc_id, l1 AS line FROM same WHERE 5 * c >= 4 * (n1 + n2 - c)
), rebuilt AS (
  SELECT l.doc_id, count(*) AS n_lines, count(g.line) AS n_removed, string_agg(CASE WHEN g.line IS NULL THEN l.body END, chr(10) ORDER BY l.line) AS text
  FROM lines l LEFT JOIN gone g ON g.doc_id = l.doc_id AND g.line = l.line GROUP BY l.doc_id
)
SELECT doc_id, CAST(n_lines AS BIGINT) AS n_lines, CAST(n_removed AS BIGINT) AS n_removed, coalesce(text, '') AS text FROM rebuilt
"""
