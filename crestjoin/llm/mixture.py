"""Mixing to target weights with soft domain membership, in DataFrame operations only.

A naive Bayes classifier over hashed words, fitted on a bounded sample of the labelled table, gives every document its
posterior over the domains (quality x toxicity); log-odds are divided by the root of the text's length, which keeps long
texts soft.  Then nonnegative rates per document are fitted so that the expected tokens of each domain meet their
targets: among the rates of least squared residual (in units of the domains' tokens), those that are nearest to one a
token.  Such rates are max(0, 1 + P multipliers) with one multiplier a domain, so the fit moves four numbers by Newton
steps from the 4 x 4 Gram matrix of the tokens whose rate is positive; each step is one aggregation to a handful of
numbers, and there are as many as it takes to come to rest.  ``residual`` is the greatest distance of a domain from its
target in terms of the domain's tokens: near zero if the targets can be met at all.  ``copies`` turns a rate into a
whole number by a hash of the document's number, so its expectation is the rate.

Null and empty texts have no tokens, the prior as posterior, and rates like any other.  With no labels at all every
document has the uniform posterior.  Labels of unknown documents, null labels and repeated label rows (the least counts)
do no harm.  An empty table gives an empty result.  Extra columns are not read by ``rates``.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch

BUCKETS = 1 << 14
#: At most so many labelled documents are used to fit the classifier, those of least hash.
MAX_LABELLED = 20_000
#: Domain number = quality + 2 * toxic, and the wanted tokens of each in terms of what is there.
DOMAINS = ("low", "high", "toxic_low", "toxic_high")
WANTED = (1.0, 1.3, 0.3, 0.3)
#: Weight of the distance from one against the residual, and the gradient (in terms of a domain's tokens) that counts as zero.
RIDGE, REST = 1e-6, 1e-7
SPACES = "[\\x20\\x09-\\x0D]+"


def bucketed(docs: DataFrame) -> DataFrame:
    words = docs.select("doc_id", F.explode(F.split(F.lower("text"), SPACES)).alias("word")).filter("word <> ''")
    return words.select("doc_id", F.pmod(F.xxhash64("word"), F.lit(BUCKETS)).cast("int").alias("bucket"))


def classifier(docs: DataFrame, labels: DataFrame, max_labelled: int) -> tuple[list[float], DataFrame]:
    """(log prior of each domain, log likelihood of each bucket in each domain): a table of fixed size."""
    known = labels.filter("doc_id is not null and quality in (0, 1) and toxic in (0, 1)").groupBy("doc_id").agg(F.min(F.col("quality") + 2 * F.col("toxic")).cast("int").alias("domain"))
    sample = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    picked = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id")
    sizes = {r["domain"]: r["n"] for r in sample.groupBy("domain").agg(F.count("*").alias("n")).collect()}
    seen = bucketed(picked.select("doc_id", "text")).join(F.broadcast(sample), "doc_id").groupBy("bucket").agg(*[F.sum(F.when(F.col("domain") == d, 1).otherwise(0)).alias(f"n{d}") for d in range(len(DOMAINS))]).collect()
    total = [sum(r[f"n{d}"] for r in seen) for d in range(len(DOMAINS))]
    at = {r["bucket"]: r for r in seen}
    rows = [(b, *[math.log(((at[b][f"n{d}"] if b in at else 0) + 0.5) / (total[d] + 0.5 * BUCKETS)) for d in range(len(DOMAINS))]) for b in range(BUCKETS)]
    prior = [math.log((sizes.get(d, 0) + 1) / (sum(sizes.values()) + len(DOMAINS))) for d in range(len(DOMAINS))]
    return prior, docs.sparkSession.createDataFrame(rows, "bucket int, " + ", ".join(f"l{d} double" for d in range(len(DOMAINS))))


def posteriors(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> DataFrame:
    """(doc_id, tokens, p0 ... p3) of every document."""
    prior, table = classifier(docs, labels, max_labelled)
    k = range(len(DOMAINS))
    scored = bucketed(docs.select("doc_id", "text")).join(F.broadcast(table), "bucket").groupBy("doc_id").agg(F.count("*").alias("tokens"), *[F.sum(f"l{d}").alias(f"s{d}") for d in k])
    every = docs.select("doc_id").distinct().join(scored, "doc_id", "left").withColumn("tokens", F.coalesce("tokens", F.lit(0)).cast("long"))
    log = [F.coalesce(F.col(f"s{d}") / F.sqrt(F.greatest("tokens", F.lit(1))), F.lit(0.0)) + prior[d] for d in k]
    most = every.select("doc_id", "tokens", *[x.alias(f"g{d}") for d, x in zip(k, log)]).withColumn("top", F.greatest(*[f"g{d}" for d in k]))
    return most.select("doc_id", "tokens", F.expr(" + ".join(f"exp(g{d} - top)" for d in k)).alias("norm"), *[F.expr(f"exp(g{d} - top)").alias(f"e{d}") for d in k]).select("doc_id", "tokens", *[(F.col(f"e{d}") / F.col("norm")).alias(f"p{d}") for d in k])


def rate(multipliers: list[float]) -> Column:
    return F.greatest(F.lit(0.0), F.lit(1.0) + sum((F.col(f"p{d}") * F.lit(x) for d, x in enumerate(multipliers)), F.lit(0.0)))


def fit(state: DataFrame, wanted: tuple) -> tuple[list[float], float]:
    """(multipliers, residual).  The function that is made least is convex and bounded below, and a step is halved until
    it goes down far enough, so the steps come to rest whether or not the targets can be met."""
    k = range(len(DOMAINS))
    pairs = [(d, e) for d in k for e in k if d <= e]
    mass = np.array([float(x or 0) for x in state.agg(*[F.sum(F.col("tokens") * F.col(f"p{d}")) for d in k]).first()])
    unit = np.maximum(mass, 1.0)
    target = np.array(wanted) * mass

    def look(at: np.ndarray) -> tuple[float, np.ndarray, np.ndarray, np.ndarray]:
        """Height, gradient, Gram matrix (with the ridge) and the domains' tokens."""
        r = state.withColumn("rate", rate(at.tolist())).withColumn("active", F.col("tokens") * (F.col("rate") > 0).cast("double"))
        sums = [F.sum(F.col("tokens") * F.col("rate") * F.col("rate")), *[F.sum(F.col("tokens") * F.col("rate") * F.col(f"p{d}")) for d in k], *[F.sum(F.col("active") * F.col(f"p{d}") * F.col(f"p{e}")) for d, e in pairs]]
        found = np.array([float(x or 0) for x in r.agg(*sums).first()])
        have, gram = found[1 : 1 + len(k)], np.diag(RIDGE * unit)
        for (d, e), x in zip(pairs, found[1 + len(k) :]):
            gram[d, e] += x
            if d != e:
                gram[e, d] += x
        return found[0] / 2 - at @ target + RIDGE / 2 * at @ (unit * at), have - target + RIDGE * unit * at, gram, have

    at = np.zeros(len(k))
    height, slope, gram, have = look(at)
    while (np.abs(slope) > REST * unit).any():
        way = -np.linalg.solve(gram, slope)
        size = 1.0
        while True:
            after = look(at + size * way)
            if after[0] <= height + 1e-4 * size * (slope @ way) or size < 1e-9:
                break
            size /= 2
        if size < 1e-9 or (at + size * way == at).all():  # no lower height can be told apart: at rest as far as numbers go
            break
        at, (height, slope, gram, have) = at + size * way, after
    return at.tolist(), float(np.max(np.abs(have - target) / unit))


def rates(docs: DataFrame, labels: DataFrame, wanted: tuple = WANTED) -> DataFrame:
    """(doc_id, tokens, p0 ... p3, rate, residual, copies); one row per doc_id."""
    state = Scratch(docs.sparkSession, "mixture").put(posteriors(docs, labels))
    multipliers, residual = fit(state, wanted)
    state = state.withColumn("rate", rate(multipliers)).withColumn("residual", F.lit(residual))
    draw = F.pmod(F.xxhash64(F.lit("copies"), "doc_id"), F.lit(1_000_000)) / F.lit(1_000_000.0)
    return state.withColumn("copies", F.floor(F.col("rate") + draw).cast("long"))


def mixed(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` with ``mix_rate`` and ``mix_copies`` (columns of these names are replaced); documents that get no copy go.
    Rows without a number have no rate and go."""
    docs = docs.drop("mix_rate", "mix_copies")
    found = rates(docs, labels).select("doc_id", F.col("rate").alias("mix_rate"), F.col("copies").alias("mix_copies"))
    return docs.join(found.filter("mix_copies > 0"), "doc_id")
