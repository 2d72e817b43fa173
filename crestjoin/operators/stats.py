"""Selectivity and distribution estimates for choosing methods and access paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RankedNode
from .joins import filtered, joined


def sampled_selectivity(node: RankedNode, share: float = 0.01, seed: int = 0) -> DataFrame:
    """(pairs_met, pairs, selectivity): how likely an arbitrary combination is valid, from one random sample an input.

    For a two-input node the sampled join is scaled by the sampled product; empty samples give null."""
    frames = {n: f.sample(share, seed + i) for i, (n, f) in enumerate(filtered(node).items())}
    sizes = None
    for i, f in enumerate(frames.values()):
        one = f.agg(F.count("*").alias(f"n{i}"))
        sizes = one if sizes is None else sizes.crossJoin(one)
    met = joined(node, frames).agg(F.count("*").alias("pairs_met"))
    product = F.expr(" * ".join(f"cast(n{i} as double)" for i in range(len(frames))))
    return met.crossJoin(sizes).select("pairs_met", product.alias("pairs"), F.when(product > 0, F.col("pairs_met") / product).alias("selectivity"))


def histogram(df: DataFrame, column: str, buckets: int = 20) -> list[float]:
    """Equi-height bucket edges, from a mergeable percentile sketch."""
    return df.agg(F.percentile_approx(column, F.array(*[F.lit(i / buckets) for i in range(buckets + 1)]), 10_000)).first()[0]
