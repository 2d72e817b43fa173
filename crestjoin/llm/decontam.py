"""Benchmark decontamination by spaced-seed hashing.

A seed is a fixed mask over consecutive words; the words at its open positions are hashed and the others ignored, so a
substituted word breaks only the seeds that look at it.  Seeds of the benchmark mark a bitmap of fixed size; seeds of
the documents that the bitmap lets pass are joined to the benchmark's exactly.  Each hit names an alignment (document,
item, distance of their positions); the alignment is then compared word by word around the hits, and its longest stretch
with at most a fifth of the words different counts as an overlap if it has ``least_words`` words, or the whole item.

Items shorter than a mask are hashed whole; items of fewer than ``LEAST_ITEM`` words are too common to show anything and
match nothing.  Null and empty texts have no seeds and are kept; an empty benchmark leaves
all documents, and so do items and documents without a number.  Words are compared in lower case (A-Z).  Repeated rows are
judged alike.  Extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import Scratch

#: The masks, 1 = the word is hashed.
MASKS = ("111010010111", "110110101011", "101101110011")
SPAN = 12
LEAST_ITEM = 5
CONTEXT = 64
BITS = 25
SEED_SCHEMA = "seed long, item_id long, item_at long"


def seeds(hashes: np.ndarray, mask: str) -> np.ndarray:
    """Hash of each placement of the mask over the word hashes."""
    n = len(hashes) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, tk.mix(np.array([int(mask, 2) + (len(mask) << 32)], np.uint64))[0], np.uint64)
    for i, bit in enumerate(mask):
        if bit == "1":
            out = out * tk.MULT + hashes[i : i + n]
    return tk.mix(out)


def item_seeds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in tk.slices(batches):
        words = tk.Words(*tk.layout(batch.column("text")))
        hashes = words.hashes(lower=True)
        found: list[tuple[np.ndarray, int]] = []
        for item, a, b in zip(batch.column("item_id").to_pylist(), words.first[:-1].tolist(), words.first[1:].tolist()):
            for mask in MASKS if b - a >= SPAN else ("1" * (b - a),) if b - a >= LEAST_ITEM else ():
                found.append((seeds(hashes[a:b], mask), item))
        if found:
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate([s for s, _ in found]).view(np.int64)), pa.array(np.repeat([i for _, i in found], [len(s) for s, _ in found]), pa.int64()), pa.array(np.concatenate([np.arange(len(s)) for s, _ in found]), pa.int64())],
                names=["seed", "item_id", "item_at"],
            )


def item_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in tk.slices(batches):
        words = tk.Words(*tk.layout(batch.column("text")))
        tokens = pa.ListArray.from_arrays(pa.array(words.first.astype(np.int32)), pa.array(words.hashes(lower=True).view(np.int64)))
        yield pa.RecordBatch.from_arrays([batch.column("item_id").cast(pa.int64()), tokens], names=["item_id", "item"])


def candidate(bitmap, short: list[int]):
    """Per document, stretches of words around seeds that the bitmap lets pass, with those seeds."""
    masks = [*MASKS, *("1" * n for n in short)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.frombuffer(bitmap.value, np.uint8)
        for batch in tk.slices(batches):
            words = tk.Words(*tk.layout(batch.column("text")))
            hashes = words.hashes(lower=True)
            ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
            at, seed = [], []
            for mask in masks:
                s = seeds(hashes, mask)
                n = len(s)
                slot = s >> np.uint64(64 - BITS)
                ok = (bits[slot >> np.uint64(3)] >> (slot & np.uint64(7)).astype(np.uint8)) & 1
                hit = np.flatnonzero(ok.astype(bool) & (words.doc[:n] == words.doc[len(mask) - 1 :][:n]))
                at.append(hit)
                seed.append(s[hit])
            at, seed = np.concatenate(at), np.concatenate(seed)
            if not len(at):
                continue
            order = np.argsort(at, kind="stable")
            at, seed = at[order], seed[order]
            new = np.concatenate([[True], (at[1:] - at[:-1] > 2 * CONTEXT) | (words.doc[at[1:]] != words.doc[at[:-1]])])
            opens = np.flatnonzero(new)
            closes = np.concatenate([opens[1:], [len(at)]])
            rows = []
            for a, b in zip(opens.tolist(), closes.tolist()):
                d = words.doc[at[a]]
                base = words.first[d]
                lo, hi = max(base, at[a] - CONTEXT), min(words.first[d + 1], at[b - 1] + SPAN + CONTEXT)
                rows.append((int(ids[d]), int(lo - base), hashes[lo:hi].view(np.int64), seed[a:b].view(np.int64), at[a:b] - base))
            yield pa.RecordBatch.from_arrays(
                [pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64())))],
                names=["doc_id", "region", "tokens", "seeds", "places"],
            )

    return run


def longest_stretch(same: np.ndarray) -> tuple[int, int, int]:
    """(start, stop, equal words) of the longest stretch with at most a fifth different: +1 for equal and -4 for different
    words have a sum of zero or more.  The first of several; empty if no word is equal."""
    total = np.concatenate([[0], np.cumsum(np.where(same, 1, -4))])
    # for each stop, the earliest start whose total isn't above its own: the running minimum falls, so it can be searched
    start = np.searchsorted(-np.minimum.accumulate(total), -total, "left")
    stop = int(np.argmax(np.arange(len(total)) - start))
    return int(start[stop]), stop, int(same[start[stop] : stop].sum())


def aligner(least_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for doc, item_id, shift, region, tokens, item in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "item_id", "shift", "region", "tokens", "item"))):
                lo, hi = max(region, shift), min(region + len(tokens), shift + len(item))
                if hi <= lo:
                    continue
                same = np.array(tokens[lo - region : hi - region]) == np.array(item[lo - shift : hi - shift])
                start, stop, equal = longest_stretch(same)
                if stop - start >= min(least_words, len(item)):
                    out.append((doc, item_id, lo + start, stop - start, equal))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in range(5)], names=["doc_id", "item_id", "word_at", "n_words", "n_equal"])

    return run


def overlaps(docs: DataFrame, benchmark: DataFrame, least_words: int = 13) -> DataFrame:
    """(doc_id, item_id, word_at, n_words, n_equal): confirmed overlaps of documents with benchmark items."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "decontam")
    items = benchmark.select("item_id", "text").filter("item_id is not null")
    known = scratch.put(items.mapInArrow(item_seeds, SEED_SCHEMA))
    words = scratch.put(items.mapInArrow(item_words, "item_id long, item array<long>"))
    short = sorted(r[0] for r in words.select(F.size("item").alias("n")).filter(f"n >= {LEAST_ITEM} and n < {SPAN}").distinct().collect())  # at most SPAN - 1 numbers
    slot = F.shiftrightunsigned("seed", 64 - BITS)
    marks = known.select(F.shiftright(slot, 3).alias("byte"), F.expr(f"shiftleft(1, cast(shiftrightunsigned(seed, {64 - BITS}) & 7 as int))").alias("bit")).groupBy("byte").agg(F.bit_or("bit").alias("bits"))
    bitmap = np.zeros(1 << (BITS - 3), np.uint8)  # 4 MB whatever the benchmark's size; at most as many rows come to the driver
    marked = marks.toPandas()
    bitmap[marked["byte"].to_numpy(np.int64)] = marked["bits"].to_numpy(np.int64).astype(np.uint8)
    sent = spark.sparkContext.broadcast(bitmap.tobytes())
    regions = scratch.put(docs.select("doc_id", "text").filter("doc_id is not null").mapInArrow(candidate(sent, short), "doc_id long, region long, tokens array<long>, seeds array<long>, places array<long>"))
    hits = regions.select("doc_id", "region", F.explode(F.arrays_zip("seeds", "places")).alias("hit")).select("doc_id", "region", F.col("hit.seeds").alias("seed"), F.col("hit.places").alias("place"))
    met = hits.join(known, "seed").select("doc_id", "region", "item_id", (F.col("place") - F.col("item_at")).alias("shift")).distinct()
    laid = met.join(regions.select("doc_id", "region", "tokens"), ["doc_id", "region"]).join(words, "item_id")
    return laid.mapInArrow(aligner(least_words), "doc_id long, item_id long, word_at long, n_words long, n_equal long")


def decontaminate(docs: DataFrame, benchmark: DataFrame, least_words: int = 13) -> DataFrame:
    """One row per document: its items (sorted), longest overlap in words, and ``kept`` = no overlap."""
    per_doc = overlaps(docs, benchmark, least_words).groupBy("doc_id").agg(F.array_sort(F.collect_set("item_id")).alias("items"), F.max("n_words").alias("longest"))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id")).join(per_doc, "doc_id", "left").select(
        "doc_id", F.coalesce("items", F.expr("cast(array() as array<long>)")).alias("items"), F.coalesce("longest", F.lit(0).cast("long")).alias("longest_overlap"),
        F.col("items").isNotNull().alias("contaminated"), F.col("items").isNull().alias("kept"),
    )
