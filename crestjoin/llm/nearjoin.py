"""Near-duplicate documents by a chosen-path set similarity join.

Every document is a set of hashed word shingles; documents with equal sets form one class and only its representative
goes on.  In each of several independent trees a document walks down by its own minwise tokens: the child of a node is
named by the path so far and the next minwise token.  A node with at most ``SMALL`` documents is a leaf: its members are
compared with each other.  A larger one branches, level by level, so documents go only as deep as their nodes are large.
Two sets of similarity J share a node of depth d with probability J**d; the greatest depth grows with the logarithm of the
number of documents, and the number of trees with the depth, so that a link at J = 0.8 is missed with a probability of at
most ``MISS``.

Comparisons look at one bit of each of 64 minwise tokens: two sets of similarity 0.8 differ in 6 of 64 on average, and in
more than ``APART`` with a probability under 1e-7; unrelated ones differ in 32.

A node that is still large at the greatest depth holds little but near-copies.  First every member is compared with the
node's least member, which is linear even for a group that holds a third of all rows.  Then the nodes that still hold
several components are compared exhaustively, all members against those outside the node's largest component, in pairs of
blocks of bounded size: a block pair keeps its comparisons to itself and reports one link per pair of components, found on
sets of 32-bit tokens, which can only overrate an overlap.  Every link is confirmed on the full sets.

Empty and null texts have an empty set and are linked with nothing.  A text with fewer words than a shingle is one
token.  Rows without a ``doc_id`` are linked with nothing and kept.  Repeated rows and ties: the smallest ``doc_id`` represents a class.  Extra columns are not read.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import Scratch, components, lookup, sieved

MISS = 1e-6
SMALL = 16
CODE, APART = 64, 21
BLOCK = 256


def shape(documents: int, similarity: float) -> tuple[int, int]:
    """(depth, trees) for so many documents."""
    depth = max(4, math.ceil(math.log(max(2, documents), 30)))
    return depth, math.ceil(math.log(MISS) / math.log(1 - similarity**depth))


def seeds(n: int) -> np.ndarray:
    return tk.mix(np.arange(1, n + 1, dtype=np.uint64) * tk.MULT) | np.uint64(1)


SKETCH_SCHEMA = "doc_id long, n_shingles long, digest binary, sketch array<int>"


def document_sets(batch: pa.RecordBatch, width: int, lower: bool) -> Iterator[np.ndarray]:
    """Sorted distinct shingle hashes of each document of a small batch."""
    data, offsets = tk.layout(batch.column("text"))
    words = tk.Words(data, offsets)
    hashes = words.hashes(lower)
    runs = tk.grams(hashes, width)
    for a, b in zip(words.first[:-1].tolist(), words.first[1:].tolist()):
        if b - a >= width:
            yield np.unique(runs[a : b - width + 1])
        else:
            yield tk.grams(hashes[a:b], b - a) if b > a else np.zeros(0, np.uint64)


def minwise(tokens: np.ndarray, seed: np.ndarray, block: int = 1024) -> np.ndarray:
    """The minwise token of each tree and level, folded to 32 bits."""
    low = np.full(len(seed), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(tokens), block):
        part = tokens[at : at + block][None, :] * seed[:, None]
        part ^= part >> np.uint64(29)
        part *= tk.MULT
        np.minimum(low, part.min(axis=1), out=low)
    return (tk.mix(low) >> np.uint64(32)).astype(np.uint32).view(np.int32)


def sketcher(width: int, lower: bool, n_tokens: int) -> Callable:
    seed = seeds(n_tokens)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in tk.slices(batches):
            sizes, digests, sketches = [], [], []
            for tokens in document_sets(batch, width, lower):
                sizes.append(len(tokens))
                digests.append(hashlib.blake2b(tokens.tobytes(), digest_size=16).digest())
                sketches.append(minwise(tokens, seed) if len(tokens) else np.zeros(0, np.int32))
            ends = np.cumsum([0, *map(len, sketches)]).astype(np.int32)
            flat = np.concatenate(sketches) if sketches else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))],
                names=["doc_id", "n_shingles", "digest", "sketch"],
            )

    return run


def setter(width: int, lower: bool, short: bool = False) -> Callable:
    """Token sets; ``short`` folds the tokens to 32 bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in tk.slices(batches):
            sets = list(document_sets(batch, width, lower))
            ends = np.cumsum([0, *map(len, sets)]).astype(np.int32)
            flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
            flat = (flat >> np.uint64(32)).astype(np.uint32).view(np.int32) if short else flat.view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], names=["doc_id", "tokens"])

    return run


def comparer(percent: int) -> Callable:
    """Links between components within each cell: the outer rows against all rows, until their components are joined."""

    def solve(rows: list[tuple], out: list[tuple[int, int]]) -> None:
        outer = [r for r in rows if r[0]]
        every = [r for r in rows if not r[0]]
        if not outer or not every:
            return
        flat = np.concatenate([r[4] for r in every])
        ends = np.cumsum([len(r[4]) for r in every])
        docs, sizes, part = (np.array([r[i] for r in every], np.int64) for i in (1, 2, 3))
        joined: set[tuple[int, int]] = set()
        for _, doc, size, own, tokens in outer:
            fits = (part != own) & (np.minimum(sizes, size) * 100 >= np.maximum(sizes, size) * percent)
            if not fits.any():
                continue
            sorted_tokens = np.sort(tokens)
            at = np.minimum(np.searchsorted(sorted_tokens, flat), len(sorted_tokens) - 1)
            shared = np.diff(np.concatenate([[0], np.cumsum(sorted_tokens[at] == flat)[ends - 1]]))
            shared = np.minimum(shared, np.minimum(sizes, size))
            for i in np.flatnonzero(fits & (shared * 100 >= (sizes + size - shared) * percent)).tolist():
                pair = (own, int(part[i])) if own < part[i] else (int(part[i]), own)
                # a cell that overrates an overlap must not hide a true link: only one that holds with as many matches
                # fewer as chance may bring among tokens of 32 bits (eight times their expectation) stands for others
                sure = shared[i] - 2 - int(sizes[i]) * size // (1 << 29)
                certain = sure * 100 >= (sizes[i] + size - sure) * percent
                if pair not in joined or not certain:
                    if certain:
                        joined.add(pair)
                    out.append((min(doc, int(docs[i])), max(doc, int(docs[i]))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        cell = None
        for batch in batches:
            out: list[tuple[int, int]] = []
            tokens = batch.column("tokens")
            values, offsets = tokens.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(tokens.value_lengths().to_numpy(zero_copy_only=False))])
            for i, (c, *row) in enumerate(zip(*(batch.column(n).to_pylist() for n in ("cell", "outer", "doc", "size", "part")))):
                if c != cell:
                    solve(held, out)
                    held, cell = [], c
                held.append((*row, values[offsets[i] : offsets[i + 1]]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in out], pa.int64()) for j in (0, 1)], names=["a", "b"])
        out = []
        solve(held, out)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in out], pa.int64()) for j in (0, 1)], names=["a", "b"])

    return run


def confirmed(scratch: Scratch, docs: DataFrame, pairs: DataFrame, width: int, lower: bool, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets satisfy 100 * |a and b| >= percent * |a or b|, as a scratch table."""
    ids = pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id")))
    sets = scratch.put(sieved(docs.select("doc_id", "text"), ids, "doc_id").mapInArrow(setter(width, lower), "doc_id long, tokens array<long>"))
    both = pairs.select("a", "b").join(sets.select(F.col("doc_id").alias("a"), F.col("tokens").alias("x")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("tokens").alias("y")), "b")
    shared = both.select("a", "b", F.size(F.array_intersect("x", "y")).cast("long").alias("n"), (F.size("x") + F.size("y")).cast("long").alias("total"))
    out = scratch.put(shared.filter(F.col("n") * 100 >= (F.col("total") - F.col("n")) * percent).select("a", "b"))
    scratch.drop(sets)
    return out


def walker(depth: int, trees: int) -> Callable:
    """Each document's first node in each tree, the tokens of its further way, and its 64-bit code."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            sketch = batch.column("sketch").flatten().to_numpy(zero_copy_only=False).reshape(n, -1)
            code = np.packbits((sketch[:, :CODE] & 1).astype(np.uint8), axis=1).view(np.int64).ravel()
            way = np.ascontiguousarray(sketch[:, : depth * trees].reshape(n * trees, depth))
            first = way[:, 0].astype(np.uint32).astype(np.uint64).reshape(n, trees)
            node = tk.mix((first ^ (np.arange(1, trees + 1, dtype=np.uint64) * tk.MULT)) * tk.MULT + np.uint64(1)).ravel()
            rest = pa.ListArray.from_arrays(pa.array(np.arange(0, n * trees * (depth - 1) + 1, depth - 1, dtype=np.int32)) if depth > 1 else pa.array(np.zeros(n * trees + 1, np.int32)), pa.array(np.ascontiguousarray(way[:, 1:]).ravel()))
            wide = [pa.array(np.repeat(x, trees)) for x in (*(batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc", "size")), code)]
            yield pa.RecordBatch.from_arrays([*wide, pa.array(node.view(np.int64)), rest], names=["doc", "size", "code", "node", "rest"])

    return run


def meeter(percent: int) -> Callable:
    """Over rows sorted by node, all pairs of members of a leaf whose sizes and codes fit."""

    def pairs(node: np.ndarray, doc: np.ndarray, size: np.ndarray, code: np.ndarray) -> pa.RecordBatch:
        found = []
        for apart in range(1, SMALL):
            if apart >= len(node):
                break
            x, y = size[:-apart], size[apart:]
            fits = (node[:-apart] == node[apart:]) & (np.minimum(x, y) * 100 >= np.maximum(x, y) * percent)
            at = np.flatnonzero(fits)
            at = at[np.bitwise_count((code[at] ^ code[at + apart]).view(np.uint64)) <= APART]
            found.append(np.stack([np.minimum(doc[at], doc[at + apart]), np.maximum(doc[at], doc[at + apart])]))
        both = np.unique(np.concatenate(found, axis=1), axis=1) if found else np.zeros((2, 0), np.int64)
        return pa.RecordBatch.from_arrays([pa.array(both[0]), pa.array(both[1])], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        for batch in batches:
            own = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("node", "doc", "size", "code")]
            rows = own if held is None else [np.concatenate(z) for z in zip(held, own)]
            if not len(rows[0]):
                continue
            last = int(np.flatnonzero(rows[0] == rows[0][-1])[0])  # the last node may go on in the next batch
            if last:
                yield pairs(*[r[:last] for r in rows])
            held = [r[last:] for r in rows]
        if held is not None:
            yield pairs(*held)

    return run


def walked(scratch: Scratch, rows: DataFrame, total: int, depth: int, percent: int) -> tuple[list[DataFrame], DataFrame]:
    """(pairs found in leaves, rows of the nodes that are left at the greatest depth)."""
    found = []
    for level in range(1, depth + 1):
        nodes = rows.groupBy("node").agg(F.count("*").alias("n")).filter("n > 1")
        met = scratch.put(lookup(rows, nodes, "node", "n", total))
        scratch.drop(rows)
        if level == depth:
            return found, met.select("node", "doc", "size", "code", "n")
        leaves = met.filter(F.col("n") <= SMALL).select("node", "doc", "size", "code")
        found.append(scratch.put(leaves.repartition("node").sortWithinPartitions("node").mapInArrow(meeter(percent), "a long, b long").distinct()))
        rows = scratch.put(met.filter(F.col("n") > SMALL).select("doc", "size", "code", F.xxhash64("node", F.col("rest")[0]).alias("node"), F.expr(f"slice(rest, 2, {depth})").alias("rest")))
        scratch.drop(met)
    raise AssertionError("no level")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, lower: bool = True) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every document."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "near")
    total = docs.count()
    depth, trees = shape(total, percent / 100)
    sketched = scratch.put(docs.select("doc_id", "text").mapInArrow(sketcher(width, lower, max(CODE, depth * trees)), SKETCH_SCHEMA))
    filled = sketched.filter("n_shingles > 0 and doc_id is not null")
    classes = scratch.put(filled.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.min(F.struct("doc_id", "n_shingles", "sketch")).alias("least"), F.count("*").alias("n_class")))
    reps = classes.select(F.col("rep").alias("doc"), F.col("least.n_shingles").alias("size"), F.col("least.sketch").alias("sketch"))
    rows = scratch.put(reps.mapInArrow(walker(depth, trees), "doc long, size long, code long, node long, rest array<int>"))
    leaf_pairs, paths = walked(scratch, rows, total * trees, depth, percent)

    # one pass over the nodes that are left: each member with the node's least member
    heads = paths.groupBy("node").agg(F.count("*").alias("n"), F.min(F.struct("doc", "size", "code")).alias("head"))
    stars = lookup(paths.drop("n"), heads, "node", "n", total * trees).filter("doc <> head.doc")
    fits = f"least(size, head.size) * 100 >= greatest(size, head.size) * {percent} and bit_count(code ^ head.code) <= {APART}"
    pairs = scratch.put(reduce(DataFrame.unionByName, [*leaf_pairs, stars.filter(fits).select(F.col("head.doc").alias("a"), F.col("doc").alias("b"))]).distinct())
    scratch.drop(*leaf_pairs)
    links = confirmed(scratch, docs, pairs, width, lower, percent)
    merged = components(scratch, links)

    # what lies outside a node's largest component against all members, block by block
    member = scratch.put(paths.join(merged.withColumnRenamed("node", "doc"), "doc", "left").select("node", "doc", "size", F.coalesce("component", "doc").alias("part")))
    parts = member.groupBy("node", "part").agg(F.count("*").alias("n"))
    mixed = parts.groupBy("node").agg(F.count("*").alias("n_parts"), F.sum("n").alias("n"), F.max(F.struct("n", "part")).alias("top")).filter("n_parts > 1")
    mixed = scratch.put(mixed.select("node", "n", F.col("top.part").alias("main"), (F.col("n") - F.col("top.n")).alias("n_out")))
    open_ = scratch.put(lookup(member, mixed, "node", "n", total * trees))
    scratch.drop(member, mixed)
    wanted = sieved(docs.select("doc_id", "text"), open_.select(F.col("doc").alias("doc_id")), "doc_id")
    tokens = scratch.put(wanted.mapInArrow(setter(width, lower, True), "doc_id long, tokens array<int>").withColumnRenamed("doc_id", "doc"))
    rows = open_.withColumn("ys", F.ceil(F.col("n") / BLOCK).cast("int")).withColumn("xs", F.ceil(F.col("n_out") / BLOCK).cast("int"))
    y_of, x_of = F.pmod(F.xxhash64("doc"), F.col("ys")).cast("int"), F.pmod(F.xxhash64("doc"), F.col("xs")).cast("int")
    inside = rows.select("node", F.explode(F.sequence(F.lit(0), F.col("xs") - 1)).alias("x"), y_of.alias("y"), F.lit(False).alias("outer"), "doc", "size", "part")
    outside = rows.filter("part <> main").select("node", x_of.alias("x"), F.explode(F.sequence(F.lit(0), F.col("ys") - 1)).alias("y"), F.lit(True).alias("outer"), "doc", "size", "part")
    laid = inside.unionByName(outside).join(tokens, "doc").withColumn("cell", F.xxhash64("node", "x", "y"))
    met = laid.repartition("cell").sortWithinPartitions("cell").select("cell", "outer", "doc", "size", "part", "tokens").mapInArrow(comparer(percent), "a long, b long")
    pairs2 = scratch.put(met.distinct().join(pairs, ["a", "b"], "left_anti"))
    scratch.drop(open_, tokens)
    links2 = confirmed(scratch, docs, pairs2, width, lower, percent)
    final = components(scratch, links.unionByName(links2))
    scratch.drop(pairs, pairs2)

    named = scratch.put(classes.join(final.withColumnRenamed("node", "rep"), "rep", "left").select("digest", "n_class", F.coalesce("component", "rep").alias("component_id")))
    empty = sketched.filter("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    full = lookup(filled.select("doc_id", "n_shingles", "digest"), named, "digest", "n_class", total).select("doc_id", "n_shingles", "component_id")
    return full.unionByName(empty).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
