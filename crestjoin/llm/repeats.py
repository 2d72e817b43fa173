"""Exact byte-level substring dedup with an enhanced suffix array and its common-prefix interval tree.

``maximal_repeats`` is the kernel: suffixes are ranked by prefix doubling, neighbouring common prefixes come from the
stored ranks, and one stack scan over them visits the intervals of suffixes that share a prefix, innermost first.  An
interval is reported, with all its occurrences, if the symbols before them differ (it can't be extended to the left).

``repeated_spans`` brings equal strings together without one global array.  Every window of ``length`` bytes is named by
the least hash of the short grams inside it, a function of the window's content alone, so equal windows get equal names
wherever they stand.  Runs of windows with one name form a segment (the windows and the bytes that they cover).  Names
seen once can hold no repeat and are dropped; segments with equal 128-bit BLAKE2 digests are counted; only one copy of
each different segment of a name that has several goes, as bytes, to the suffix-array kernel.  A name with more than
``HOT_SEGMENTS`` different segments would overload one task, so its segments are cut again by longer names: the least
hashes under 2, 4, 8 ... further hash functions.  Windows that differ part sooner or later, equal ones never, and in the
end every window goes through the kernel.

Null texts count as empty, texts shorter than ``length`` bytes have no window, repeated rows repeat each other and so
lose all that is long enough.  ``doc_id`` should be unique: of rows that share one, each loses what any of them has to lose at
that place, up to its end; rows without one repeat nothing and stay whole.  Extra columns
are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import Scratch, lookup, sieved

GRAM = 64
PIECE_BYTES = 2 << 20
RUN_WINDOWS = 1024
HOT_SEGMENTS = 4096
#: Names of this many hash functions tell any two windows apart that have different grams; no further cut can help.
MOST_NAMES = 512
KERNEL_BYTES = 1 << 20
DIVERSE = -1


# ---------------------------------------------------------------------------------------------- suffix-array kernel
def ranked_suffixes(text: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, list[tuple[int, np.ndarray]]]:
    """Ranks of all suffixes, each cut at stop[i], and the ranks by the first 7, 14, 28 ... symbols on the way."""
    n = len(text)
    here = np.arange(n)
    code = np.concatenate([text.astype(np.int64) + 1, np.zeros(7, np.int64)])
    key = np.zeros(n, np.int64)
    for j in range(7):
        key = (key << 9) | np.where(here + j < stop, code[j : n + j], 0)
    _, group, size = np.unique(key, return_inverse=True, return_counts=True)
    begin = np.cumsum(size) - size
    rank = begin[group].astype(np.int64)
    levels, width, longest = [(7, rank.astype(np.int32))], 7, int((stop - here).max()) if n else 0
    unsettled = np.flatnonzero(size[group] > 1)
    while width < longest and len(unsettled):
        ahead = unsettled + width
        far = np.where(ahead < stop[unsettled], rank[np.minimum(ahead, n - 1)] + 1, 0)
        own = rank[unsettled]
        by = own * (n + 1) + far
        order = np.argsort(by, kind="stable")
        by, own = by[order], own[order]
        at = np.arange(len(by))
        new_class = np.concatenate([[True], own[1:] != own[:-1]])
        new_key = np.concatenate([[True], by[1:] != by[:-1]])
        first_of_class = np.maximum.accumulate(np.where(new_class, at, 0))
        first_of_key = np.maximum.accumulate(np.where(new_key, at, 0))
        rank = rank.copy()
        rank[unsettled[order]] = own + first_of_key - first_of_class
        width *= 2
        levels.append((width, rank.astype(np.int32)))
        closes = np.concatenate([new_key[1:], [True]])
        unsettled = unsettled[order][~(new_key & closes)]
    return rank, levels


def common_prefix(a: np.ndarray, b: np.ndarray, text: np.ndarray, stop: np.ndarray, levels: list[tuple[int, np.ndarray]]) -> np.ndarray:
    """Length of the common prefix of suffix a[i] and suffix b[i]."""
    most = np.minimum(stop[a] - a, stop[b] - b)
    got = np.zeros(len(a), np.int64)
    for width, rank in reversed(levels):
        while True:
            fits = got + width <= most
            x, y = np.minimum(a + got, len(text) - 1), np.minimum(b + got, len(text) - 1)
            same = fits & (rank[x] == rank[y])
            if not same.any():
                break
            got[same] += width
    for _ in range(6):
        x, y = np.minimum(a + got, len(text) - 1), np.minimum(b + got, len(text) - 1)
        got += (got < most) & (text[x] == text[y])
    return got


def maximal_repeats(text: np.ndarray, ends: np.ndarray, least: int) -> Iterator[tuple[int, np.ndarray]]:
    """(length, all starts) of every repeat of ``least`` bytes or more that can be extended neither to the right in all
    its occurrences nor to the left; ``text`` holds strings one after the other, ``ends`` where each stops."""
    n = len(text)
    if not n:
        return
    ends = np.asarray(ends, np.int64)
    stop = np.repeat(ends, np.diff(np.concatenate([[0], ends])))
    rank, levels = ranked_suffixes(text, stop)
    starts = np.flatnonzero(stop - np.arange(n) >= least)
    if len(starts) < 2:
        return
    array = starts[np.argsort(rank[starts], kind="stable")]
    shared = common_prefix(array[:-1], array[1:], text, stop, levels)
    begins = np.concatenate([[0], ends[:-1]])
    before = np.where(np.isin(array, begins), -2 - np.arange(len(array)), text[np.maximum(array - 1, 0)].astype(np.int64))
    # outermost intervals: runs of neighbours that share ``least`` bytes
    long = shared >= least
    opens = np.flatnonzero(long & ~np.concatenate([[False], long[:-1]]))
    closes = np.flatnonzero(long & ~np.concatenate([long[1:], [False]])) + 1
    for lo, hi in zip(opens.tolist(), closes.tolist()):
        left = before[lo : hi + 1]
        if left.min() == left.max():
            continue  # one symbol stands before all: found, longer, one place to the left
        stack: list[list[int]] = []  # [shared length, first suffix, symbol before]
        for i in range(lo, hi + 1):
            depth = int(shared[i]) if i < hi else 0
            first, symbol = i, int(before[i])
            while stack and stack[-1][0] > depth:
                length, first, seen = stack.pop()
                symbol = seen if seen == symbol else DIVERSE
                if symbol == DIVERSE:
                    yield length, array[first : i + 1]
            if i < hi:
                if stack and stack[-1][0] == depth:
                    stack[-1][2] = stack[-1][2] if stack[-1][2] == symbol else DIVERSE
                else:
                    stack.append([depth, first, symbol])
            elif stack:
                raise AssertionError("interval left open")


def covered(text: np.ndarray, ends: np.ndarray, least: int) -> np.ndarray:
    """Which bytes the maximal repeats cover."""
    change = np.zeros(len(text) + 1, np.int64)
    for length, starts in maximal_repeats(text, ends, least):
        np.add.at(change, starts, 1)
        np.add.at(change, starts + length, -1)
    return np.cumsum(change[:-1]) > 0


# ------------------------------------------------------------------------------------------------ names of windows
def sliding(x: np.ndarray, width: int, op: np.ufunc, fill: int) -> np.ndarray:
    """op over x[i:i+width] for each i where that fits."""
    n = len(x) - width + 1
    padded = np.full(-(-len(x) // width) * width, fill, x.dtype)
    padded[: len(x)] = x
    rows = padded.reshape(-1, width)
    forward = op.accumulate(rows, axis=1).ravel()
    backward = op.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return op(backward[:n], forward[width - 1 : width - 1 + n])


def window_names(grams: np.ndarray, width: int, functions: int) -> np.ndarray:
    """Of each window, the least gram hash; or, for several functions, a digest of the least hashes under each."""
    if not functions:
        return sliding(grams, width, np.minimum, np.iinfo(np.uint64).max)
    out = np.zeros(len(grams) - width + 1, np.uint64)
    for i in range(functions):
        seed = tk.mix(np.array([functions * 1024 + i + 1], np.uint64))[0]
        out = tk.mix(out * tk.MULT + sliding(tk.mix(grams ^ seed), width, np.minimum, np.iinfo(np.uint64).max))
    return out


def runs_of(low: np.ndarray, offsets: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(first window, windows) of each run of windows with one name inside one document, in parts of ``RUN_WINDOWS``."""
    n = len(low)
    valid = np.zeros(n + 1, np.int64)
    fits = np.flatnonzero(np.diff(offsets) >= length)
    np.add.at(valid, offsets[:-1][fits], 1)
    np.add.at(valid, offsets[1:][fits] - length + 1, -1)
    valid = np.cumsum(valid[:-1]) > 0
    new = valid.copy()
    new[1:] &= (low[1:] != low[:-1]) | ~valid[:-1]
    edge = offsets[:-1][offsets[:-1] < n]
    new[edge] |= valid[edge]
    first = np.flatnonzero(new)
    ends = np.flatnonzero(valid & ~np.concatenate([valid[1:] & ~new[1:], [False]])) + 1
    count = ends - first
    if (count > RUN_WINDOWS).any():
        parts = -(-count // RUN_WINDOWS)
        inside = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
        first = np.repeat(first, parts) + inside * RUN_WINDOWS
        count = np.minimum(np.repeat(ends, parts) - first, RUN_WINDOWS)
    return first, count


def segments(data: np.ndarray, offsets: np.ndarray, length: int, functions: int = 0) -> tuple[np.ndarray, ...]:
    """(document, first byte in the buffer, bytes, name, 1 if the name's gram stands there twice)."""
    width = length - GRAM + 1
    if len(data) < length:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    grams = tk.rolling(data, GRAM)
    low = window_names(grams, width, functions)
    first, count = runs_of(low, offsets, length)
    multi = np.zeros(len(first), np.int64)
    if not functions and len(first):
        n = len(low)
        least_at = np.flatnonzero(grams[width - 1 : n] == sliding(low, width, np.maximum, 0)) + width - 1 if n >= width else np.zeros(0, np.int64)
        # near the ends of the buffer, where that test doesn't reach, all grams are looked at
        least_at = np.unique(np.concatenate([np.arange(min(width - 1, len(grams))), least_at, np.arange(min(n, len(grams)), len(grams))]))
        twin = twins(least_at, grams[least_at], width)
        if len(twin[0]):
            at = np.searchsorted(twin[0], first)
            ok = at < len(twin[0])
            multi[ok] = twin[1][at[ok]] <= first[ok] + count[ok] - 1 + width - 1
    document = np.searchsorted(offsets, first, "right") - 1
    return document, first, count + length - 1, low[first].view(np.int64), multi


def digests(data: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """128-bit digests of stretches of the buffer, as two numbers each."""
    raw = data.tobytes()
    found = [hashlib.blake2b(raw[a:b], digest_size=16).digest() for a, b in zip(first.tolist(), (first + size).tolist())]
    return np.frombuffer(b"".join(found), np.int64).reshape(-1, 2)


def twins(at: np.ndarray, value: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of places, at most ``width`` apart and next to each other among equal values, with the least second place
    for each first place or a later one."""
    order = np.lexsort((at, value))
    p, v = at[order], value[order]
    same = (v[1:] == v[:-1]) & (p[1:] - p[:-1] <= width)
    a, b = p[:-1][same], p[1:][same]
    order = np.argsort(a, kind="stable")
    a, b = a[order], b[order]
    return a, np.minimum.accumulate(b[::-1])[::-1]


NAME_SCHEMA = "name long, multi long"
SEGMENT_SCHEMA = "name long, d1 long, d2 long, doc_id long, start long, n_bytes long, multi long, whole boolean"


def pieces(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, int]]:
    """(ids, bytes, offsets, place of the first byte): texts in lots of bounded size, a longer one in overlapping pieces."""
    for batch in tk.slices(batches, most=PIECE_BYTES):
        data, offsets = tk.layout(batch.column("text"))
        ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
        if len(ids) > 1:
            yield ids, data, offsets, 0
            continue
        for base in range(0, max(1, len(data)), PIECE_BYTES):
            piece = data[base : base + PIECE_BYTES + length - 1]
            yield ids, piece, np.array([0, len(piece)]), base


def namer(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, data, offsets, _ in pieces(batches, length):
            *_, name, multi = segments(data, offsets, length)
            if len(name):
                yield pa.RecordBatch.from_arrays([pa.array(name), pa.array(multi)], names=["name", "multi"])

    return run


def segmenter(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, data, offsets, base in pieces(batches, length):
            doc, first, size, name, multi = segments(data, offsets, length)
            if len(doc):
                d = digests(data, first, size)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (name, d[:, 0], d[:, 1], ids[doc], first - offsets[doc] + base, size, multi, np.zeros(len(doc), bool))], names=[x.split()[0] for x in SEGMENT_SCHEMA.split(", ")])

    return run


def resegmenter(length: int, functions: int):
    """The wanted segments of each text, cut again by names of so many functions."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, want, cut in wanted_bytes(batches):
            for low in range(0, len(cut), 4096):
                part = cut[low : low + 4096]
                data, offsets = np.frombuffer(b"".join(part), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in part])])
                of, first, size, name, _ = segments(data, offsets, length, functions)
                if not len(of):
                    continue
                d, at = digests(data, first, size), of + low
                name = tk.mix(name.view(np.uint64) ^ want["name"].view(np.uint64)[at]).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (name, d[:, 0], d[:, 1], ids[at], want["start"][at] + first - offsets[of], size, want["multi"][at], want["whole"][at])], names=[x.split()[0] for x in SEGMENT_SCHEMA.split(", ")])

    return run


# --------------------------------------------------------------------------------------------------- the operator
def list_column(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, dict[str, np.ndarray]]:
    """Offsets and flattened fields of an array<struct<...>> column; a null list is empty."""
    column = batch.column(name)
    lengths = np.nan_to_num(column.value_lengths().to_numpy(zero_copy_only=False).astype(np.float64)).astype(np.int64)
    flat = column.flatten()
    return np.concatenate([[0], np.cumsum(lengths)]), {f.name: flat.field(i).to_numpy(zero_copy_only=False) for i, f in enumerate(flat.type)}


def wanted_bytes(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, dict[str, np.ndarray], list[bytes]]]:
    """(document, fields, bytes) of the wanted segments of each text."""
    for batch in tk.slices(batches):
        data, offsets = tk.layout(batch.column("text"))
        bounds, want = list_column(batch, "want")
        owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
        start, stop = (np.minimum(offsets[owner] + x, offsets[owner + 1]) for x in (want["start"], want["start"] + want["n_bytes"]))
        raw = data.tobytes()
        ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
        yield ids[owner], want, [raw[a:b] for a, b in zip(start.tolist(), stop.tolist())]


def cutter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for ids, want, cut in wanted_bytes(batches):
        yield pa.RecordBatch.from_arrays([pa.array(want["name"]), pa.array(ids), pa.array(want["start"]), pa.array(want["whole"]), pa.array(cut, pa.binary())], names=["name", "doc_id", "start", "whole", "bytes"])


def scanner(length: int):
    """Over rows sorted by name: repeats among the segments of one or several whole names at a time."""

    def solve(rows: list[tuple[int, int, int, bool, bytes]]) -> pa.RecordBatch:
        text = np.frombuffer(b"".join(r[4] for r in rows), np.uint8)
        ends = np.cumsum([len(r[4]) for r in rows])
        hit = covered(text, ends, length)
        step = np.diff(hit.astype(np.int8), prepend=0)
        step[np.concatenate([[0], ends[:-1]])] = hit[np.concatenate([[0], ends[:-1]])]
        begin = np.flatnonzero(step == 1)
        last = hit & ~np.concatenate([hit[1:], [False]])
        last[ends - 1] = hit[ends - 1]
        end = np.flatnonzero(last) + 1
        owner = np.searchsorted(ends, begin, "right")
        open_ = ~np.array([r[3] for r in rows], bool)[owner]
        origin = np.array([r[2] for r in rows], np.int64) - np.concatenate([[0], ends[:-1]])
        ids = np.array([r[1] for r in rows], np.int64)
        owner, begin, end = owner[open_], begin[open_], end[open_]
        return pa.RecordBatch.from_arrays([pa.array(ids[owner]), pa.array(begin + origin[owner]), pa.array(end - begin)], names=["doc_id", "start", "n_bytes"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list = []
        held = 0
        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("name", "doc_id", "start", "whole", "bytes"))):
                if rows and held > KERNEL_BYTES and row[0] != rows[-1][0]:
                    yield solve(rows)
                    rows, held = [], 0
                rows.append(row)
                held += len(row[4])
        if rows:
            yield solve(rows)

    return run


def repeated_spans(scratch: Scratch, docs: DataFrame, length: int = 200) -> DataFrame:
    """(doc_id, start, n_bytes): stretches of bytes that lie in some repeated window; they may overlap."""
    texts = docs.select("doc_id", "text").filter("doc_id is not null")
    names = texts.mapInArrow(namer(length), NAME_SCHEMA).groupBy("name").agg(F.count("*").alias("n"), F.max("multi").alias("any")).filter("n > 1 or any > 0")
    names = scratch.put(names)
    total = max(1, int(names.agg(F.sum("n")).first()[0] or 0))
    found = scratch.put(lookup(texts.mapInArrow(segmenter(length), SEGMENT_SCHEMA), names.drop("any"), "name", "n", total).drop("n"))
    scratch.drop(names)
    spans, functions = [], 0
    while True:
        digest = F.struct("d1", "d2")
        least = F.min(F.struct("doc_id", "start", "n_bytes", "name", "multi")).alias("least")
        kinds = scratch.put(found.groupBy("d1", "d2").agg(F.count("*").alias("n"), F.max("whole").alias("whole"), least))
        # segments that occur twice or more are repeats from end to end
        twice = kinds.filter("n > 1").select(digest.alias("digest"), "n")
        spans.append(scratch.put(lookup(found.filter("not whole").select("doc_id", "start", "n_bytes", digest.alias("digest")), twice, "digest", "n", total).select("doc_id", "start", "n_bytes")))
        scratch.drop(found)
        # different segments of one name
        kinds = kinds.select("least.*", (F.col("whole") | (F.col("n") > 1)).alias("whole"))
        variety = scratch.put(kinds.groupBy("name").agg(F.count("*").alias("n_kinds"), F.max("multi").alias("any")).filter("n_kinds > 1 or any > 0").drop("any"))
        wanted = lookup(kinds, variety, "name", "n_kinds", total).filter("n_kinds > 1 or multi > 0 and not whole")
        hot = (F.col("n_kinds") > HOT_SEGMENTS) & F.lit(functions < MOST_NAMES)
        per_doc = scratch.put(wanted.groupBy("doc_id", hot.alias("hot")).agg(F.collect_list(F.struct("name", "start", "n_bytes", "multi", "whole")).alias("want")))
        scratch.drop(variety)
        held = per_doc.filter("not hot").drop("hot")
        cut = sieved(texts, held, "doc_id").join(held, "doc_id").mapInArrow(cutter, "name long, doc_id long, start long, whole boolean, bytes binary")
        spans.append(scratch.put(cut.repartition("name").sortWithinPartitions("name").mapInArrow(scanner(length), "doc_id long, start long, n_bytes long")))
        held = per_doc.filter("hot").drop("hot")
        if not held.limit(1).count():
            break
        functions = max(1, 2 * functions)
        found = scratch.put(sieved(texts, held, "doc_id").join(held, "doc_id").mapInArrow(resegmenter(length, functions), SEGMENT_SCHEMA))
        total = max(1, found.count())
    return reduce(DataFrame.unionByName, spans)


def remover(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in tk.slices(batches):
        data, offsets = tk.layout(batch.column("text"))
        bounds, span = list_column(batch, "spans")
        owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
        change = np.zeros(len(data) + 1, np.int64)
        if len(owner):
            start, stop = (np.minimum(offsets[owner] + x, offsets[owner + 1]) for x in (span["start"], span["start"] + span["n_bytes"]))
            np.add.at(change, start, 1)
            np.add.at(change, stop, -1)
        gone = np.cumsum(change[:-1]) > 0
        edge = np.zeros(len(data) + 1, bool)
        edge[offsets] = True
        begins = gone & (~np.concatenate([[False], gone[:-1]]) | edge[:-1]) if len(data) else gone
        kept, removed, runs = [], [], []
        for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()):
            lost = gone[a:b]
            kept.append(data[a:b][~lost].tobytes())
            removed.append(int(lost.sum()))
            runs.append(int(begins[a:b].sum()))
        where = [list(zip(np.flatnonzero(begins[a:b]).tolist(), (np.flatnonzero(gone[a:b] & ~np.concatenate([gone[a + 1 : b], [False]])) + 1).tolist())) if b > a else [] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id").cast(pa.int64()), pa.array(np.diff(offsets)), pa.array(removed, pa.int64()), pa.array(runs, pa.int64())]
            + [pa.array([hashlib.sha256(k).hexdigest() for k in kept]), pa.array([[{"start": s, "stop": e} for s, e in w] for w in where], pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))]
            + [pa.array(kept, pa.binary())],
            names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept"],
        )


REMOVED_SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start: long, stop: long>>, kept binary"


def cut_out(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """One row per document: sizes, the removed runs (byte offsets in the original), the remaining bytes and their digest.
    Texts without spans aren't shuffled, as far as the sieve can tell them."""
    texts = docs.select("doc_id", "text")
    per_doc = spans.groupBy("doc_id").agg(F.collect_list(F.struct("start", "n_bytes")).alias("spans"))
    cut = sieved(texts, spans, "doc_id").join(per_doc, "doc_id", "left")
    rest = sieved(texts, spans, "doc_id", "left_anti").withColumn("spans", F.lit(None).cast("array<struct<start: long, n_bytes: long>>"))
    return cut.unionByName(rest).mapInArrow(remover, REMOVED_SCHEMA)


def remove_repeats(docs: DataFrame, length: int = 200) -> DataFrame:
    """``cut_out`` of all that ``repeated_spans`` finds."""
    return cut_out(docs, repeated_spans(Scratch(docs.sparkSession, "repeats"), docs, length))
