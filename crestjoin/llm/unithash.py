"""Substring dedup by hashing lines and the sentences inside them.

A unit is a line, or a long sentence of a line (up to a stop, exclamation or question mark before a space), because a shared
passage may start in the middle of a line.  It is normalised (A-Z to lower case; ASCII punctuation and runs of white space
count as one break between words) and named by the 128-bit BLAKE2 digest of what is left.  Digests are grouped over the whole corpus; the earliest occurrence, by document number and then
position, stays, and every other one is removed by its byte offsets in the original text.

Units with fewer than ``least_words`` words are left alone, so that "Yes." and the like survive.  Null and empty texts
have no units; repeated rows with one doc_id count as one document; rows without a doc_id are left alone.  Extra columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import Scratch, lookup
from .repeats import cut_out

_BREAK = tk.SPACE.copy()
_BREAK[[c for c in range(33, 128) if not chr(c).isalnum()]] = True
_CLEAN = np.where(_BREAK, 32, tk._LOWER).astype(np.uint8)
UNIT_SCHEMA = "d1 long, d2 long, doc_id long, start long, n_bytes long"


def unit_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where lines and sentences begin in the buffer (documents begin both); the buffer's end comes last."""
    line = np.zeros(len(data) + 1, bool)
    line[offsets] = True
    line[1:] |= data == 10
    sentence = line.copy()
    mark = (data == 46) | (data == 33) | (data == 63)
    sentence[2:] |= mark[:-1] & (data[1:] == 32)
    return np.flatnonzero(line), np.flatnonzero(sentence)


def digests(batches: Iterator[pa.RecordBatch], least_words: int) -> Iterator[pa.RecordBatch]:
    for batch in tk.slices(batches):
        data, offsets = tk.layout(batch.column("text"))
        if not len(data):
            continue
        ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
        clean = _CLEAN[data]
        words = tk.Words(clean, offsets)
        lines, sentences = unit_bounds(data, offsets)
        spans = np.unique(np.concatenate([np.stack([lines[:-1], lines[1:]], 1), np.stack([sentences[:-1], sentences[1:]], 1)]), axis=0)
        a, b = np.searchsorted(words.start, spans[:, 0]), np.searchsorted(words.start, spans[:, 1])
        spans = spans[b - a >= least_words]
        raw = clean.tobytes()
        named = b"".join(hashlib.blake2b(b" ".join(raw[i:j].split()), digest_size=16).digest() for i, j in spans.tolist())
        d1, d2 = np.frombuffer(named, np.int64).reshape(-1, 2).T
        doc = np.searchsorted(offsets, spans[:, 0], "right") - 1
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x)) for x in (d1, d2, ids[doc], spans[:, 0] - offsets[doc], spans[:, 1] - spans[:, 0])], names=["d1", "d2", "doc_id", "start", "n_bytes"])


def repeated_units(scratch: Scratch, docs: DataFrame, least_words: int) -> DataFrame:
    """(doc_id, start, n_bytes) of every unit that isn't the earliest of its digest."""
    units = scratch.put(docs.select("doc_id", "text").filter("doc_id is not null").mapInArrow(lambda b: digests(b, least_words), UNIT_SCHEMA))
    total = units.count()
    units = units.withColumn("digest", F.struct("d1", "d2"))
    again = scratch.put(units.groupBy("d1", "d2").agg(F.count("*").alias("n"), F.min("doc_id").alias("first_doc")).filter("n > 1"))
    met = lookup(units, again.select(F.struct("d1", "d2").alias("digest"), "n", "first_doc"), "digest", "n", max(1, total))
    met = scratch.put(met.select("d1", "d2", "doc_id", "start", "n_bytes", "first_doc"))
    place = F.row_number().over(Window.partitionBy("doc_id", "d1", "d2").orderBy("start"))
    same = met.filter("doc_id = first_doc").withColumn("place", place).filter("place > 1")
    out = scratch.put(met.filter("doc_id <> first_doc").select("doc_id", "start", "n_bytes").unionByName(same.select("doc_id", "start", "n_bytes")))
    scratch.drop(units, again, met)
    return out


def remove_units(docs: DataFrame, least_words: int = 13) -> DataFrame:
    """One row per document: the removed runs (byte offsets in the original) and the remaining bytes."""
    scratch = Scratch(docs.sparkSession, "units")
    return cut_out(docs, repeated_units(scratch, docs, least_words))
