"""Quality rules: word and line statistics, then compression bands.

Every whole text is compressed with zstandard, once as a whole and once in fixed chunks of which the last ends with the
text, so that every byte is judged twice (texts shorter than a chunk once).  The ratio raw/compressed of a
repetitive text is far above that of prose of the same length, that of noise far below; because a short text always
compresses badly, each length band has limits of its own: about 0.7 and 1.4 times the ratio of ordinary prose.  Null and empty texts have no words and fail the base rules;
repeated rows are judged alike; columns other than ``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame

from . import textkernel as tk

#: Fixed values: (bytes below, least ratio, greatest ratio) of whole texts.
WHOLE_BANDS = ((96, 0.65, 1.7), (128, 0.72, 1.9), (256, 0.90, 2.2), (512, 1.10, 2.5), (1024, 1.25, 2.7), (2048, 1.40, 3.0), (8192, 1.50, 3.4), (65536, 1.60, 4.2), (1 << 62, 1.70, 5.0))
#: Least and greatest ratio of one chunk, and the share of chunks that may fall outside.
CHUNK_BYTES, CHUNK_LEAST, CHUNK_MOST, CHUNK_SHARE = 1024, 1.25, 3.0, 0.25
LEVEL = 3
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True

SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, "
    "kept boolean, n_bytes long, whole_ratio double, bad_chunks long, n_chunks long, verdict string"
)


def repeated_words(words: tk.Words, width: int = 5) -> np.ndarray:
    """Per document, its words inside windows of ``width`` words that occur twice or more in that document."""
    n = len(words.start)
    covered = np.zeros(n, bool)
    if n >= width:
        own = words.doc[: n - width + 1]
        whole = own == words.doc[width - 1 :]
        at = np.flatnonzero(whole)
        keys = tk.mix(tk.grams(words.hashes(), width)[at] + own[at].astype(np.uint64) * tk.MULT)
        order = np.argsort(keys)
        ranked = keys[order]
        same = ranked[1:] == ranked[:-1]
        twice = np.zeros(len(at), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        starts = at[twice]
        for i in range(width):
            covered[starts + i] = True
    return tk.per_document(covered, words.first)


def bands(raw: bytes, press: zstandard.ZstdCompressor) -> tuple[float, int, int, str]:
    """(whole ratio, chunks outside their limits, chunks, verdict)."""
    if not raw:
        return 0.0, 0, 0, "empty"
    ratio = len(raw) / len(press.compress(raw))
    least, most = next((lo, hi) for below, lo, hi in WHOLE_BANDS if len(raw) < below)
    bad = n = 0
    if len(raw) >= CHUNK_BYTES:
        last = len(raw) - CHUNK_BYTES
        for at in (*range(0, last, CHUNK_BYTES), last):
            n += 1
            part = CHUNK_BYTES / len(press.compress(raw[at : at + CHUNK_BYTES]))
            bad += not CHUNK_LEAST <= part <= CHUNK_MOST
    verdict = "repetitive" if ratio > most else "incompressible" if ratio < least else "uneven" if bad > CHUNK_SHARE * n else "pass"
    return ratio, bad, n, verdict


def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    press = zstandard.ZstdCompressor(level=LEVEL)
    for batch in tk.slices(batches):
        data, offsets = tk.layout(batch.column("text"))
        words = tk.Words(data, offsets)
        n_words = np.diff(words.first)
        chars = tk.per_document(words.solid & ((data & 0xC0) != 0x80), offsets)
        symbols = tk.per_document(_SYMBOL[data], offsets)
        repeat = repeated_words(words)
        lines, ratios = np.zeros(len(n_words), np.int64), []
        raw = data.tobytes()
        for i, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist())):
            own = raw[a:b]
            with_word = [x for x in own.split(b"\n") if x.strip()]
            lines[i] = len(with_word) - len(set(with_word))
            ratios.append(bands(own, press))
        failed = (n_words < 10) | (100 * repeat > 20 * n_words)
        verdict = [x[3] for x in ratios]
        kept = ~failed & np.array([x == "pass" for x in verdict])
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id").cast(pa.int64()), *map(pa.array, (n_words.astype(np.int64), chars, symbols, lines, repeat, failed, kept, np.diff(offsets)))]
            + [pa.array([x[0] for x in ratios], pa.float64()), pa.array([x[1] for x in ratios], pa.int64()), pa.array([x[2] for x in ratios], pa.int64()), pa.array(verdict, pa.string())],
            names=[x.split()[0] for x in SCHEMA.split(", ")],
        )


def quality(docs: DataFrame) -> DataFrame:
    """One row per row of ``docs``: the base statistics, the ratios and the verdict."""
    return docs.select("doc_id", "text").mapInArrow(measure, SCHEMA)


def passing(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose verdict is to keep them, all columns unchanged, in one pass without a join."""

    def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in tk.slices(batches):
            kept = pa.concat_arrays([b.column("kept") for b in measure(iter([batch]))])
            yield batch.filter(kept)

    return docs.mapInArrow(sift, docs.schema)
