"""Sorted access: bands of a ranked input in score order, from a plain table or from a banded layout on disk.

The layout is range-partitioned by descending score: ``band=0`` holds the highest scores, bands grow geometrically, and
a manifest names each band's row count and score range.  A reader that wants the first bands opens only their folders.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructField, StructType

from ..model import RankedInput, named


class PlainBands:
    """Bands fetched from the input's own table: each is a top-k scan below the last row, with the score bound pushed
    down to the file scan as a literal."""

    def __init__(self, source: RankedInput):
        self.source = source
        self.last: Any = None
        self.done = False

    def take(self, n: int) -> list[dict]:
        s, df = self.source, self.source.frame
        if self.last is not None:
            later = F.lit(False)
            for i in reversed(range(len(s.ids))):
                same = F.lit(True)
                for c in s.ids[:i]:
                    same = same & (F.col(c) == F.lit(self.last[c]))
                later = later | (same & (F.col(s.ids[i]) > F.lit(self.last[s.ids[i]])))
            df = df.filter((F.col(s.score) <= F.lit(self.last[s.score])) & ((F.col(s.score) < F.lit(self.last[s.score])) | later))
        rows = [r.asDict() for r in df.orderBy(*s.order()).limit(n).collect()]  # a band of n rows
        self.done = len(rows) < n
        if rows:
            self.last = rows[-1]
        return rows


class Cursor:
    """Pull cursor over bands, shared by all states of a search; a row is charged once, when it is first read."""

    def __init__(self, bands: Any, name: str, score: str, ids: list[str], first: int = 64, growth: int = 4):
        self.bands, self.name, self.score, self.ids = bands, name, score, ids
        self.size, self.growth = first, growth
        self.rows: list[dict] = []
        self.read = 0
        self.jobs = 0

    def _fill(self, position: int) -> None:
        while position >= len(self.rows) and not self.bands.done:
            self.rows += self.bands.take(self.size)
            self.size *= self.growth
            self.jobs += 1

    def row(self, position: int) -> tuple[float, tuple, dict] | None:
        self._fill(position)
        if position >= len(self.rows):
            return None
        self.read = max(self.read, position + 1)
        r = self.rows[position]
        return r[self.score], tuple(r[c] for c in self.ids), r

    def known(self, position: int) -> float | None:
        """The score at a position that was read already."""
        return self.rows[position][self.score] if position < self.read else None

    def values(self, position: int) -> dict:
        return self.rows[position]

    def last_read(self) -> float | None:
        return self.rows[self.read - 1][self.score] if self.read else None


def write_bands(source: RankedInput, path: str, first: int = 1024, growth: int = 4) -> DataFrame:
    """Writes the layout and its manifest (band, rows, low, high); returns the manifest.

    Band edges are score quantiles from one pass; rows with equal scores stay in one band, so bands are contiguous."""
    spark = source.frame.sparkSession
    n = source.frame.count()
    shares, size, before = [], first, first
    while before < n:
        shares.append(1 - before / n)
        size *= growth
        before += size
    edges = sorted(set(source.frame.agg(F.percentile_approx(source.score, F.array(*map(F.lit, shares)), 100_000)).first()[0] if shares else []), reverse=True)
    band = F.lit(len(edges))
    for i in reversed(range(len(edges))):
        band = F.when(F.col(source.score) >= F.lit(edges[i]), i).otherwise(band)
    laid = source.frame.withColumn("band", band.cast("int"))
    laid.repartitionByRange(max(1, min(200, n // 100_000 + 1)), F.col("band"), F.col(source.score).desc()).sortWithinPartitions("band", *source.order()).write.mode("overwrite").partitionBy("band").parquet(f"{path}/rows")
    manifest = spark.read.parquet(f"{path}/rows").groupBy("band").agg(F.count("*").alias("rows"), F.min(source.score).alias("low"), F.max(source.score).alias("high"))
    manifest.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")
    return spark.read.parquet(f"{path}/manifest")


class BandedTable:
    """Reads bands from a layout: partition pruning opens only the folders asked for."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        self.manifest = {r["band"]: r for r in spark.read.parquet(f"{path}/manifest").collect()}  # one row a band

    def read(self, from_band: int, to_band: int) -> DataFrame:
        """Rows of the bands from_band <= band < to_band."""
        return self.spark.read.parquet(f"{self.path}/rows").filter((F.col("band") >= from_band) & (F.col("band") < to_band))

    def bands_for(self, rows: int) -> int:
        """How many bands hold at least so many rows."""
        have = 0
        for band in sorted(self.manifest):
            have += self.manifest[band]["rows"]
            if have >= rows:
                return band + 1
        return len(self.manifest)


class LaidBands:
    """The banded layout as a source for ``Cursor``."""

    def __init__(self, source: RankedInput, table: BandedTable):
        self.source, self.table = source, table
        self.next, self.done = 0, not table.manifest

    def take(self, n: int) -> list[dict]:
        stop = self.next + 1
        while stop < len(self.table.manifest) and sum(self.table.manifest[b]["rows"] for b in range(self.next, stop)) < n:
            stop += 1
        rows = [r.asDict() for r in self.table.read(self.next, stop).drop("band").orderBy(*self.source.order()).collect()]
        self.next, self.done = stop, stop >= len(self.table.manifest)
        return rows


class _File(InputPartition):
    def __init__(self, band: int, path: str):
        self.band, self.path = band, path


class _BandReader(DataSourceReader):
    """Files of a layout ``path/band=0``, ``path/band=1`` ..., each read by the task that it is dealt to."""

    def __init__(self, options: dict):
        self.path, self.id, self.score = options["path"], options["id"], options["score"]

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        files, top = fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("file:") else (fs.LocalFileSystem(), self.path)
        found = [f.path for f in files.get_file_info(fs.FileSelector(top, recursive=True)) if f.path.endswith(".parquet")]
        return [_File(int(p.rsplit("/band=", 1)[1].split("/")[0]), p) for p in sorted(found)] or [_File(0, "")]

    def read(self, partition: _File) -> Iterator[Any]:
        import pyarrow as pa
        from pyarrow import fs
        from pyarrow import parquet as pq

        if not partition.path:
            return
        files = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path or self.path.startswith("file:") else fs.LocalFileSystem()
        with files.open_input_file(partition.path) as f:
            for batch in pq.ParquetFile(f).iter_batches(65_536, columns=[self.id, self.score]):
                band = pa.array([partition.band] * batch.num_rows, pa.int32())
                yield pa.RecordBatch.from_arrays([band, batch.column(self.id).cast(pa.int64()), batch.column(self.score).cast(pa.int64())], names=["band", "id", "score"])


class RankedBands(DataSource):
    """``spark.read.format('ranked_bands')``: rows (band, id, score) of a banded layout at ``path``, whose columns for the
    last two are named by the options ``id`` and ``score``; a file is a partition."""

    @classmethod
    def name(cls) -> str:
        return "ranked_bands"

    def schema(self) -> str:
        return "band int, id long, score long"

    def reader(self, schema: Any) -> DataSourceReader:
        return _BandReader(self.options)


class KeyIndex:
    """An access path by condition columns: a copy of an input bucketed (equality) or sorted (range) by ``column``.

    ``fetch`` returns the rows that meet wanted values or ranges, a batch of wishes in one job, with the wishes as
    literals so that file statistics and bucket pruning apply; a batch of more than ``AS_TABLE`` values travels as a table."""

    AS_TABLE = 512

    def __init__(self, source: RankedInput, column: str, table: DataFrame | None = None):
        self.source, self.column = source, named(source.name, column)
        self.frame = source.frame if table is None else table
        self.stats: tuple[int, int] | None = None
        self.cache: dict[Any, list[dict]] = {}

    @classmethod
    def build(cls, source: RankedInput, column: str, path: str, buckets: int = 32) -> KeyIndex:
        key = named(source.name, column)
        source.frame.repartitionByRange(buckets, key).sortWithinPartitions(key).write.mode("overwrite").parquet(path)
        return cls(source, column, source.frame.sparkSession.read.parquet(path))

    def expected(self, wish: Any) -> float:
        """Rows that a fetch is expected to return: rows over distinct keys for an equality, a histogram share for a range."""
        if self.stats is None:
            n, d = self.frame.agg(F.count("*"), F.approx_count_distinct(self.column)).first()
            self.stats = (n, max(1, d))
        n, d = self.stats
        if not isinstance(wish, tuple):
            return n / d
        if not hasattr(self, "edges"):
            try:
                self.edges = self.frame.agg(F.percentile_approx(F.unix_micros(F.col(self.column).cast("timestamp")) if "timestamp" in dict(self.frame.dtypes)[self.column] else F.col(self.column), F.array(*[F.lit(i / 100) for i in range(101)]), 10_000)).first()[0]
            except Exception:
                raise ValueError(f"no histogram for {self.column}") from None
        from datetime import datetime, timezone

        low, high = (x.replace(tzinfo=timezone.utc).timestamp() * 1e6 if isinstance(x, datetime) else x for x in wish)
        inside = bisect_right(self.edges, high) - bisect_left(self.edges, low)
        return n * max(1, inside) / 101

    def prefetch(self, wishes: set[Any]) -> None:
        """One job for a batch of wishes that are likely to come; rows count only when a state uses them."""
        missing = [w for w in wishes if w not in self.cache]
        if not missing:
            return
        rows = sorted(self._rows(missing), key=lambda r: r[self.column])
        keys = [r[self.column] for r in rows]
        for w in missing:
            low, high = w if isinstance(w, tuple) else (w, w)
            self.cache[w] = rows[bisect_left(keys, low) : bisect_right(keys, high)]

    def fetch(self, wishes: list[Any]) -> list[dict]:
        if len(wishes) == 1 and wishes[0] in self.cache:
            return self.cache[wishes[0]]
        return self._rows(wishes)

    def _rows(self, wishes: list[Any]) -> list[dict]:
        met = F.lit(False)
        values = [w for w in wishes if not isinstance(w, tuple)]
        if len(values) > self.AS_TABLE and len(values) == len(wishes):
            kind = StructType([StructField(self.column, self.frame.schema[self.column].dataType)])
            wanted = self.frame.sparkSession.createDataFrame([(w,) for w in values if w is not None], kind).distinct()
            return [r.asDict() for r in self.frame.join(F.broadcast(wanted), self.column, "left_semi").collect()]
        if values:
            met = F.col(self.column).isin(values)
        for w in wishes:
            if isinstance(w, tuple):
                met = met | F.col(self.column).between(F.lit(w[0]), F.lit(w[1]))
        return [r.asDict() for r in self.frame.filter(met).collect()]
