"""An index folder as a Spark data source: ``format("bitindex")``.

Reads the Parquet files of a bit-array index in any file system that the
folder's URI names (file, hdfs, s3, gs); equality filters on attr and code
prune whole files by their statistics before any block is read.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class BitIndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.want = path if "://" in path else "file://" + path.removeprefix("file:"), {}

    def _folder(self) -> tuple[pafs.FileSystem, str]:
        return pafs.FileSystem.from_uri(self.path)

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute in (("attr",), ("code",)):
                self.want[f.attribute[0]] = f.value
            yield f  # Spark checks each row again

    def partitions(self):
        fs, folder = self._folder()
        files = sorted(f.path for f in fs.get_file_info(pafs.FileSelector(folder)) if f.path.endswith(".parquet"))
        return [_File(f) for f in files if self._may_hold(fs, f)]

    def _may_hold(self, fs: pafs.FileSystem, path: str) -> bool:
        meta = pq.ParquetFile(path, filesystem=fs).metadata
        for g in range(meta.num_row_groups):
            cols = {meta.row_group(g).column(c).path_in_schema: meta.row_group(g).column(c).statistics for c in range(meta.num_columns)}
            if all((s := cols.get(k)) is None or not s.has_min_max or s.min <= v <= s.max for k, v in self.want.items()):
                return True
        return False

    def read(self, partition: _File) -> Iterator[pa.RecordBatch]:
        yield from pq.read_table(partition.path, filesystem=self._folder()[0], columns=["attr", "code", "bucket", "bits"], filters=[(k, "==", v) for k, v in self.want.items()] or None).to_batches()


class BitIndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "bitindex"

    def schema(self) -> str:
        return "attr string, code int, bucket long, bits binary"

    def reader(self, schema) -> BitIndexReader:
        return BitIndexReader(self.options["path"])
