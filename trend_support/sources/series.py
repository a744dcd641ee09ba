"""A Python data source that reads a table's columns as a series, file by file and row group by row group."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Part(InputPartition):
    def __init__(self, file: str, group: int):
        self.file, self.group = file, group


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.path, self.t, self.y = options["path"], options["t"], options["y"]

    def _files(self):
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.path) if ":/" in self.path else (fs.LocalFileSystem(), self.path)
        if system.get_file_info(path).type != fs.FileType.Directory:
            return system, [path]
        found = system.get_file_info(fs.FileSelector(path))
        return system, sorted(f.path for f in found if f.is_file and not f.base_name.startswith(("_", ".")))

    def partitions(self):
        import pyarrow.parquet as pq

        system, files = self._files()
        return [_Part(f, g) for f in files for g in range(pq.read_metadata(f, filesystem=system).num_row_groups)]

    def read(self, part):
        import pyarrow as pa
        import pyarrow.parquet as pq

        system, _ = self._files()
        table = pq.ParquetFile(part.file, filesystem=system).read_row_group(part.group, columns=[self.t, self.y])
        for batch in table.to_batches(max_chunksize=10_000):
            yield pa.record_batch([batch[self.t].cast(pa.int64()), batch[self.y].cast(pa.float64())], names=["t", "y"])


class TableSeries(DataSource):
    """Options path (Parquet that Python can open), t and y (names of its columns); columns t and y."""

    @classmethod
    def name(cls):
        return "trend_series"

    def schema(self):
        return "t long, y double"

    def reader(self, schema):
        return _Reader(self.options)
