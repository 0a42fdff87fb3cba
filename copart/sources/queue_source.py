"""A Python data source of queue tuples: those of queue files, or made ones for load tests without input files."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Part(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class QueueSource(DataSource):
    """spark.read.format("copart_queue").load(folder of queue files), or with options rows and regions instead of a
    folder: (region, seq, op, payload)."""

    @classmethod
    def name(cls) -> str:
        return "copart_queue"

    def schema(self) -> str:
        return "region int, seq long, op string, payload long"

    def reader(self, schema) -> DataSourceReader:
        if "path" in self.options:
            return QueueFiles(self.options["path"])
        return QueueReader(int(self.options.get("rows", 1000)), int(self.options.get("regions", 8)), int(self.options.get("parts", 4)), self.options.get("op", "test"))


class QueueReader(DataSourceReader):
    def __init__(self, rows: int, regions: int, parts: int, op: str):
        self.rows, self.regions, self.parts, self.op = rows, regions, parts, op

    def partitions(self) -> list[InputPartition]:
        step = -(-self.rows // self.parts)
        return [Part(a, min(a + step, self.rows)) for a in range(0, self.rows, step)]

    def read(self, partition: Part) -> Iterator[tuple]:
        for seq in range(partition.low, partition.high):
            yield (seq * 2654435761 % (1 << 32) * self.regions >> 32, seq, self.op, seq * seq % 1009)


class QueueFiles(DataSourceReader):
    """A task for each Parquet file of a folder that driver and executors share."""

    def __init__(self, path: str):
        self.path = path

    def _open(self) -> tuple[pafs.FileSystem, str]:
        return pafs.FileSystem.from_uri(self.path) if ":" in self.path else (pafs.LocalFileSystem(), self.path)

    def partitions(self) -> list[InputPartition]:
        fs, top = self._open()
        return [File(f.path) for f in fs.get_file_info(pafs.FileSelector(top)) if f.base_name.endswith(".parquet")]

    def read(self, partition: File) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("region", pa.int32()), ("seq", pa.int64()), ("op", pa.string()), ("payload", pa.int64())])
        with self._open()[0].open_input_file(partition.path) as file:
            for batch in pq.ParquetFile(file).iter_batches(8192, columns=schema.names):
                yield pa.RecordBatch.from_arrays([batch.column(f.name).cast(f.type) for f in schema], schema=schema)
