"""Python data source for record pieces: spark.read.format('segment_store') with part pruning.

Options: path, a folder written by write_store that the reader's machines
share. Equality filters on part_id are pushed into the source (needs
spark.sql.python.filterPushdown.enabled) and leave one partition per part kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition

SCHEMA = "part_id int, slot int, seg_no int, vals array<bigint>"


def write_store(segments: DataFrame, path: str) -> None:
    """One folder per part, sorted by slot and piece."""
    cols = segments.select("part_id", "slot", "seg_no", "vals")
    cols.repartition("part_id").sortWithinPartitions("part_id", "slot", "seg_no").write.mode("overwrite").partitionBy("part_id").parquet(path)


class SegmentStore(DataSource):
    @classmethod
    def name(cls) -> str:
        return "segment_store"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> SegmentReader:
        return SegmentReader(self.options["path"])


class SegmentReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.parts = path.removeprefix("file://"), None

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("part_id",):
                self.parts = {f.value} if self.parts is None else self.parts & {f.value}
            elif isinstance(f, In) and f.attribute == ("part_id",):
                self.parts = set(f.value) if self.parts is None else self.parts & set(f.value)
            else:
                yield f

    def partitions(self):
        from pyarrow import fs

        found = fs.LocalFileSystem().get_file_info(fs.FileSelector(self.path))
        ids = sorted(int(x.base_name.split("=")[1]) for x in found if x.base_name.startswith("part_id="))
        return [InputPartition(i) for i in ids if self.parts is None or i in self.parts]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.parquet as pq

        t = pq.read_table(f"{self.path}/part_id={partition.value}", partitioning=None)
        for b in t.select(["slot", "seg_no", "vals"]).to_batches():
            part = pa.array([partition.value] * b.num_rows, pa.int32())
            yield pa.RecordBatch.from_arrays([part, b.column(0), b.column(1), b.column(2).cast(pa.list_(pa.int64()))], names=["part_id", "slot", "seg_no", "vals"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SegmentStore)
