"""A Python data source that reads the edges of a saved fragmented graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class ShardPart(InputPartition):
    def __init__(self, files: list[str]):
        super().__init__(files)
        self.files = files


class StoreReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import pyarrow.fs

        fs, root = pyarrow.fs.FileSystem.from_uri(self.path) if "://" in self.path else (pyarrow.fs.LocalFileSystem(), self.path.removeprefix("file:"))
        infos = fs.get_file_info(pyarrow.fs.FileSelector(f"{root}/local"))
        return [ShardPart([x.path]) for x in infos if x.path.endswith(".parquet")]

    def read(self, partition: ShardPart):
        import pyarrow.parquet

        for f in partition.files:
            yield from pyarrow.parquet.ParquetFile(f).iter_batches(columns=["fid", "src", "dst"])


class FragmentSource(DataSource):
    """``spark.read.format("fragmentgraph").load(path)``: ``fid, src, dst`` of all local edges of a version of a store."""

    @classmethod
    def name(cls) -> str:
        return "fragmentgraph"

    def schema(self) -> str:
        return "fid int, src bigint, dst bigint"

    def reader(self, schema) -> StoreReader:
        return StoreReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(FragmentSource)


def read_store(spark: SparkSession, path: str) -> DataFrame:
    from ..fragments import version_of

    register(spark)
    return spark.read.format("fragmentgraph").load(f"{path}/{version_of(spark, path)['version']}")
