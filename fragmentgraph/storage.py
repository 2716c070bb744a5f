"""Lineage cuts in the folder that driver and executors share.

``spark.checkpoint.dir`` names that folder on a cluster.  Only where it is
unset (tests, a laptop) is a temporary folder of our own used.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession


def file_system(uri: str) -> tuple[pyarrow.fs.FileSystem, str]:
    """How Python workers reach a path of the shared folder."""
    if "://" in uri or uri.startswith("file:"):
        return pyarrow.fs.FileSystem.from_uri(uri if "://" in uri else uri.replace("file:", "file://", 1))
    return pyarrow.fs.LocalFileSystem(), uri


def shared_dir(spark: SparkSession) -> str:
    """The shared folder's URI, without a trailing slash."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = getattr(spark, "_fragmentgraph_dir", None)
        if root is None:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            root = "file://" + tempfile.mkdtemp(prefix="fragmentgraph-")
            spark._fragmentgraph_dir = root
    return root.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that nothing else uses."""
    return f"{shared_dir(spark)}/fragmentgraph/{name}-{uuid.uuid4().hex}"


_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_end(spark: SparkSession) -> Iterator[None]:
    """Writes in here delete their shuffle files when they end; Spark keeps them until the driver collects garbage, round upon round."""
    before = spark.conf.get(_CLEANUP)
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, before)


def stash(df: DataFrame, name: str = "stage", codec: str = "lz4") -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of the files.

    The result has no lineage before the files, survives lost executors, and
    is columnar, so later reads take only the columns they use.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    with shuffles_end(spark):
        df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stash_path = path
    return out


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder that no later plan reads."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def discard(*frames: DataFrame) -> None:
    """Delete stashed files that no later plan reads."""
    for df in frames:
        path = getattr(df, "_stash_path", None)
        if path:
            remove(df.sparkSession, path)


@contextmanager
def appearing(uri: str) -> Iterator[pyarrow.NativeFile]:
    """A file to write that appears by a rename when it is complete; the first attempt's stays."""
    fs, path = file_system(uri)
    folder, _, name = path.rpartition("/")
    fs.create_dir(folder, recursive=True)
    draft = f"{folder}/draft-{uuid.uuid4().hex}"
    with fs.open_output_stream(draft) as out:
        yield out
    if fs.get_file_info(f"{folder}/{name}").type == pyarrow.fs.FileType.NotFound:
        fs.move(draft, f"{folder}/{name}")
    else:
        fs.delete_file(draft)
