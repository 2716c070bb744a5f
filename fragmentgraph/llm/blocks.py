"""Values for blocks of consecutive file rows, read by the tasks that hold the rows.

A row of a file has a fixed place (file, row number), however the file is split
over tasks.  ``ROWS`` consecutive rows form a block.  What other jobs found out
about a block's rows is written to the shared folder by block, and a later scan
of the same rows reads its own block's values from there: the texts are scanned
again but never shuffled.  A lost task scans and reads again.

The shared folder must be one that ``pyarrow.fs`` reads.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.dataset
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, functions as F

from ..storage import file_system, new_path, shuffles_end, stash
from .memory import lean, small_batches
from .ranges import range_count

ROWS = 1 << 14


class Placed:
    """A table with its rows' places; a table that is not read from files is written first."""

    def __init__(self, docs: DataFrame):
        small_batches(docs.sparkSession)
        try:
            place = docs.metadataColumn("_metadata")
            docs.select(place["row_index"])
        except AnalysisException:
            docs = stash(docs, "placed")
            place = docs.metadataColumn("_metadata")
        self.docs, row = docs, place["row_index"]
        self.block = F.xxhash64(place["file_path"], F.shiftright(row, ROWS.bit_length() - 1))
        self.at = (row % ROWS).cast("int")

    def select(self, *columns: Column) -> DataFrame:
        """``block, at`` and the given columns."""
        return self.docs.select(self.block.alias("block"), self.at.alias("at"), *columns)


class BlockTable:
    """Rows by block, in files of a few blocks each."""

    def __init__(self, rows: DataFrame, like: DataFrame, name: str):
        self.path, self.files = new_path(rows.sparkSession, name), range_count(like)
        bucket = F.pmod("block", F.lit(self.files))
        dealt = rows.withColumn("bucket", bucket).repartition(self.files, "bucket").sortWithinPartitions("bucket", "block")
        # Small row groups, so that a block's rows are read without its neighbours'.
        with shuffles_end(rows.sparkSession):
            dealt.write.option("compression", "zstd").option("parquet.block.size", 4 << 20).partitionBy("bucket").parquet(self.path)
        self._stash_path, self.sparkSession = self.path, rows.sparkSession  # what ``discard`` asks for

    def reader(self) -> BlockReader:
        return BlockReader(self.path, self.files)


class BlockReader:
    """What a task needs to read a block's rows."""

    def __init__(self, path: str, files: int):
        self.path, self.files = path, files

    def __call__(self, block: int) -> pa.Table | None:
        fs, path = file_system(f"{self.path}/bucket={block % self.files}")
        if fs.get_file_info(path).type == pa.fs.FileType.NotFound:
            return None
        found = pa.dataset.dataset(path, filesystem=fs, format="parquet").to_table(filter=pa.dataset.field("block") == block, use_threads=False, batch_readahead=1, fragment_readahead=1)
        return found if len(found) else None


def by_block(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.RecordBatch]]:
    """Runs of rows of one block."""
    for b in batches:
        block = b.column("block").to_numpy()
        cut = [0, *(np.flatnonzero(block[1:] != block[:-1]) + 1).tolist(), len(b)]
        for lo, hi in zip(cut, cut[1:], strict=False):
            if hi > lo:
                yield int(block[lo]), b.slice(lo, hi - lo)


def marked(rows: DataFrame, place: Placed, name: str) -> BlockTable:
    """The ``at`` of the rows of ``rows(block, at)``, one list a block."""
    return BlockTable(rows.groupBy("block").agg(F.collect_set("at").alias("at")), place.docs, name)


def marks(reader: BlockReader, block: int) -> np.ndarray:
    """Which of a block's rows are marked."""
    found, out = reader(block), np.zeros(ROWS, bool)
    if found is not None:
        out[found.column("at").combine_chunks().flatten().to_numpy()] = True
    return out


def _without(reader: BlockReader):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, gone = None, None
        for block, b in by_block(batches):
            if block != last:
                last, gone = block, marks(reader, block)
            yield b.filter(pa.array(~gone[b.column("at").to_numpy()])).select(["row"])

    return run


def without(place: Placed, rows: DataFrame, name: str) -> DataFrame:
    """The table without the rows at ``rows(block, at)``."""
    table = place.select(F.struct(*[F.col(f"`{c}`") for c in place.docs.columns]).alias("row"))
    kind = table.select("row").schema
    return table.mapInArrow(lean(_without(marked(rows, place, name).reader())), kind).select("row.*")
