"""Where packed blocks live: Parquet with one column for each shell of coefficients, and a data source that reads it.

A shell holds the coefficients whose larger index is k. A codec that keeps c needs shells 0 to c - 1, so one stored copy
serves every c: the reader takes fewer columns, and Parquet reads only those.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, GreaterThanOrEqual, InputPartition, LessThanOrEqual, WriterCommitMessage

from ..functions.basis import shell_index
from ..functions.spec import CodecSpec
from ..operators.codec import compress, gather

KEYS = ("sample_id", "channel", "by", "bx")


def with_shells(blocks: DataFrame, block: int = 8) -> DataFrame:
    full = compress(blocks.select(*KEYS, "cells"), CodecSpec(block=block, keep=block))
    return full.select(*KEYS, *[gather("kept", shell_index(k, block)).alias(f"shell{k - 1}") for k in range(1, block + 1)])


def write_shells(blocks: DataFrame, path: str, block: int = 8) -> None:
    """Sorted inside files by key, so that row groups cover key ranges."""
    with_shells(blocks, block).sortWithinPartitions(*KEYS).write.mode("overwrite").parquet(path)


def read_kept(spark: SparkSession, path: str, keep: int, block: int = 8) -> DataFrame:
    """Packed blocks with `kept` for that many coefficients an axis, row-major; reads shells below `keep` only."""
    x = spark.read.parquet(path)
    place = {}
    for k in range(1, keep + 1):
        for s, p in enumerate(shell_index(k, block)):
            place[p] = F.get(f"shell{k - 1}", F.lit(s))
    return x.select(*KEYS, F.array(*[place[i * block + j] for i in range(keep) for j in range(keep)]).alias("kept"))


def write_packed(packed: DataFrame, path: str, spec: CodecSpec, spec_id: str) -> None:
    packed.withColumn("spec_id", F.lit(spec_id)).withColumn("spec", F.lit(json.dumps(spec.__dict__, sort_keys=True))).write.mode("append").partitionBy("spec_id").parquet(path)


def stored_bytes(df: DataFrame) -> DataFrame:
    """Bytes of the files behind a file-based DataFrame."""
    return df.select(F.col("_metadata.file_path").alias("f"), F.col("_metadata.file_size").alias("n")).distinct().agg(F.sum("n").alias("bytes"), F.count("*").alias("files"))


class _Files(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict, keep: int, block: int):
        self.path, self.keep, self.block = options["path"].removeprefix("file://"), keep, block
        self.low, self.high = None, None

    def pushFilters(self, filters):  # noqa: N802
        for f in filters:
            if getattr(f, "attribute", None) == ("sample_id",) and isinstance(f, (GreaterThanOrEqual, LessThanOrEqual)):
                if isinstance(f, GreaterThanOrEqual):
                    self.low = f.value if self.low is None else max(self.low, f.value)
                else:
                    self.high = f.value if self.high is None else min(self.high, f.value)
            else:
                yield f

    def partitions(self):
        import pyarrow.fs as fs
        import pyarrow.parquet as pq

        where, path = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        out = []
        for info in where.get_file_info(fs.FileSelector(path)):
            if not info.path.endswith(".parquet"):
                continue
            meta = pq.ParquetFile(info.path, filesystem=where).metadata
            at = meta.schema.names.index("sample_id")
            stats = [s for s in (meta.row_group(g).column(at).statistics for g in range(meta.num_row_groups)) if s and s.has_min_max]
            if stats and ((self.low is not None and max(s.max for s in stats) < self.low) or (self.high is not None and min(s.min for s in stats) > self.high)):
                continue  # no row of this file can match
            out.append(_Files(info.path))
        return out or [_Files("")]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa
        import pyarrow.fs as fs
        import pyarrow.parquet as pq

        if not partition.path:
            return
        shells = [f"shell{k}" for k in range(self.keep)]
        filters = [c for c in ((("sample_id", ">=", self.low) if self.low is not None else None), (("sample_id", "<=", self.high) if self.high is not None else None)) if c]
        where = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        table = pq.read_table(partition.path, columns=[*KEYS, *shells], filters=filters or None, filesystem=where)
        full = np.zeros((len(table), self.block**2))
        for k, s in enumerate(shells):
            full[:, list(shell_index(k + 1, self.block))] = table.column(s).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(table), -1)
        kept = full.reshape(-1, self.block, self.block)[:, : self.keep, : self.keep].reshape(len(table), -1)
        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(table) + 1, dtype=np.int32) * self.keep**2), pa.array(kept.ravel()))
        yield from pa.table([*[table.column(k) for k in KEYS], lists], names=[*KEYS, "kept"]).to_batches(max_chunksize=8192)


class BlockSpectrumSource(DataSource):
    """spark.read.format("blockspectrum").option("path", p).option("keep", 4).load(); filters on sample_id skip files and rows."""

    @classmethod
    def name(cls) -> str:
        return "blockspectrum"

    def schema(self) -> str:
        return "sample_id long, channel int, by int, bx int, kept array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options, int(self.options.get("keep", 8)), int(self.options.get("block", 8)))

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return _Writer(self.options)


class _Written(WriterCommitMessage):
    def __init__(self, path: str):
        self.path = path


class _Writer(DataSourceWriter):
    """Writes packed blocks (keep = block) as shells, one file a task, some thousand rows at a time. A file gets its name when
    the whole job commits: until then, and for good if a task is run anew or the job fails, readers don't see it."""

    ROWS = 8192

    def __init__(self, options: dict):
        self.path, self.block = options["path"].removeprefix("file://"), int(options.get("block", 8))

    def write(self, rows) -> WriterCommitMessage:
        import itertools
        import os
        import uuid

        import pyarrow as pa
        import pyarrow.parquet as pq

        shells = [f"shell{k}" for k in range(self.block)]
        schema = pa.schema([("sample_id", pa.int64()), ("channel", pa.int32()), ("by", pa.int32()), ("bx", pa.int32()), *[(s, pa.list_(pa.float64())) for s in shells]])
        places = [shell_index(k + 1, self.block) for k in range(self.block)]
        rows, at, sink = iter(rows), f"{self.path}/part-{uuid.uuid4().hex}.writing", None
        os.makedirs(self.path, exist_ok=True)
        while some := list(itertools.islice(rows, self.ROWS)):
            columns = [[r[k] for r in some] for k in KEYS] + [[[r["kept"][p] for p in place] for r in some] for place in places]
            sink = sink or pq.ParquetWriter(at, schema)
            sink.write_table(pa.table([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema))
        if sink:
            sink.close()
        return _Written(at if sink else "")

    def commit(self, messages) -> None:
        import os

        for m in messages:
            if m and m.path:
                os.replace(m.path, m.path.removesuffix(".writing") + ".parquet")

    def abort(self, messages) -> None:
        import os

        for m in messages:
            if m and m.path and os.path.exists(m.path):
                os.remove(m.path)
