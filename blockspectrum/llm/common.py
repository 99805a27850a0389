"""What the text operators share: a place to cut lineage, sizing rules and vectorised views of text."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are maximal runs of anything but these seven ASCII separators.
WORD = r"[^\x20\x09-\x0D]+"
SEP = r"[\x20\x09-\x0D]"


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; one of our own only where none is set."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        at = spark.sparkContext.getCheckpointDir()
    if not at:
        own = tempfile.mkdtemp(prefix="blockspectrum-")
        atexit.register(shutil.rmtree, own, True)
        spark.sparkContext.setCheckpointDir(at := f"file://{own}")
    return at.rstrip("/")


def materialize(df: DataFrame) -> DataFrame:
    """Cuts lineage with a Parquet table in the shared folder. It outlives lost executors and goes when the session ends."""
    spark = df.sparkSession
    at = f"{shared_dir(spark)}/tables/{uuid.uuid4().hex}"
    df.write.parquet(at)
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    return spark.read.schema(df.schema).parquet(at)


def checked_broadcast(df: DataFrame, most_rows: int = 100_000) -> DataFrame:
    """df (a materialised table) with a broadcast hint if it has at most most_rows rows; as it is, for a shuffled join, beyond."""
    return F.broadcast(df) if df.count() <= most_rows else df


#: A key with at most so many rows is no burden for a task.
HOT_ROWS = 10_000


def spread_join(rows: DataFrame, per_key: DataFrame, key: str, count: str, total: int, least: int = HOT_ROWS) -> DataFrame:
    """Inner join of rows with per_key (one row for each key; count: how many of `rows` have it; total: their sum).

    Keys that more than a thousandth of all rows have, so fewer than a thousand keys at any size, are broadcast; the rest
    is joined by a shuffle, in which no key is large.
    """
    limit = max(least, total // 1000)
    if total <= limit:
        return rows.join(per_key.drop(count), key)
    hot = per_key.filter(F.col(count) > limit).drop(count)
    rest = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(per_key.filter(F.col(count) <= limit).drop(count), key)
    return rows.join(F.broadcast(hot), key).unionByName(rest)


def plan_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of the input's bytes, or a count where it has none: only sizes partitions, never decides about rows."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if known < 1 << 60:
        return known
    wide = [F.octet_length(c) for c, kind in df.dtypes if kind in ("string", "binary")]
    return int(df.agg(F.coalesce(F.sum(sum((F.coalesce(x, F.lit(0)) for x in wide), F.lit(8 * len(df.columns)).cast("long"))), F.lit(0))).first()[0])


def partitions_for(df: DataFrame, bytes_each: int, least: int = 8, most: int = 1 << 20) -> int:
    return max(least, min(most, -(-plan_bytes(df) // bytes_each)))


def named(column: str) -> Column:
    """The column of that very name, whatever signs are in it."""
    return F.col("`" + column.replace("`", "``") + "`")


def boxed(docs: DataFrame, *read: str) -> DataFrame:
    """The caller's columns in one struct, `own`, and those that an operator reads, so that no name of the operator's clashes."""
    return docs.select(F.struct(*[named(c) for c in docs.columns]).alias("own"), *[named(c) for c in read])


def unboxed(df: DataFrame, columns: list[str], made: dict[str, Column] | None = None, replaced: dict[str, Column] | None = None) -> DataFrame:
    """The caller's columns again, some with new values (replaced), and those that the operator adds (made), which take the place of the caller's of the same name."""
    made, replaced = made or {}, replaced or {}
    lower = {k.lower() for k in made}
    kept = [replaced.get(c, F.col("own").getField(c)).alias(c) for c in columns if c.lower() not in lower]
    return df.select(*kept, *[v.alias(k) for k, v in made.items()])


def text_of(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


# ---- vectorised text ---------------------------------------------------------------------------

_MULT = np.uint64(0x9E3779B97F4A7C15)
_BASE = 0xD6E8FEB86659FD93
_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    """Powers 0 to n - 1 of an odd base, modulo 2^64."""
    global _powers
    while len(_powers) < n:
        step = np.uint64(pow(_BASE, len(_powers), 1 << 64))
        _powers = np.concatenate([_powers, _powers * step])
    return _powers[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves about half of the output bits."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def chain(h: np.ndarray, nxt: np.ndarray) -> np.ndarray:
    """Hash of a sequence from the hash of its head and of its next element; the order matters."""
    return mix(h * _MULT + (nxt ^ (nxt >> np.uint64(29))))


def bytes_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All texts' UTF-8 bytes, one after another, and each text's start (one more at the end). Null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_binary()).fill_null(b"")
    _, offs, data = texts.buffers()
    off = np.frombuffer(offs, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[off[0] : off[-1]], off - off[0]


_IS_SEP = np.zeros(256, bool)
_IS_SEP[[0x20, 9, 10, 11, 12, 13]] = True


def span_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span; the spans are sorted, not empty and do not overlap."""
    if not len(start):
        return np.zeros(0, np.uint64)
    size = end - start
    total = int(size.sum())
    first = np.cumsum(size) - size
    at = np.arange(total, dtype=np.int64) - np.repeat(first, size)
    own = buf[np.repeat(start, size) + at] if total != len(buf) else buf
    val = (own.astype(np.uint64) + np.uint64(1)) * powers(int(size.max()))[at]
    return mix(np.add.reduceat(val, first) + size.astype(np.uint64) * _MULT)


def word_spans(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and the number of words before each text (one more at the end)."""
    inside = ~_IS_SEP[buf]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cut = off[:-1][(off[:-1] < len(buf)) & (off[:-1] > 0)]
    begins[cut] = inside[cut]
    start = np.flatnonzero(begins)
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    ends[cut - 1] = inside[cut - 1]
    return start, np.flatnonzero(ends) + 1, np.searchsorted(start, off)


def pieces(texts: pa.Array, most: int = 1 << 20):
    """Runs (from, to) of texts with about `most` bytes each; a longer text is a run of its own."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    import pyarrow.compute as pc

    size = np.asarray(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False), np.int64)
    i, n = 0, len(size)
    total = np.concatenate([[0], np.cumsum(size)])
    while i < n:
        j = max(i + 1, int(np.searchsorted(total, total[i] + most, "right")) - 1)
        yield i, j
        i = j
