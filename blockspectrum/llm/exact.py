"""Exact de-duplication of texts by counting quotient filters.

A fingerprint (64-bit hash of the text) is split into a segment, a quotient and a remainder. Every task builds a filter
of what it reads: for each quotient the length of its run, the sorted remainders of all runs, and counters for those
seen more than once. Filters of a segment merge without loss by merging their sorted remainders, so the merged counts
are exact; a group of copies is one remainder with a counter from the first task on. Only fingerprints counted more
than once go on to verification, where texts are compared byte by byte as grouping keys.

Of equal texts the row with the largest doc_id stays; null ids are smallest, and of rows that also agree in doc_id one
stays. A null text counts as empty. Very long texts are compared whole. Empty tables give empty results. Only doc_id and
text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checked_broadcast, materialize, partitions_for, text_of

#: Fingerprints that a task gathers before it hands its filter on.
GATHERED = 1 << 20


class QuotientFilter:
    """Counting quotient filter over one segment; key_bits of each fingerprint follow the segment's bits."""

    def __init__(self, key_bits: int, keys: np.ndarray, counts: np.ndarray):
        """keys: sorted and distinct."""
        self.key_bits, self.keys, self.counts = key_bits, keys, counts

    @property
    def quotient_bits(self) -> int:
        return min(self.key_bits - 8, max(1, int(len(self.keys)).bit_length()))

    def to_bytes(self) -> bytes:
        q = self.quotient_bits
        rest = self.key_bits - q
        quotient = (self.keys >> np.uint64(rest)).astype(np.int64)
        runs = np.bincount(quotient, minlength=1 << q).astype(np.uint16)
        width = -(-rest // 8)
        remainder = (self.keys & np.uint64((1 << rest) - 1)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]
        many = np.flatnonzero(self.counts > 1)
        head = np.array([self.key_bits, q, len(self.keys), len(many)], "<i8")
        return b"".join(x.tobytes() for x in (head, runs, np.ascontiguousarray(remainder), many.astype("<i8"), self.counts[many].astype("<i8")))

    @classmethod
    def from_bytes(cls, raw: bytes) -> QuotientFilter:
        key_bits, q, n, m = np.frombuffer(raw, "<i8", 4).tolist()
        rest, at = key_bits - q, 32
        width = -(-rest // 8)
        runs = np.frombuffer(raw, np.uint16, 1 << q, at)
        at += 2 << q
        wide = np.zeros((n, 8), np.uint8)
        wide[:, :width] = np.frombuffer(raw, np.uint8, n * width, at).reshape(n, width)
        at += n * width
        keys = (np.repeat(np.arange(1 << q, dtype=np.uint64), runs) << np.uint64(rest)) | wide.reshape(-1).view("<u8")
        counts = np.ones(n, np.int64)
        counts[np.frombuffer(raw, "<i8", m, at)] = np.frombuffer(raw, "<i8", m, at + 8 * m)
        return cls(key_bits, keys, counts)

    @classmethod
    def of(cls, key_bits: int, keys: np.ndarray) -> QuotientFilter:
        return cls(key_bits, *np.unique(keys, return_counts=True))

    @classmethod
    def merged(cls, filters: list[QuotientFilter]) -> QuotientFilter:
        keys, inverse = np.unique(np.concatenate([f.keys for f in filters]), return_inverse=True)
        counts = np.zeros(len(keys), np.int64)
        np.add.at(counts, inverse, np.concatenate([f.counts for f in filters]))
        return cls(filters[0].key_bits, keys, counts)


def _build(segment_bits: int):
    key_bits = 64 - segment_bits

    def flush(parts: list[np.ndarray]) -> pa.RecordBatch:
        fps = np.sort(np.concatenate(parts))
        segment = (fps >> np.uint64(key_bits)).astype(np.int64) if segment_bits else np.zeros(len(fps), np.int64)
        ids, first = np.unique(segment, return_index=True)
        keys = fps & np.uint64((1 << key_bits) - 1) if segment_bits else fps
        filters = [QuotientFilter.of(key_bits, keys[a:b]).to_bytes() for a, b in zip(first, np.append(first[1:], len(fps)))]
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(filters, pa.binary())], ["segment", "filter"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, n = [], 0
        for batch in batches:
            parts.append(batch.column(0).to_numpy().view(np.uint64))
            n += len(parts[-1])
            if n >= GATHERED:
                yield flush(parts)
                parts, n = [], 0
        if n:
            yield flush(parts)

    return run


def _merge(segment_bits: int):
    key_bits = 64 - segment_bits

    def run(table: pa.Table) -> pa.Table:
        f = QuotientFilter.merged([QuotientFilter.from_bytes(x) for x in table.column("filter").to_pylist()])
        many = f.counts > 1
        segment = np.uint64(table.column("segment")[0].as_py())
        keys = f.keys[many] | (segment << np.uint64(key_bits)) if segment_bits else f.keys[many]
        return pa.table({"fingerprint": pa.array(keys.view(np.int64)), "seen": pa.array(f.counts[many])})

    return run


def repeated_fingerprints(prints: DataFrame, segment_bits: int | None = None) -> DataFrame:
    """prints: one long column. (fingerprint, seen) for all that occur more than once."""
    if segment_bits is None:
        segment_bits = (partitions_for(prints, 4 << 20, most=1 << 16) - 1).bit_length()
    filters = prints.mapInArrow(_build(segment_bits), "segment int, filter binary")
    return filters.groupBy("segment").applyInArrow(_merge(segment_bits), "fingerprint long, seen long")


def find_copies(docs: DataFrame) -> DataFrame:
    """One row for each row of docs: doc_id, keep_id, group_size, kept and text_sha256."""
    text = text_of()
    rows = docs.select("doc_id", F.xxhash64(text).alias("fp"), F.sha2(text, 256).alias("text_sha256"))
    rows = materialize(rows.withColumn("row", F.monotonically_increasing_id()))
    again = materialize(repeated_fingerprints(rows.select("fp"))).select("fingerprint")
    near = checked_broadcast(again, 500_000)
    # verification: equal bytes are equal grouping keys; a digest stands for one text from here on
    texts = docs.select(F.xxhash64(text).alias("fp"), text.alias("text")).join(near, F.col("fp") == F.col("fingerprint"), "left_semi")
    proven = texts.groupBy("fp", "text").agg(F.count("*").alias("n")).select("fp", F.sha2("text", 256).alias("sha"), "n")
    proven = proven.groupBy("fp", "sha").agg(F.sum("n").alias("group_size"), F.count("*").alias("texts"))
    proven = proven.filter((F.col("group_size") > 1) & (F.when(F.col("texts") == 1, True).otherwise(F.raise_error(F.lit("two texts share a SHA-256 digest")).cast("boolean"))))
    held = rows.join(near, F.col("fp") == F.col("fingerprint"), "left_semi")
    keep = held.groupBy("fp", "text_sha256").agg(F.max(F.struct("doc_id", "row")).alias("keep"))
    classes = keep.join(proven, (keep.fp == proven.fp) & (keep.text_sha256 == proven.sha)).select(keep.fp.alias("c_fp"), F.col("sha").alias("c_sha"), "keep", "group_size")
    x = rows.join(classes, (F.col("fp") == F.col("c_fp")) & (F.col("text_sha256") == F.col("c_sha")), "left")
    alone = F.col("keep").isNull()
    return x.select(
        "doc_id", F.when(alone, F.col("doc_id")).otherwise(F.col("keep.doc_id")).alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (F.col("row") == F.col("keep.row"))).alias("kept"), "text_sha256",
    )
