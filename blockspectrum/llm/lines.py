"""Repeated passages removed by overlapping windows of three lines.

Each run of three consecutive lines is hashed twice, 64 bits each, so that two of 10^12 different windows share both
with a chance below 10^-14. A window that occurs again, in any document or in the same one, is
repeated; its first occurrence (least doc_id, nulls last, then least text hash and position) stays, and every line that
some later occurrence covers goes. Overlapping windows thus merge into one removed passage.

Windows without a word are ignored. Documents of fewer than three lines have no window and stay as they are. A null
text counts as empty. Rows that agree in doc_id and text are one occurrence and are edited alike. Empty tables give
empty results; other columns pass through, and names that start with `l_` are the operator's own.
Only DataFrame functions: no Python runs on executors.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import boxed, materialize, text_of, unboxed


def _lines() -> Column:
    return F.split(text_of(), "\n")


def _hash() -> Column:
    return F.xxhash64(text_of())


def windows(docs: DataFrame, width: int = 3) -> DataFrame:
    """(l_id, l_text, l_pos, l_window, l_check): one row for each window; l_text is the text's hash, the last two are the window's."""
    # a line without words has null hashes; it counts in windows by its place only
    hashed = lambda s: F.when(s.rlike(r"[^\x20\x09-\x0D]"), F.struct(F.xxhash64(s).alias("a"), F.xxhash64(F.lit(1), s).alias("b")))
    x = docs.select(F.col("doc_id").alias("l_id"), _hash().alias("l_text"), F.transform(_lines(), hashed).alias("l_h")).filter(F.size("l_h") >= width)
    run = lambda h, i: [h, *[F.get("l_h", i + k) for k in range(1, width)]]
    made = F.transform(
        F.slice("l_h", 1, F.size("l_h") - (width - 1)),
        lambda h, i: F.when(
            F.coalesce(*run(h, i)).isNotNull(),
            F.struct(i.alias("l_pos"), F.xxhash64(*[F.coalesce(x["a"], F.lit(0).cast("long")) for x in run(h, i)]).alias("l_window"), F.xxhash64(*[F.coalesce(x["b"], F.lit(0).cast("long")) for x in run(h, i)]).alias("l_check")),
        ),
    )
    return x.select("l_id", "l_text", F.inline(F.filter(made, lambda w: w.isNotNull())))


def _order() -> Column:
    return F.struct(F.col("l_id").isNull(), F.col("l_id"), F.col("l_text"), F.col("l_pos"))


def later_lines(docs: DataFrame, width: int = 3) -> DataFrame:
    """(l_id, l_text, l_covered): the positions of the lines to remove, for each document that has any."""
    w = materialize(windows(docs, width))
    first = w.groupBy("l_window", "l_check").agg(F.count("*").alias("l_n"), F.min(_order()).alias("l_first")).filter("l_n > 1").drop("l_n")
    later = w.join(first, ["l_window", "l_check"]).filter(_order() > F.col("l_first"))
    covered = F.array_distinct(F.flatten(F.transform(F.collect_set("l_pos"), lambda p: F.array(*[p + k for k in range(width)]))))
    return later.groupBy("l_id", "l_text").agg(covered.alias("l_covered"))


def _edited(docs: DataFrame, width: int) -> DataFrame:
    """own (the caller's columns), text, l_kept, l_n_lines and l_n_removed."""
    gone = later_lines(docs, width)
    x = boxed(docs, "doc_id", "text").withColumn("l_t", _hash())
    x = x.join(gone, F.col("doc_id").eqNullSafe(F.col("l_id")) & (F.col("l_t") == F.col("l_text")), "left")
    x = x.withColumn("l_gone", F.when(F.col("l_covered").isNotNull(), F.array_sort("l_covered")))
    x = x.withColumn("l_n_lines", F.size(_lines())).withColumn("l_n_removed", F.coalesce(F.size("l_gone"), F.lit(0)))
    kept = F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.col("l_n_lines") - 1), "l_gone"), lambda p: F.get(F.col("l_all"), p)), "\n")
    x = x.withColumn("l_all", F.when(F.col("l_gone").isNotNull(), _lines()))
    return x.withColumn("l_kept", F.when(F.col("l_gone").isNull(), F.col("text")).otherwise(kept))


def dedup_lines(docs: DataFrame, width: int = 3) -> DataFrame:
    """docs with l_kept (the text that stays), l_n_lines and l_n_removed."""
    return unboxed(_edited(docs, width), docs.columns, {c: F.col(c) for c in ("l_kept", "l_n_lines", "l_n_removed")})


def without_repeats(docs: DataFrame, width: int = 3) -> DataFrame:
    """docs with the text that stays; n_chars, if there is such a column, follows it."""
    return unboxed(_edited(docs, width), docs.columns, replaced={"text": F.col("l_kept"), "n_chars": F.length("l_kept").cast("long")})
