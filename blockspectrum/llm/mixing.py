"""Mixing sources to target weights by weighted fair queueing.

Every document gets a place in a fixed pseudo-random order of its source; the virtual finish time of a copy is the
source's words up to and with it, over the source's target. All copies are dealt into ranges of finish time, sorted
inside each range, and taken until the total budget is reached. Since finish times grow along a source's order, what
a source gives is a prefix of that order: one small row (the source's last taken copy) says it all, so texts are
never shuffled.

Prefix sums are distributed: sums by (source, slice of the order) and by range of finish time are added up first,
then each slice or range is finished in its own task. A source with a third of all rows is cut into as many slices
as its size asks for.

Nulls: a null text has no words, a null source is a source of its own (last in order), a null doc_id is hashed as
the word null. Rows that agree in doc_id, source and size are taken alike. Documents without words are taken
once as they cost nothing, unless their source's words are all 0, in which case nothing is taken from it.
Empty tables give empty results. Other columns pass through; `mix_sources` adds m_size, m_source_size, m_target and
m_copies, which take the place of the caller's columns of the same name, and `mixed` adds none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import boxed, checked_broadcast, materialize, text_of, unboxed, word_count

WEIGHTS = (3, 1, 2)
ROWS_EACH = 50_000


def place(doc_id: str = "doc_id") -> Column:
    """A document's place in the shuffled order of its source."""
    return F.md5(F.coalesce(F.col(doc_id).cast("string"), F.lit("null")))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = 150, cap: int = 2) -> DataFrame:
    """sizes: one row for each source (m_source, m_source_size). Adds m_target: weight * level, at most cap * size.

    The level solves sum(min(cap * size, weight * level)) = percent/100 * all sizes; it is what resharing the excess
    by weight until nothing is above its cap converges to. Windows here are over one row for each source.
    """
    order = Window.orderBy(F.col("m_source").asc_nulls_last())
    x = sizes.withColumn("w", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")))
    x = x.withColumn("top", (F.col("m_source_size") * cap).cast("double")).withColumn("ratio", F.col("top") / F.col("w"))
    fill = Window.orderBy("ratio", F.col("m_source").asc_nulls_last())
    before, after = fill.rowsBetween(Window.unboundedPreceding, -1), fill.rowsBetween(0, Window.unboundedFollowing)
    every = Window.orderBy("ratio").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    x = x.withColumn("budget", F.sum("m_source_size").over(every) * percent / 100.0)
    x = x.withColumn("try", (F.col("budget") - F.coalesce(F.sum("top").over(before), F.lit(0.0))) / F.sum("w").over(after))
    # the level is what remains where, from the lowest cap on, the remaining sources first stay below theirs
    x = x.withColumn("n", F.row_number().over(fill))
    x = x.withColumn("level", F.min(F.when(F.col("try") <= F.col("ratio"), F.struct("n", "try"))).over(every)["try"])
    return x.withColumn("m_target", F.when(F.col("level").isNull(), F.col("top")).otherwise(F.least("top", F.col("w") * F.col("level")))).select("m_source", "m_source_size", "m_docs", "m_target")


def cuts(sized: DataFrame, cap: int = 2, **how) -> DataFrame:
    """sized: (m_source, m_place, m_id, m_size). One row for each source: its sizes and target, and the last copy taken (m_last: epoch, place, id, size)."""
    per = targets(sized.groupBy("m_source").agg(F.sum("m_size").alias("m_source_size"), F.count("*").alias("m_docs")), cap=cap, **how)
    per = materialize(per)
    n_docs, budget = per.agg(F.coalesce(F.sum("m_docs"), F.lit(0)), F.coalesce(F.sum("m_target"), F.lit(0.0))).first()
    slices = max(1, -(-n_docs // ROWS_EACH))
    ranges = max(16, 2 * slices)
    small = checked_broadcast(per)
    # sum along each source's order
    x = sized.withColumn("m_slice", F.floor(F.conv(F.substring("m_place", 1, 7), 16, 10).cast("long") * slices / F.lit(1 << 28)).cast("long"))
    each = x.groupBy("m_source", "m_slice").agg(F.sum("m_size").alias("m_sum"))
    along = Window.partitionBy("m_source").orderBy("m_slice").rowsBetween(Window.unboundedPreceding, -1)
    each = each.select(F.col("m_source").alias("s_source"), F.col("m_slice").alias("s_slice"), F.coalesce(F.sum("m_sum").over(along), F.lit(0)).alias("m_from"))
    inside = Window.partitionBy("m_source", "m_slice").orderBy("m_place", "m_id", "m_size").rowsBetween(Window.unboundedPreceding, 0)
    x = x.withColumn("m_upto", F.sum("m_size").over(inside))
    x = x.join(each, F.col("m_source").eqNullSafe(F.col("s_source")) & (F.col("m_slice") == F.col("s_slice"))).drop("s_source", "s_slice", "m_slice")
    p = small.withColumnRenamed("m_source", "p_source")
    x = x.join(p, F.col("m_source").eqNullSafe(F.col("p_source"))).filter("m_target > 0")
    x = x.withColumn("m_epoch", F.explode(F.sequence(F.lit(0), F.lit(cap - 1))))
    x = x.withColumn("m_finish", (F.col("m_epoch") * F.col("m_source_size") + F.col("m_from") + F.col("m_upto")) / F.col("m_target"))
    # sum along all copies by finish time; nearly all that is taken finishes by time 1
    x = x.withColumn("m_range", F.floor(F.least(F.col("m_finish"), F.lit(2.0)) * ranges).cast("long"))
    x = x.select("m_source", "m_place", "m_id", "m_size", "m_epoch", "m_finish", "m_range")
    each = x.groupBy("m_range").agg(F.sum("m_size").alias("m_sum"))
    before = Window.orderBy("m_range").rowsBetween(Window.unboundedPreceding, -1)
    each = each.select(F.col("m_range").alias("r_range"), F.coalesce(F.sum("m_sum").over(before), F.lit(0)).alias("m_before"))
    each = each.filter(F.col("m_before") <= budget)  # later ranges are beyond the budget from their first copy on
    inside = Window.partitionBy("m_range").orderBy("m_finish", F.col("m_source").asc_nulls_last(), "m_epoch", "m_place", "m_id", "m_size").rowsBetween(Window.unboundedPreceding, 0)
    x = x.join(each, F.col("m_range") == F.col("r_range")).withColumn("m_total", F.sum("m_size").over(inside) + F.col("m_before"))
    last = x.filter(F.col("m_total") <= budget).groupBy(F.col("m_source").alias("c_source")).agg(F.max(F.struct("m_epoch", "m_place", "m_id", "m_size")).alias("m_last"))
    return materialize(per.join(last, F.col("m_source").eqNullSafe(F.col("c_source")), "left").drop("c_source"))


def _taken(docs: DataFrame, cap: int, **how) -> DataFrame:
    """own (the caller's columns), m_size, m_source_size, m_target and m_copies."""
    x = boxed(docs, "doc_id", "source", "text").withColumn("m_size", word_count(text_of())).withColumn("m_place", place()).withColumn("m_id", F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))
    sized = materialize(x.select(F.col("source").alias("m_source"), "m_place", "m_id", "m_size"))
    cut = checked_broadcast(cuts(sized, cap, **how)).drop("m_docs")
    x = x.join(cut, F.col("source").eqNullSafe(F.col("m_source")), "left")
    own = F.struct("m_place", "m_id", "m_size")
    last = F.col("m_last")
    upto = F.struct(last["m_place"].alias("m_place"), last["m_id"].alias("m_id"), last["m_size"].alias("m_size"))
    copies = F.when(last.isNull(), 0).otherwise(last["m_epoch"] + F.when(own <= upto, 1).otherwise(0))
    return x.withColumn("m_copies", copies.cast("int"))


def mix_sources(docs: DataFrame, cap: int = 2, **how) -> DataFrame:
    """docs with m_size, m_source_size, m_target and m_copies (how often the mix takes the document: 0 to cap)."""
    return unboxed(_taken(docs, cap, **how), docs.columns, {c: F.col(c) for c in ("m_size", "m_source_size", "m_target", "m_copies")})


def mixed(docs: DataFrame, cap: int = 2, **how) -> DataFrame:
    """The mix itself: each document as often as it is taken, with its own columns."""
    x = _taken(docs, cap, **how).filter("m_copies > 0").withColumn("m_copy", F.explode(F.sequence(F.lit(1), F.col("m_copies"))))
    return unboxed(x, docs.columns)
