"""Quality rules whose cut-offs follow the data: quantile sketches per language and source.

Each document gets five counts and four shares (symbols and capital letters among the characters of words, repeated lines
among lines, words in repeated three-word windows among words). The sketch of a share counts its values in buckets that
grow by GROWTH: bucket i holds (GROWTH^(i-1), GROWTH^i], and 0 has a bucket of its own. A quantile of any rank thus comes
back with a relative error of at most GROWTH - 1 in value and none in rank, whatever the data. Sketches merge by adding
counts, in any order and with the same result, and no group is ever gathered row by row: a sketch has a few hundred
buckets at most.

A document is kept if it passes the base rule and each share is at most the quantile of rank RANK of its language and
source. A group of fewer than LEAST_DOCS documents has no telling quantile of that rank; it takes the one of its
language's merged sketch, and that failing the one of all documents.

Nulls: a null text has no words (so it fails the base rule); null lang and null source are groups of their own.
Empty tables give empty results. Repeated rows are judged alike. Other columns pass through; `measure` and `judge` add
columns that start with `q_`, which take the place of the caller's of the same name, and `keep_good` adds none.
Only DataFrame functions: no Python runs on executors.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import SEP, boxed, checked_broadcast, materialize, named, text_of, unboxed

SYMBOLS = r"[#*$%&|<>]"
SHARES = ("symbol", "dup_line", "repeat", "upper")
GROWTH = 1.02
#: The bucket of the value 0; all others are far above.
ZERO = -1_000_000
#: Rank of the highest value kept, in thousandths.
RANK = 960
LEAST_DOCS = 50


def _bucket(part: Column, whole: Column) -> Column:
    return F.when(part > 0, F.ceil(F.log(part / whole) / F.lit(math.log(GROWTH)))).otherwise(ZERO).cast("long")


def bucket_top(bucket: int) -> float:
    """The greatest value in a bucket."""
    return 0.0 if bucket == ZERO else GROWTH**bucket


def _measured(boxes: DataFrame) -> DataFrame:
    """boxes: `own`, `text` and the group's columns. All but the text, the counts and the shares' buckets."""
    stay, body = [c for c in boxes.columns if c != "text"], text_of()
    has_word = lambda line: line.rlike(r"[^\x20\x09-\x0D]")
    df = boxes.withColumn("q_h", F.transform(F.array_remove(F.split(body, SEP + "+"), ""), lambda w: F.xxhash64(w)))
    df = df.withColumn("q_lines", F.filter(F.split(body, "\n"), has_word))
    df = df.withColumn(
        "q_w3",
        F.transform(F.slice("q_h", 1, F.greatest(F.size("q_h") - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get("q_h", i + 1), F.get("q_h", i + 2))),
    )
    df = df.withColumn(
        "q_s",
        F.when(F.size(F.array_distinct("q_w3")) < F.size("q_w3"), F.array_sort(F.transform("q_w3", lambda x, i: F.struct(x.alias("k"), i.alias("p"))))),
    )
    twice = F.filter("q_s", lambda s, i: (s["k"] == F.when(i > 0, F.get("q_s", i - 1)["k"])) | (s["k"] == F.get("q_s", i + 1)["k"]))
    df = df.withColumn("q_rep", F.flatten(F.transform(twice, lambda s: F.array(s["p"], s["p"] + 1, s["p"] + 2))))
    counts = {
        "q_n_words": F.size("q_h"),
        "q_word_chars": F.length(body) - F.regexp_count(body, F.lit(SEP)),
        "q_n_symbols": F.regexp_count(body, F.lit(SYMBOLS)),
        "q_n_lines": F.size("q_lines"),
        "q_n_dup_lines": F.size("q_lines") - F.size(F.array_distinct("q_lines")),
        "q_n_repeat_words": F.coalesce(F.size(F.array_distinct("q_rep")), F.lit(0)),
        "q_n_upper": F.regexp_count(body, F.lit(r"\p{Lu}")),
    }
    df = df.select(*stay, *[v.cast("long").alias(k) for k, v in counts.items()])
    return df.withColumns(
        {
            "q_symbol": _bucket(F.col("q_n_symbols"), F.col("q_word_chars")),
            "q_dup_line": _bucket(F.col("q_n_dup_lines"), F.col("q_n_lines")),
            "q_repeat": _bucket(F.col("q_n_repeat_words"), F.col("q_n_words")),
            "q_upper": _bucket(F.col("q_n_upper"), F.col("q_word_chars")),
        }
    )


MADE = ("q_n_words", "q_word_chars", "q_n_symbols", "q_n_lines", "q_n_dup_lines", "q_n_repeat_words", "q_n_upper", *(f"q_{s}" for s in SHARES))


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with the counts q_n_words, q_word_chars, q_n_symbols, q_n_lines, q_n_dup_lines, q_n_repeat_words, q_n_upper and the buckets q_<share> of the shares."""
    x = _measured(boxed(docs, text).withColumnRenamed(text, "text"))
    return unboxed(x, docs.columns, {c: F.col(c) for c in MADE})


def sketch(measured: DataFrame, keys: tuple[str, str] = ("lang", "source")) -> DataFrame:
    """One row for each group, share and bin: (g_lang, g_source, share, bin, n). Sketches of any two inputs merge by adding n."""
    return (
        measured.select(F.col(keys[0]).alias("g_lang"), F.col(keys[1]).alias("g_source"), F.inline(F.array(*[F.struct(F.lit(s).alias("share"), F.col(f"q_{s}").alias("bin")) for s in SHARES])))
        .groupBy("g_lang", "g_source", "share", "bin")
        .agg(F.count("*").alias("n"))
    )


def merge(sketches: DataFrame, *by: str) -> DataFrame:
    """Merged sketches of coarser groups."""
    return sketches.groupBy(*by, "share", "bin").agg(F.sum("n").alias("n"))


def quantiles(sketches: DataFrame, *by: str, rank: int = RANK) -> DataFrame:
    """Per group and share: number of documents, and the least bucket that the rank (in thousandths) of them don't exceed."""
    whole = Window.partitionBy(*by, "share")
    ranked = sketches.withColumn("upto", F.sum("n").over(whole.orderBy("bin"))).withColumn("docs", F.sum("n").over(whole))
    return ranked.groupBy(*by, "share").agg(F.max("docs").alias("docs"), F.min(F.when(F.col("upto") * 1000 >= F.col("docs") * rank, F.col("bin"))).alias("top"))


def fences(sketches: DataFrame, least_docs: int = LEAST_DOCS, rank: int = RANK) -> DataFrame:
    """One row for each language and source: the highest bucket that each share may have."""
    own = quantiles(sketches, "g_lang", "g_source", rank=rank)
    lang = quantiles(merge(sketches, "g_lang"), "g_lang", rank=rank).select(F.col("g_lang").alias("l_lang"), F.col("share").alias("l_share"), F.col("docs").alias("l_docs"), F.col("top").alias("l_top"))
    every = quantiles(merge(sketches), rank=rank).select(F.col("share").alias("a_share"), F.col("top").alias("a_top"))
    x = own.join(lang, own.g_lang.eqNullSafe(lang.l_lang) & (own.share == lang.l_share)).join(every, F.col("share") == F.col("a_share"))
    x = x.withColumn("fence", F.when(F.col("docs") >= least_docs, F.col("top")).when(F.col("l_docs") >= least_docs, F.col("l_top")).otherwise(F.col("a_top")))
    return x.groupBy("g_lang", "g_source").agg(*[F.max(F.when(F.col("share") == s, F.col("fence"))).alias(f"fence_{s}") for s in SHARES])


def base_failed() -> Column:
    return (F.col("q_n_words") < 50) | (100 * F.col("q_n_repeat_words") > 50 * F.col("q_n_words"))


def _judged(measured: DataFrame, keys: tuple[str, str], **how) -> DataFrame:
    """measured (a materialised table of boxes) with q_base_failed, the fences and the verdict q_kept."""
    cut = checked_broadcast(materialize(fences(sketch(measured, keys), **how)))
    out = measured.join(cut, F.col(keys[0]).eqNullSafe(F.col("g_lang")) & F.col(keys[1]).eqNullSafe(F.col("g_source")), "left")
    within = ~base_failed()
    for s in SHARES:
        within &= F.col(f"q_{s}") <= F.col(f"fence_{s}")
    return out.withColumn("q_base_failed", base_failed()).withColumn("q_kept", within)


def _boxes(docs: DataFrame, columns: list[str], keys: tuple[str, str]) -> DataFrame:
    return docs.select(F.struct(*[named(c) for c in columns]).alias("own"), text_of().alias("text"), *[named(k).alias(f"q_key_{i}") for i, k in enumerate(keys)])


def judge(docs: DataFrame, keys: tuple[str, str] = ("lang", "source"), columns: list[str] | None = None, **how) -> DataFrame:
    """docs (of it only the given columns) with what `measure` adds, q_base_failed, the fences q_fence_<share> and the verdict q_kept."""
    columns = docs.columns if columns is None else columns
    x = _judged(materialize(_measured(_boxes(docs, columns, keys))), ("q_key_0", "q_key_1"), **how)
    return unboxed(x, columns, {**{c: F.col(c) for c in (*MADE, "q_base_failed")}, **{f"q_fence_{s}": F.col(f"fence_{s}") for s in SHARES}, "q_kept": F.col("q_kept")})


def keep_good(docs: DataFrame, keys: tuple[str, str] = ("lang", "source"), **how) -> DataFrame:
    """The documents that pass, with their own columns."""
    x = _judged(materialize(_measured(_boxes(docs, docs.columns, keys))), ("q_key_0", "q_key_1"), **how)
    return unboxed(x.filter("q_kept"), docs.columns)
