"""Removal of repeated byte strings by suffix arrays.

A byte goes if it lies in a string of `length` bytes that starts anywhere else too, in the same or another document. In
the same pass, bytes in repeated strings of `seek` bytes (at most `length`; the same unless given) are reported as shared
and stay: `length` 400 does not see passages of 51 to some 65 words, a `seek` of 256 does.

1. Equal texts are found by two 64-bit hashes; a text that stands twice is repeated whole, and one row stands for it.
2. The anchor of a string of `seek` bytes is the least hash of its k-grams, so equal strings have equal anchors.
   Consecutive strings with one anchor form a run; its context is the bytes they cover when each is prolonged to `length`
   or the text's end. Every string is in one run.
   Anchors that occur once are done (if once in their run, too); contexts that occur twice are repeated whole.
3. Where an anchor has several contexts, or one in which it stands more than once, one of each kind is dealt by anchor and put into suffix arrays by two-stage sorting: suffixes
   smaller than their successors are sorted directly, the rest is induced by scanning the buckets of first bytes, whole
   buckets at a time. Adjacent suffixes with a common prefix of `seek` or `length` bytes at different places are repeated.
4. Found places go back to all occurrences of a context; per text they merge into removed runs.

Nulls: a null text is empty. Null doc_ids pass through. Texts shorter than `seek` share nothing, shorter than `length` they stay whole. Rows repeated whole
repeat each other. Long texts are read in overlapping segments. Empty tables give empty results. Only doc_id and text
are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bytes_of, materialize, mix, pieces, text_of

LENGTH, GRAM = 400, 256
#: Length of shared strings that are reported, and k-grams for it.
SEEK, SEEK_GRAM = 256, 128
#: Strings in a run at most, so that contexts are short.
MOST_RUN = 256
_BASE = 0x9E6C63D0876A9A47 | 1
_tables: list[np.ndarray] = []
SEGMENT = 1 << 20
#: Bytes of contexts that a suffix array is planned for.
ARRAY_BYTES = 2 << 20


def _power_tables(n: int) -> list[np.ndarray]:
    """Powers of an odd base and of its inverse, modulo 2^64."""
    if not _tables or len(_tables[0]) < n:
        _tables.clear()
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            t = np.ones(1, np.uint64)
            while len(t) < n:
                t = np.concatenate([t, t * np.uint64(pow(base, len(t), 1 << 64))])
            _tables.append(t)
    return _tables


class Rolling:
    """Hashes of any spans of a byte array."""

    def __init__(self, buf: np.ndarray):
        up, self.down = _power_tables(len(buf) + 1)
        self.sums = np.zeros(len(buf) + 1, np.uint64)
        np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * up[: len(buf)], out=self.sums[1:])

    def spans(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.down[start])

    def grams(self, size: int) -> np.ndarray:
        n = max(0, len(self.sums) - size)
        return mix((self.sums[size:] - self.sums[:n]) * self.down[:n])


def sliding(values: np.ndarray, width: int, what: np.ufunc, fill: int) -> np.ndarray:
    """what (minimum or maximum) over values[i : i + width], for every i that fits."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    whole = -(-len(values) // width) * width
    v = np.full(whole, fill, values.dtype)
    v[: len(values)] = values
    rows = v.reshape(-1, width)
    head = what.accumulate(rows, axis=1).ravel()
    tail = what.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return what(tail[:n], head[width - 1 : width - 1 + n])


def context_ends(off: np.ndarray, doc: np.ndarray, start: np.ndarray, count: np.ndarray, length: int) -> np.ndarray:
    return np.minimum(start + count - 1 + length, off[doc + 1])


def window_runs(buf: np.ndarray, off: np.ndarray, length: int = LENGTH, gram: int = GRAM, seek: int | None = None, most: int | None = None) -> tuple[np.ndarray, ...]:
    """(text number, first string's place in buf, number of strings, anchor, context's hash, whether the anchor stands in it more than once) of all runs. off: starts of the texts, one more at the end. most: only strings that start before it."""
    seek = seek or length
    roll = Rolling(buf)
    grams, width = roll.grams(gram), seek - gram + 1
    least = sliding(grams, width, np.minimum, (1 << 64) - 1)
    n = len(least)
    owner = np.repeat(np.arange(len(off) - 1), np.diff(off))
    at = np.flatnonzero(owner[:n] == owner[seek - 1 : seek - 1 + n]) if n else np.zeros(0, np.int64)
    at = at if most is None else at[at < most]
    if not len(at):
        return at, at, at, at.astype(np.uint64), at.astype(np.uint64), at > 0
    new = np.concatenate([[True], (np.diff(at) > 1) | (least[at[1:]] != least[at[:-1]]) | (owner[at[1:]] != owner[at[:-1]])])
    first = np.maximum.accumulate(np.where(new, np.arange(len(at)), 0))
    new |= (np.arange(len(at)) - first) % MOST_RUN == 0
    heads = np.flatnonzero(new)
    start, count = at[heads], np.diff(np.append(heads, len(at)))
    # grams that are the least of a string; a second one with the same hash inside a run can make its strings equal
    pad = np.zeros(width - 1, np.uint64)
    picked = np.flatnonzero(sliding(np.concatenate([pad, least, pad]), width, np.maximum, 0) == grams)
    picked = picked[np.argsort(grams[picked], kind="stable")]
    values, number = np.unique(grams[picked], return_inverse=True)
    wide = len(buf) + 1
    place, want = number * wide + picked, np.searchsorted(values, least[start]) * wide
    second = np.searchsorted(place, want + start) + 1
    tied = (second < len(place)) & (place[np.minimum(second, len(place) - 1)] <= want + start + count - 1 + width - 1)
    doc = owner[start]
    # a context at the end of a text can have the bytes of another one with fewer strings
    context = mix(roll.spans(start, context_ends(off, doc, start, count, length)) + count.astype(np.uint64))
    return doc, start, count, least[start], context, tied


def _all_runs(length: int, gram: int, seek: int | None = None):
    names = ["k1", "k2", "pos", "anchor", "context", "size", "strings", "tied"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k1, k2 = (batch.column(c).to_numpy() for c in (0, 1))
            for i, j in pieces(batch.column(2), SEGMENT):
                buf, off = bytes_of(batch.column(2).slice(i, j - i))
                if j - i > 1:
                    parts = [(buf, off, 0, None)]
                else:  # a long text goes in segments, each with all bytes of the strings that start in it
                    parts = [(own, np.array([0, len(own)]), lo, SEGMENT) for lo in range(0, len(buf), SEGMENT) for own in [buf[lo : lo + SEGMENT + length - 1]]]
                for own, at, lo, most in parts:
                    doc, start, count, anchor, context, tied = window_runs(own, at, length, gram, seek, most)
                    size = context_ends(at, doc, start, count, length) - start
                    cols = (k1[i:j][doc], k2[i:j][doc], start - at[doc] + lo, anchor.view(np.int64), context.view(np.int64), size.astype(np.int32), count.astype(np.int32), tied)
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names)

    return run


class SuffixArray:
    """Order of all suffixes of a byte array, up to `depth` bytes."""

    def __init__(self, buf: np.ndarray, depth: int):
        assert depth % 16 == 0
        self.n, self.depth = len(buf), depth
        text = np.concatenate([buf, np.zeros(depth + 8, np.uint8)])
        keys = np.zeros(self.n + depth, np.uint64)
        for k in range(8):
            keys = (keys << np.uint64(8)) | text[k : k + self.n + depth]
        _, rank = np.unique(keys, return_inverse=True)
        self.ranks, width = {8: rank.astype(np.int32)}, 8
        del keys, rank
        while width < 64 and width * 2 <= depth:  # ranks of blocks twice as long
            r = self.ranks[width].astype(np.int64)
            pair = r << 32
            pair[:-width] |= r[width:]
            del r
            width *= 2
            self.ranks[width] = np.unique(pair, return_inverse=True)[1].astype(np.int32)
        self.order = self._induce(text, self._direct(self._smaller(text)))

    def steps(self, depth: int) -> list[tuple[int, int]]:
        """The depth as a sum of block widths: (place, width)."""
        out, at = [], 0
        while at < depth:
            w = max(w for w in self.ranks if w <= depth - at)
            out.append((at, w))
            at += w
        return out

    def _smaller(self, text: np.ndarray) -> np.ndarray:
        """Whether each suffix is smaller than its successor."""
        a, b = text[: self.n].astype(np.int16), text[1 : self.n + 1].astype(np.int16)
        step = np.sign(b - a)
        if self.n:  # what follows the last byte is less than any
            step[-1] = 1 if text[self.n - 1] == 0 else -1
        at = np.where(step != 0, np.arange(self.n), self.n)
        return step[np.minimum.accumulate(at[::-1])[::-1]] > 0

    def _direct(self, smaller: np.ndarray) -> np.ndarray:
        """The smaller ones in order, by refining groups block by block."""
        self.is_smaller = smaller
        order = np.flatnonzero(smaller)
        group = np.zeros(len(order), np.int64)
        live = np.arange(len(order))  # slots whose group has several members
        for at, w in self.steps(self.depth):
            if not len(live):
                break
            key = self.ranks[w][order[live] + at]
            by = np.lexsort((key, group[live]))
            order[live] = order[live][by]
            key, g = key[by], group[live]
            new = np.concatenate([[True], (key[1:] != key[:-1]) | (g[1:] != g[:-1])])
            group[live] = live[np.maximum.accumulate(np.where(new, np.arange(len(live)), 0))]
            alone = new & np.append(new[1:], True)
            live = live[~alone]
        return order

    def _induce(self, text: np.ndarray, smaller: np.ndarray) -> np.ndarray:
        """Larger suffixes follow from the order of their successors: one scan over the buckets of first bytes."""
        first = text[smaller]
        cut = np.searchsorted(first, np.arange(257))
        waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
        if self.n and not self.is_smaller[-1]:
            waiting[text[self.n - 1]].append(np.array([self.n - 1]))
        out = []
        for c in range(256):
            bucket = []
            wave = np.concatenate(waiting[c]) if waiting[c] else smaller[:0]
            while len(wave):  # runs of one byte induce inside their own bucket
                bucket.append(wave)
                before = wave[wave > 0] - 1
                wave = before[(text[before] == c) & ~self.is_smaller[before]]
            bucket.append(smaller[cut[c] : cut[c + 1]])
            full = np.concatenate(bucket)
            out.append(full)
            before = full[full > 0] - 1
            before = before[text[before] > c]
            by = np.argsort(text[before], kind="stable")
            before = before[by]
            at = np.searchsorted(text[before], np.arange(257))
            for d in range(c + 1, 256):
                if at[d + 1] > at[d]:
                    waiting[d].append(before[at[d] : at[d + 1]])
        return np.concatenate(out)

    def shared(self, a: np.ndarray, b: np.ndarray, depth: int | None = None) -> np.ndarray:
        """Whether suffixes a and b have a common prefix of `depth` bytes (a multiple of 8)."""
        same = np.ones(len(a), bool)
        for at, w in self.steps(depth or self.depth):
            same[same] = self.ranks[w][a[same] + at] == self.ranks[w][b[same] + at]
        return same


def repeated_in(contexts: list[bytes], places: list[tuple[int, int]], many: list[bool], strings: list[int], depths: list[int]) -> list[list[np.ndarray]]:
    """For each depth and context the starts of the context's strings of that many bytes that stand elsewhere. places: text and place there of each context's first byte; many: whether the whole context stands elsewhere; strings: how many start in it; depths: the last is the greatest."""
    size = np.array([len(c) for c in contexts], np.int64)
    first = np.cumsum(size + 1) - size - 1
    buf = np.frombuffer(b"\0".join(contexts) + b"\0", np.uint8)
    owner = np.repeat(np.arange(len(size)), size + 1)
    inside = np.arange(len(buf)) - first[owner]
    sa = SuffixArray(buf, depths[-1])
    starts = sa.order[inside[sa.order] < np.array(strings, np.int64)[owner[sa.order]]]
    text_of_ctx, at = np.array([p[0] for p in places], np.int64), np.array([p[1] for p in places], np.int64)
    out = []
    for depth in depths:
        order = starts[inside[starts] + depth <= size[owner[starts]]]
        if not len(order):
            out.append([np.zeros(0, np.int64) for _ in contexts])
            continue
        run = np.cumsum(np.concatenate([[0], ~sa.shared(order[:-1], order[1:], depth)]))
        own, start = text_of_ctx[owner[order]], at[owner[order]] + inside[order]
        heads = np.flatnonzero(np.diff(run, prepend=-1))
        differs = (own != own[heads][run]) | (start != start[heads][run])
        some = np.logical_or.reduceat(differs | np.array(many, bool)[owner[order]], heads)
        hit = np.sort(order[some[run]])
        cut = np.searchsorted(hit, np.append(first, len(buf)))
        out.append([inside[hit[a:b]] for a, b in zip(cut[:-1], cut[1:])])
    return out


def runs_of(starts: np.ndarray, length: int) -> list[dict[str, int]]:
    if not len(starts):
        return []
    new = np.flatnonzero(np.concatenate([[True], np.diff(starts) > length]))
    return [{"a": int(starts[a]), "b": int(starts[b - 1]) + length} for a, b in zip(new, np.append(new[1:], len(starts)))]


def _sorted_contexts(length: int, seek: int):
    kind = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))

    def run(table: pa.Table) -> pa.Table:
        anchor, context, k1, pos, many, strings, raw = (table.column(c).to_pylist() for c in ("anchor", "context", "k1", "pos", "many", "strings", "bytes"))
        once = list({(a, c): i for i, (a, c) in enumerate(zip(anchor, context))}.values())
        found = repeated_in([raw[i] for i in once], [(k1[i], pos[i]) for i in once], [many[i] for i in once], [strings[i] for i in once], [seek, length])
        keep = [(i, runs_of(s, seek), runs_of(t, length)) for i, s, t in zip(once, *found) if len(s)]
        return pa.table(
            {
                "anchor": pa.array([anchor[i] for i, *_ in keep], pa.int64()), "context": pa.array([context[i] for i, *_ in keep], pa.int64()),
                "shared": pa.array([s for _, s, _ in keep], kind), "runs": pa.array([t for *_, t in keep], kind),
            }
        )

    return run


def _keys(text: Column) -> list[Column]:
    return [F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(1), text).alias("k2")]


def removed_runs(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, seek: int | None = None) -> DataFrame:
    """(k1, k2, runs, shared) for each different text with repeats: maximal runs (a, b) of bytes in repeated strings of `length` (removed) and of `seek` bytes, in order."""
    seek = seek or length
    text = text_of()
    rows = docs.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("id"), *_keys(text), text.alias("text"))
    same = materialize(rows.select("k1", "k2", "id", F.octet_length("text").cast("long").alias("n")).groupBy("k1", "k2").agg(F.count("*").alias("rows"), F.min("id").alias("id"), F.max("n").alias("n")))
    found = materialize(rows.filter(F.octet_length("text") >= seek).select("k1", "k2", "text").mapInArrow(_all_runs(length, gram, seek), "k1 long, k2 long, pos long, anchor long, context long, size int, strings int, tied boolean"))
    often = found.groupBy("anchor").agg(F.count("*").alias("n"), F.max("tied").alias("t")).filter("n > 1 OR t").select("anchor")
    some = materialize(found.join(often, "anchor"))
    kinds = some.groupBy("anchor", "context").agg(F.min("k1").alias("k_lo"), F.max("k1").alias("k_hi"), F.min("pos").alias("p_lo"), F.max("pos").alias("p_hi"), F.max("tied").alias("tied"), F.min(F.struct("k1", "k2", "pos", "size", "strings")).alias("one"))
    kinds = materialize(kinds.select("anchor", "context", "one", "tied", ((F.col("k_lo") != F.col("k_hi")) | (F.col("p_lo") != F.col("p_hi"))).alias("many")))
    several = kinds.groupBy("anchor").agg(F.count("*").alias("n"), F.max("tied").alias("t")).filter("n > 1 OR t").select("anchor")
    asked = materialize(kinds.join(several, "anchor").select("anchor", "context", "many", "one.*").join(same.select("k1", "k2", F.col("id").alias("rep")), ["k1", "k2"]))
    total = asked.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    buckets = max(1, -(-total // ARRAY_BYTES))
    per_text = asked.groupBy("k1", "k2", "rep").agg(F.collect_list(F.struct("anchor", "context", "many", "pos", "size", "strings")).alias("wanted"))
    # one row of each text gives the bytes of the contexts; the plan is the same at every size
    cut = rows.join(per_text.select(F.col("k1").alias("j1"), F.col("k2").alias("j2"), "rep", "wanted").hint("merge"), (F.col("k1") == F.col("j1")) & (F.col("k2") == F.col("j2")) & (F.col("id") == F.col("rep")))
    cut = cut.select("k1", F.encode("text", "UTF-8").alias("raw"), F.explode("wanted").alias("w"))
    cut = cut.select("k1", "w.*", F.expr("substring(raw, cast(w.pos + 1 as int), w.size)").alias("bytes"))
    cut = cut.withColumn("bucket", F.pmod(F.col("anchor"), F.lit(buckets)))
    sorted_ = cut.groupBy("bucket").applyInArrow(_sorted_contexts(length, seek), "anchor long, context long, shared array<struct<a:long,b:long>>, runs array<struct<a:long,b:long>>")
    whole = kinds.filter("many").select("anchor", "context")
    part = materialize(sorted_)
    at = lambda runs: F.transform(runs, lambda r: F.struct((r["a"] + F.col("pos")).alias("a"), (r["b"] + F.col("pos")).alias("b")))
    one = lambda a, b: F.array(F.struct(a.alias("a"), b.alias("b")))
    nothing = F.array().cast("array<struct<a:long,b:long>>")
    end, start = F.col("pos") + F.col("size"), F.lit(0).cast("long")
    from_whole = some.join(whole, ["anchor", "context"]).select("k1", "k2", one(F.col("pos"), F.col("pos") + F.col("strings") - 1 + seek).alias("shared"), F.when(F.col("size") >= length, one(F.col("pos"), end)).otherwise(nothing).alias("runs"))
    from_part = some.join(part, ["anchor", "context"]).select("k1", "k2", at(F.col("shared")).alias("shared"), at(F.col("runs")).alias("runs"))
    from_same = same.filter((F.col("rows") > 1) & (F.col("n") >= seek)).select("k1", "k2", one(start, F.col("n")).alias("shared"), F.when(F.col("n") >= length, one(start, F.col("n"))).otherwise(nothing).alias("runs"))
    every = from_whole.unionByName(from_part).unionByName(from_same)
    merged = every.groupBy("k1", "k2").agg(*[F.array_sort(F.array_distinct(F.flatten(F.collect_set(c)))).alias(c) for c in ("runs", "shared")])

    def add(acc: Column, r: Column) -> Column:
        last = acc["last"]
        longer = F.struct(acc["done"].alias("done"), F.struct(last["a"].alias("a"), F.greatest(last["b"], r["b"]).alias("b")).alias("last"))
        fresh = F.struct(F.when(last["b"] < 0, acc["done"]).otherwise(F.concat(acc["done"], F.array(last))).alias("done"), F.struct(r["a"].alias("a"), r["b"].alias("b")).alias("last"))
        return F.when(r["a"] <= last["b"], longer).otherwise(fresh)

    before = F.struct(nothing.alias("done"), F.struct(F.lit(-1).cast("long").alias("a"), F.lit(-1).cast("long").alias("b")).alias("last"))
    joined = lambda c: F.when(F.size(c) == 0, nothing).otherwise(F.aggregate(c, before, add, lambda acc: F.concat(acc["done"], F.array(acc["last"])))).alias(c)
    return materialize(merged.select("k1", "k2", joined("runs"), joined("shared")))


def without_repeats(docs: DataFrame, **how) -> DataFrame:
    """One row for each row of docs: doc_id, n_bytes, runs (removed), shared (in repeated strings of `seek` bytes) and kept (the remaining bytes)."""
    text = text_of()
    runs = removed_runs(docs, **how).select(F.col("k1").alias("j1"), F.col("k2").alias("j2"), "runs", "shared")
    x = docs.select("doc_id", *_keys(text), text.alias("text")).join(runs.hint("merge"), (F.col("k1") == F.col("j1")) & (F.col("k2") == F.col("j2")), "left")
    whole = lambda c: F.coalesce(c, F.array().cast("array<struct<a:long,b:long>>")).alias(c)
    x = x.select("doc_id", F.encode("text", "UTF-8").alias("raw"), whole("runs"), whole("shared")).withColumn("n_bytes", F.octet_length("raw").cast("long"))
    ends = F.concat(F.transform("runs", lambda r: r["a"]), F.array("n_bytes"))
    begins = F.concat(F.array(F.lit(0).cast("long")), F.transform("runs", lambda r: r["b"]))
    stay = F.filter(F.arrays_zip(begins.alias("a"), ends.alias("b")), lambda s: s["b"] > s["a"])
    x = x.withColumn("stay", stay)
    kept = F.aggregate("stay", F.lit(b""), lambda acc, s: F.concat(acc, F.substring(F.col("raw"), (s["a"] + 1).cast("int"), (s["b"] - s["a"]).cast("int"))))
    return x.select("doc_id", "n_bytes", "runs", "shared", F.when(F.size("runs") == 0, F.col("raw")).otherwise(kept).alias("kept"))


def report(cleaned: DataFrame) -> DataFrame:
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda acc, r: acc + r["b"] - r["a"])
    return cleaned.select("doc_id", "n_bytes", total("runs").alias("n_removed"), F.size("runs").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"), total("shared").alias("n_shared"))
