"""Stupid-backoff language-model scores, by a join of n-gram occurrences with distributed count tables.

Documents are dealt into blocks by hash. A block explodes its texts into n-grams (orders 0 to 3; the n-gram of order 0
counts all tokens), keeps each different one once with its number, and sends them, sorted, to the count table that their
hash belongs to. A table adds up what all blocks sent, joins the sums back to every request, and answers in the
request's order. The block then scores its tokens and adds them up per document. So what moves is one row for each
block and table, pre-aggregated: a word that makes up a tenth of the corpus is one entry of each block.

A document is no evidence for itself: its own n-grams are subtracted before scoring. For a token w after the context c,
the score is count(cw) / count(c) if the n-gram occurs elsewhere, else alpha times the score after a context one word
shorter; a word that occurs nowhere else scores alpha / number of tokens elsewhere.

Fingerprints of n-grams have 24 bits more than the logarithm of their estimated number, so that the chance of an n-gram
to share its fingerprint, 2^-24, is the same at every size; tests compare with counts of strings.

Nulls: a null or empty text has no tokens and the score 0. A null doc_id passes through. Repeated rows are scored each
for itself and are evidence for each other. Very long texts are scored whole. Empty tables give empty results. Only
doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bytes_of, chain, mix, pieces, plan_bytes, span_hash, text_of, word_spans

ORDER, ALPHA = 3, 0.4
SPARE_BITS = 24
#: Stored bytes of text in a block: at least, and at most. Between them there are MOST_BLOCKS blocks.
BLOCK_BYTES, MOST_BLOCKS = (4 << 20, 256 << 20), 4096


def layout(docs: DataFrame) -> tuple[int, int, int]:
    """Number of blocks, of count tables (as bits) and bits of a fingerprint."""
    size = plan_bytes(docs)
    each = min(BLOCK_BYTES[1], max(BLOCK_BYTES[0], size // MOST_BLOCKS))
    blocks = max(4, -(-size // each))
    bits = min(64, max(8, int(size).bit_length()) + SPARE_BITS)
    return blocks, (blocks - 1).bit_length(), bits


def squeezed(numbers: np.ndarray) -> bytes:
    """64-bit numbers as byte planes, entropy-coded: the high planes are nearly empty, the one below them is skewed."""
    raw = np.ascontiguousarray(numbers.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes()
    return len(numbers).to_bytes(8, "little") + pa.compress(raw, "zstd", asbytes=True)


def unsqueezed(raw: bytes) -> np.ndarray:
    n = int.from_bytes(raw[:8], "little")
    planes = np.frombuffer(pa.decompress(raw[8:], 8 * n, "zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(planes.reshape(8, n).T).view("<u8").ravel()


def encoded(keys: np.ndarray) -> bytes:
    """Sorted keys by their differences."""
    return squeezed(np.diff(keys, prepend=np.uint64(0)))


def decoded(raw: bytes) -> np.ndarray:
    return np.cumsum(unsqueezed(raw), dtype=np.uint64)


def _grams(texts: pa.ChunkedArray, order: int, bits: int) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """Number of tokens before each text (one more at the end); the fingerprints of the n-grams of orders 0 to `order` that end at each token; each token's place in its text."""
    words, counts = [], [np.zeros(1, np.int64)]
    texts = texts.combine_chunks() if isinstance(texts, pa.ChunkedArray) else texts
    for i, j in pieces(texts):
        buf, off = bytes_of(texts.slice(i, j - i))
        start, end, upto = word_spans(buf, off)
        words.append(span_hash(buf, start, end))
        counts.append(np.diff(upto))
    w = np.concatenate([np.zeros(0, np.uint64), *words])
    upto = np.cumsum(np.concatenate(counts))
    place = np.arange(len(w)) - np.repeat(upto[:-1], np.diff(upto))
    shift = np.uint64(64 - bits)
    rolled = [np.full(len(w), mix(np.array([1], np.uint64))[0])]
    for k in range(1, order + 1):
        # the n-gram that ends one token earlier and is one shorter, then this token
        before = np.concatenate([rolled[0][:1], rolled[-1][:-1]]) if k > 1 else rolled[0]
        rolled.append(chain(before + np.uint64(k), w))
    return upto, [r >> shift for r in rolled], place


def _distinct(grams: list[np.ndarray], place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    every = [g[place >= max(0, k - 1)] for k, g in enumerate(grams)]
    return np.unique(np.concatenate(every), return_counts=True)


def _requests(order: int, bits: int, table_bits: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        _, grams, place = _grams(table.column("text"), order, bits)
        keys, counts = _distinct(grams, place)
        at = np.searchsorted(keys >> np.uint64(bits - table_bits), np.arange((1 << table_bits) + 1, dtype=np.uint64))
        full = np.flatnonzero(np.diff(at))
        return pa.table(
            {
                "part": pa.array(full, pa.int32()), "block": pa.array(np.full(len(full), key[0].as_py()), pa.int32()),
                "keys": pa.array([encoded(keys[at[t] : at[t + 1]]) for t in full], pa.binary()),
                "counts": pa.array([squeezed(counts[at[t] : at[t + 1]]) for t in full], pa.binary()),
            }
        )

    return run


def _answers(key: tuple, table: pa.Table) -> pa.Table:
    keys = [decoded(x) for x in table.column("keys").to_pylist()]
    counts = np.concatenate([unsqueezed(x) for x in table.column("counts").to_pylist()])
    _, inverse = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(inverse, counts)[inverse]
    cut = np.cumsum([0, *map(len, keys)])
    planes = [squeezed(total[a:b]) for a, b in zip(cut[:-1], cut[1:])]
    return pa.table({"block": table.column("block"), "part": table.column("part"), "totals": pa.array(planes, pa.binary())})


def _scores(order: int, alpha: float, bits: int):
    def elsewhere(gram: np.ndarray, valid: np.ndarray, doc: np.ndarray, keys: np.ndarray, totals: np.ndarray) -> np.ndarray:
        """Occurrences in other documents, for each token's n-gram."""
        at = np.searchsorted(keys, gram[valid])
        _, inverse, own = np.unique((doc[valid] << 32) | at, return_inverse=True, return_counts=True)
        out = np.zeros(len(gram), np.int64)
        out[valid] = totals[at] - own[inverse]
        return out

    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        upto, grams, place = _grams(docs.column("text"), order, bits)
        keys, _ = _distinct(grams, place)
        raw = [x for _, x in sorted(zip(answers.column("part").to_pylist(), answers.column("totals").to_pylist()))]
        totals = np.concatenate([np.zeros(0, np.int64), *[unsqueezed(x).astype(np.int64) for x in raw]])
        n = len(place)
        doc = np.repeat(np.arange(len(upto) - 1), np.diff(upto))
        seen = [elsewhere(g, place >= max(0, k - 1), doc, keys, totals) for k, g in enumerate(grams)]
        # contexts end one token earlier; the context of a unigram is the n-gram of order 0
        score, open_, steps = np.zeros(n), np.ones(n, bool), np.zeros(n)
        for k in range(order, 0, -1):
            there = place >= k - 1
            context = seen[0] if k == 1 else np.concatenate([[0], seen[k - 1][:-1]]) if n else seen[0]
            hit = open_ & there & (seen[k] > 0)
            score[hit] = np.log(seen[k][hit] / context[hit]) + steps[hit] * np.log(alpha)
            open_ &= ~hit
            steps += there & open_
        rest = open_
        score[rest] = steps[rest] * np.log(alpha) - np.log(np.maximum(seen[0][rest], 1))
        size = np.diff(upto)
        total = np.bincount(doc, score, len(size)) if n else np.zeros(len(size))
        backed = np.bincount(doc, steps > 0, len(size)).astype(np.int64) if n else np.zeros(len(size), np.int64)
        return pa.table({"doc_id": docs.column("doc_id"), "n_tokens": pa.array(size), "n_backed_off": pa.array(backed), "log_score": pa.array(total)})

    return run


def backoff_scores(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA) -> DataFrame:
    """One row for each row of docs: doc_id, n_tokens, n_backed_off (tokens whose longest n-gram occurs nowhere else) and log_score (natural logarithm, summed)."""
    blocks, table_bits, bits = layout(docs)
    rows = docs.select("doc_id", text_of().alias("text"))
    rows = rows.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    asked = rows.groupBy("block").applyInArrow(_requests(order, bits, table_bits), "part int, block int, keys binary, counts binary")
    told = asked.groupBy("part").applyInArrow(_answers, "block int, part int, totals binary")
    return rows.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(_scores(order, alpha, bits), f"doc_id {kind}, n_tokens long, n_backed_off long, log_score double")
