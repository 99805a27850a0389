"""Best-fit packing of token sequences in bounded space.

Every task tokenizes its documents, cuts what is longer than a sequence and packs the pieces online: a fixed number
of bins is open, a bitset has a bit for each free space that some open bin has, and a piece goes to the bin whose free
space is the least that holds it. When a piece fits nowhere and no bin is left to open, the fullest bin closes and its
pieces go out. So a task's memory is bounded by its open bins and one batch, and a task that is run anew packs alike.

The pieces of the bins that are still open at a task's end come out marked. They are packed again, those of about
GROUP_BINS bins of all tasks together, by best fit from the longest on; only their numbers and lengths move for that. How
many sequences there are thus hardly depends on how the table is cut.

Tokenizing goes by units: a text is cut before each lone space (one that stands between two characters that are not
white space), where the pre-tokenizer always starts a new token. Each unit that a worker has not met is tokenized once by
the library and then looked up by its 64-bit hash; the rest is array work. A worker keeps at most KEPT_UNITS units, so the
chance that any two of them share a hash is below 3 * 10^-8 for each million units it meets.

Nulls: a null text is empty and gives one piece that holds the end id alone. A null doc_id passes through. Repeated
rows are packed each for itself. Very long texts become many full pieces, the first of which may be shorter. An empty
table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bytes_of, materialize, pieces, span_hash

VOCABULARY = "byte_bpe_50k.json"
OPEN_BINS = 256
#: Units kept by a worker before it starts afresh; bounds its memory.
KEPT_UNITS = 1_000_000
LEADS = np.array([0xC2, 0xE1, 0xE2, 0xE3], np.uint8)


def unit_starts(buf: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Where units start: at each text's first byte and at each lone space inside a text."""
    n = len(buf)
    plain = ~((buf == 0x20) | ((buf >= 9) & (buf <= 13)) | ((buf >= 0x1C) & (buf <= 0x1F)))
    space = np.flatnonzero(buf == 0x20)
    space = space[(space > 0) & (space < n - 1)]
    ok = plain[space - 1] & plain[space + 1]
    # characters outside ASCII that may be white space all begin with one of four bytes
    if np.isin(buf, LEADS).any():
        ok &= ~np.isin(buf[space + 1], LEADS)
        ok &= ~(buf[space - 2] == 0xC2) & ~np.isin(buf[space - 3], LEADS[1:])
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    space = space[ok]
    space = space[~edge[space] & ~edge[space + 1]]  # a space at a text's edge isn't lone
    mark = np.zeros(n, bool)
    mark[space] = True
    mark[off[:-1][off[:-1] < np.concatenate([off[1:]])]] = True
    return np.flatnonzero(mark)


def ranks_of(vocabulary: dict) -> dict[bytes, int]:
    """Rank of each byte string of a byte-level vocabulary whose ids follow its merges."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letter = {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in plain)}
    back = {c: b for b, c in letter.items()}
    model = vocabulary["model"]
    for i, pair in enumerate(model["merges"]):
        assert model["vocab"]["".join(pair if isinstance(pair, list) else pair.split(" "))] == 256 + i, "ids don't follow merges"
    special = {t["content"] for t in vocabulary["added_tokens"]}
    return {bytes(back[c] for c in t): i for t, i in model["vocab"].items() if t not in special}


class Encoder:
    """Token ids of whole texts; remembers units.

    New units that begin with a space are tokenized in one run, since their own spaces keep them apart; the lengths of the
    tokens tell where each ends. A text's first unit, and one with a special token's name in it, is tokenized by itself.
    The run uses a second library over the same vocabulary, several times as fast; tests hold it to the first.
    """

    def __init__(self, path: str, kept: int = KEPT_UNITS):
        import json

        import tiktoken
        from blockspectrum._tokenizer_assets import PATTERN
        from tokenizers import Tokenizer

        self.tokenizer, self.kept = Tokenizer.from_file(path), kept
        with open(path) as f:
            vocabulary = json.load(f)
        ranks = ranks_of(vocabulary)
        self.special = [t["content"].encode() for t in vocabulary["added_tokens"]]
        self.run = tiktoken.Encoding("units", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.bytes = np.zeros(max(ranks.values()) + 1, np.int64)
        self.bytes[list(ranks.values())] = [len(k) for k in ranks]
        self.clear()

    def clear(self) -> None:
        self.slot: dict[int, int] = {}
        self.ids, self.used = np.zeros(1 << 16, np.uint32), 0
        self.first, self.count = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _alone(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        got = [e.ids for e in self.tokenizer.encode_batch(texts, add_special_tokens=False)]
        return np.array([x for g in got for x in g], np.uint32), np.fromiter(map(len, got), np.int64, len(got))

    def _keep(self, flat: np.ndarray, count: np.ndarray) -> np.ndarray:
        """Slots of new units."""
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.used : self.used + len(flat)] = flat
        slots = len(self.first) + np.arange(len(count))
        self.first = np.concatenate([self.first, self.used + np.cumsum(count) - count])
        self.count = np.concatenate([self.count, count])
        self.used += len(flat)
        return slots

    def _learn(self, buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        slots = np.zeros(len(start), np.int64)
        spaced = buf[start] == 0x20
        spaced[spaced] = (end - start)[spaced] > 1
        size = (end - start)[spaced]
        upto = np.cumsum(size)
        joined = buf[np.repeat(start[spaced] - upto + size, size) + np.arange(upto[-1] if len(upto) else 0)].tobytes()
        if any(s in joined for s in self.special):
            raw = buf.tobytes()
            spaced &= ~np.array([any(s in raw[a:b] for s in self.special) for a, b in zip(start, end)])
            size = (end - start)[spaced]
            upto = np.cumsum(size)
            joined = b"".join(raw[a:b] for a, b in zip(start[spaced], end[spaced]))
        if len(size):
            flat = np.array(self.run(joined.decode()), np.uint32)
            ends = np.searchsorted(np.cumsum(self.bytes[flat]), upto) + 1
            slots[spaced] = self._keep(flat, np.diff(ends, prepend=0))
        rest = np.flatnonzero(~spaced)
        if len(rest):
            slots[rest] = self._keep(*self._alone([buf[start[k] : end[k]].tobytes().decode() for k in rest]))
        return slots

    def encode(self, buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids, and each text's start among them (one more at the end)."""
        start = unit_starts(buf, off)
        end = np.append(start[1:], len(buf))
        uniq, at, inv = np.unique(span_hash(buf, start, end), return_index=True, return_inverse=True)
        if len(self.slot) + len(uniq) > self.kept:
            self.clear()
        get, keys = self.slot.get, uniq.tolist()
        slots = np.array([get(k, -1) for k in keys], np.int64)
        new = np.flatnonzero(slots < 0)
        if len(new):
            slots[new] = self._learn(buf, start[at[new]], end[at[new]])
            self.slot.update(zip(uniq[new].tolist(), slots[new].tolist()))
        unit = slots[inv]
        count = self.count[unit]
        upto = np.concatenate([[0], np.cumsum(count)])
        ids = self.ids[np.repeat(self.first[unit] - upto[:-1], count) + np.arange(upto[-1])]
        return ids, upto[np.searchsorted(start, off)]


_ENCODERS: dict[str, Encoder] = {}


def encoder_of(path: str) -> Encoder:
    """One encoder for each Python worker: what a task has learnt about units serves the next."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


class OpenBins:
    """Online best fit over a fixed number of open bins."""

    def __init__(self, size: int, most: int):
        self.size, self.most, self.n, self.made = size, most, 0, 0
        self.closed: list[int] = []
        self.free = 0  # bit f: some open bin has f free
        self.bins: list[list[tuple[int, int]]] = [[] for _ in range(size + 1)]  # by free space: (bin, used)

    def _open(self, number: int, used: int) -> None:
        left = self.size - used
        if left:
            self.bins[left].append((number, used))
            self.free |= 1 << left
            self.n += 1
        else:
            self.closed.append(number)

    def _take(self, left: int) -> tuple[int, int]:
        got = self.bins[left].pop()
        if not self.bins[left]:
            self.free ^= 1 << left
        self.n -= 1
        return got

    def put(self, length: int) -> tuple[int, int]:
        """Number of the bin that gets the piece, and the piece's place there."""
        fits = self.free >> length
        if fits:
            number, used = self._take(length + (fits & -fits).bit_length() - 1)
        else:
            if self.n >= self.most:
                self.closed.append(self._take((self.free & -self.free).bit_length() - 1)[0])  # the fullest closes
            number, used = self.made, 0
            self.made += 1
        self._open(number, used + length)
        return number, used


#: Open bins of all tasks that are packed anew together.
GROUP_BINS = 4096


def _again(size: int):
    """New bin and place for each of the pieces (row, length)."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        row, length = table.column("row").to_numpy(), table.column("length").to_numpy()
        order = np.lexsort((row, -length))
        bins = OpenBins(size, len(row) + 1)
        to = [bins.put(int(n)) for n in length[order]]
        first = (1 << 62) | key[0].as_py() << 32
        return pa.table({"a_row": pa.array(row[order]), "a_sequence": pa.array([first + b for b, _ in to], pa.int64()), "a_offset": pa.array([o for _, o in to], pa.int64())})

    return run


def pack(docs: DataFrame, vocabulary: str | None = None, size: int = 2048, open_bins: int = OPEN_BINS, end_id: int = 0, digest: bool = False) -> DataFrame:
    """One row for each piece: doc_id, its number, its start in the document, its length, its ids (little-endian, 32 bits each; with digest only their CRC-32 as ids_crc32), and its sequence and place there."""
    if vocabulary is None:
        from blockspectrum import _tokenizer_assets

        vocabulary = _tokenizer_assets.path(VOCABULARY)
    rows = docs.select("doc_id", "text")
    ids_name, ids_kind = ("ids_crc32", pa.int64()) if digest else ("ids", pa.binary())
    names = ["piece", "start", "length", ids_name, "sequence_id", "offset", "row", "open"]
    kinds = [pa.int32(), pa.int64(), pa.int64(), ids_kind, pa.int64(), pa.int64(), pa.int64(), pa.bool_()]
    schema = f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, piece int, start long, length long, {ids_name} {'long' if digest else 'binary'}, sequence_id long, offset long, row long, open boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encoder, bins, base, row = encoder_of(vocabulary), OpenBins(size, open_bins), TaskContext.get().partitionId() << 40, 0
        held: dict[int, list[tuple]] = {}  # pieces of open bins, with their doc_id
        kind = None

        def rows_of(numbers: list[int], still: bool) -> pa.RecordBatch:
            got = [(*r, still) for b in numbers for r in held.pop(b, ())]
            return pa.RecordBatch.from_arrays([pa.array([r[k] for r in got], t) for k, t in enumerate([kind, *kinds])], ["doc_id", *names])

        for batch in batches:
            kind = batch.schema.field(0).type
            for i, j in pieces(batch.column(1)):
                buf, off = bytes_of(batch.column(1).slice(i, j - i))
                ids, at = encoder.encode(buf, off)
                for doc, a, b in zip(batch.column(0).slice(i, j - i).to_pylist(), at[:-1].tolist(), at[1:].tolist()):
                    own = np.append(ids[a:b], np.uint32(end_id)).astype("<u4")
                    start, number = 0, 0
                    while start < len(own):
                        stop = start + ((len(own) - start) % size or size)
                        to, place = bins.put(stop - start)
                        raw = own[start:stop].tobytes()
                        held.setdefault(to, []).append((doc, number, start, stop - start, zlib.crc32(raw) if digest else raw, base + to, place, base + row))
                        start, number, row = stop, number + 1, row + 1
                if bins.closed:
                    yield rows_of(bins.closed, False)
                    bins.closed = []
        if held:
            yield rows_of(list(held), True)

    first = materialize(rows.mapInArrow(run, schema))
    closed, left = first.filter("NOT open"), first.filter("open")
    total = left.agg(F.coalesce(F.sum("length"), F.lit(0))).first()[0]
    groups = max(1, round(total / (GROUP_BINS * size)))
    dealt = left.select("row", "length", F.pmod(F.xxhash64("sequence_id"), F.lit(groups)).alias("part"))
    anew = dealt.groupBy("part").applyInArrow(_again(size), "a_row long, a_sequence long, a_offset long")
    moved = left.drop("sequence_id", "offset").join(anew, F.col("row") == F.col("a_row")).withColumnsRenamed({"a_sequence": "sequence_id", "a_offset": "offset"})
    columns = ["doc_id", *names[:-2]]
    return closed.select(columns).unionByName(moved.select(columns))


def digests(packed: DataFrame) -> DataFrame:
    crc = F.col("ids_crc32") if "ids_crc32" in packed.columns else F.crc32("ids").alias("ids_crc32")
    return packed.select("doc_id", "piece", "start", "length", crc, "sequence_id", "offset")
