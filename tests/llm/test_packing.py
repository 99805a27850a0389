import random
import zlib

import numpy as np
from blockspectrum import _tokenizer_assets
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from blockspectrum.llm.common import bytes_of
from blockspectrum.llm.packing import Encoder, OpenBins, digests, pack, unit_starts

ODD = ["", None, " ", "  two  spaces ", "it's  we'll\n\nnew\tline ", "a b c　 d  e", "é à  ù", "x" * 5000, "<|endoftext|> tail<|endoftext|>", "a b", " a", "b ", "\x1c \x1f x", "\u0085 a \u0085", "1 22 333 !! ?"]


def test_unit_ids_equal_whole_text_ids():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    plain = Tokenizer.from_file(path)
    texts = ODD * 2 + ["ab " * 300 + "c"]
    ids, at = Encoder(path).encode(*bytes_of(pa.array(texts, pa.string())))
    for t, a, b in zip(texts, at[:-1], at[1:]):
        assert ids[a:b].tolist() == plain.encode(t or "", add_special_tokens=False).ids, t


def test_tables_equal_library_ids():
    import pyarrow.parquet as pq

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["text"])["text"].combine_chunks()
    ids, at = Encoder(path, kept=20_000).encode(*bytes_of(texts))
    want = Tokenizer.from_file(path).encode_batch(texts.to_pylist(), add_special_tokens=False)
    assert ids.tolist() == [x for e in want for x in e.ids] and np.diff(at).tolist() == [len(e.ids) for e in want]


def test_units_start_at_every_text():
    buf, off = bytes_of(pa.array(["", "a b", None, "", "c  d"]))
    assert unit_starts(buf, off).tolist() == [0, 1, 3]


def test_bins_hold_what_fits_and_close_the_fullest():
    bins = OpenBins(10, 2)
    assert [bins.put(x) for x in (6, 7, 3, 4, 5)] == [(0, 0), (1, 0), (1, 7), (0, 6), (2, 0)]
    bins = OpenBins(10, 2)
    got = [bins.put(x) for x in (6, 7, 8, 4, 3)]
    assert got == [(0, 0), (1, 0), (2, 0), (0, 6), (3, 0)]  # bin 1, the fullest of 0 and 1, closed for bin 2


def test_pieces_round_trip(spark):
    long = " ".join(f"w{i}" for i in range(4000))
    rows = [(i, t) for i, t in enumerate([*ODD, long, long])] + [(None, "no id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumnsRenamed({}).selectExpr("*", "1 AS piece", "2 AS ids")
    got = pack(docs, size=64, open_bins=4).collect()
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    own, bins = {}, {}
    for r in got:
        own.setdefault(r.doc_id, []).append(r)
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert len(own) == len(rows)
    for i, t in rows:
        ps = sorted(own[i], key=lambda r: r.piece)
        ids = np.concatenate([np.frombuffer(p.ids, "<u4") for p in ps]).tolist()
        assert ids == plain.encode(t or "", add_special_tokens=False).ids + [0]
        assert [p.start for p in ps] == np.cumsum([0, *[p.length for p in ps]])[:-1].tolist()
        assert all(p.length == 64 for p in ps[1:])
    for places in bins.values():
        places.sort()
        assert [o for o, _ in places] == np.cumsum([0, *[n for _, n in places]])[:-1].tolist() and sum(n for _, n in places) <= 64
    one = digests(pack(docs, size=64)).filter("doc_id = 9 AND piece = 0").first()
    assert one.ids_crc32 == zlib.crc32(np.array([*plain.encode("a b", add_special_tokens=False).ids, 0], "<u4").tobytes())


@pytest.mark.parametrize("parts", [1, 16, 64, 211])
def test_sequences_hardly_depend_on_partitions(spark, parts):
    got = pack(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").repartition(parts), digest=True).selectExpr("sequence_id", "offset", "length").collect()
    total, bins = sum(r.length for r in got), {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in bins.values():
        places.sort()
        assert [o for o, _ in places] == np.cumsum([0, *[n for _, n in places]])[:-1].tolist() and sum(n for _, n in places) <= 2048
    print(parts, len(bins), -(-total // 2048))
    assert len(bins) <= 1.02 * -(-total // 2048)


def test_best_fit_against_plain_search():
    rnd = random.Random(8)
    bins, open_, made = OpenBins(50, 5), {}, 0
    for _ in range(2000):
        n = rnd.randint(1, 50)
        to, place = bins.put(n)
        fits = [u for u in open_.values() if u + n <= 50]
        if fits:  # the fullest bin that holds the piece
            assert open_[to] == max(fits) == place
        else:
            assert to == made and place == 0
            made += 1
            if len(open_) == 5:
                del open_[next(b for b in bins.closed[::-1] if b in open_ and open_[b] == max(open_.values()))]
        open_[to] = place + n
        if open_[to] == 50:
            del open_[to]


def test_empty_table(spark):
    assert pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0
