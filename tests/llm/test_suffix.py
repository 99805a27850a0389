import hashlib
import random

import numpy as np
import pyarrow.parquet as pq
import pytest

from blockspectrum.llm import suffix


def brute(rows, length):
    """Result rows by counting every string."""
    seen = {}
    raws = [(t or "").encode() for _, t in rows]
    for i, raw in enumerate(raws):
        for p in range(len(raw) - length + 1):
            seen.setdefault(raw[p : p + length], []).append(0)
    out = []
    for (d, _), raw in zip(rows, raws):
        gone = np.zeros(len(raw) + 1, bool)
        for p in range(len(raw) - length + 1):
            if len(seen[raw[p : p + length]]) > 1:
                gone[p : p + length] = True
        edges = np.diff(gone[:-1].astype(int), prepend=0, append=0) if len(raw) else np.zeros(1)
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        out.append((str(d), len(raw), int(gone.sum()), int((edges == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def check(spark, rows, length, gram):
    docs = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, k1 int, runs int")
    got = suffix.report(suffix.without_repeats(docs, length=length, gram=gram)).collect()
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == brute(rows, length)


@pytest.mark.parametrize("seed", range(4))
def test_orders_of_suffixes(seed):
    rnd = np.random.default_rng(seed)
    buf = rnd.integers(0, [2, 3, 256, 5][seed], 600).astype(np.uint8)
    if seed == 3:
        buf[100:300] = 4
    buf[400:500] = buf[20:120]
    sa = suffix.SuffixArray(buf, 64)
    raw = buf.tobytes() + b"\0" * 72
    assert [raw[i : i + 64] for i in sa.order] == sorted(raw[i : i + 64] for i in range(600)) and sorted(sa.order) == list(range(600))
    assert sa.shared(np.array([400, 20, 1]), np.array([20, 400, 1])).tolist() == [True, True, True]


def test_equal_strings_have_equal_anchors_and_every_string_one_run():
    rnd = np.random.default_rng(1)
    a = rnd.integers(97, 123, 3000).astype(np.uint8)
    b = np.concatenate([rnd.integers(97, 123, 777).astype(np.uint8), a[1000:1100], rnd.integers(97, 123, 50).astype(np.uint8)])
    doc, start, count, anchor, _, tied = suffix.window_runs(np.concatenate([a, b, a[:50]]), np.array([0, 3000, 3927, 3977]), 96, 32)
    of = {int(p): int(h) for s, c, h in zip(start, count, anchor) for p in range(s, s + c)}
    assert sorted(of) == [*range(3000 - 95), *range(3000, 3927 - 95)] and count.sum() == len(of) and set(doc) == {0, 1}
    assert not tied.any() and suffix.window_runs(np.full(300, 7, np.uint8), np.array([0, 300]), 96, 32)[5].all()
    assert [of[1000 + k] for k in range(5)] == [of[3777 + k] for k in range(5)]


def test_against_brute_force(spark):
    rnd = random.Random(4)
    word = lambda: "".join(rnd.choice("abcdé") for _ in range(rnd.randint(1, 6)))
    text = lambda n: " ".join(word() for _ in range(n))
    shared, other = text(40), text(30)
    rows = [(i, text(rnd.randint(0, 60)) + rnd.choice(["", shared, other, shared[10:], other + " " + shared]) + text(rnd.randint(0, 30))) for i in range(60)]
    rows += [(100, "x" * 500), (101, "ab" * 300), (102, "x" * 90 + "y"), (103, None), (104, ""), (105, shared), (106, shared), (106, shared), (None, shared + "!"), (107, "\0" * 300), (108, shared + shared), (109, "q" * 95), (110, "q" * 96 + text(9))]
    check(spark, rows, 96, 32)


def test_long_texts_are_read_in_segments(spark, monkeypatch):
    rnd = random.Random(9)
    text = lambda n: "".join(rnd.choice("abcdefgh ") for _ in range(n))
    shared = text(300)
    monkeypatch.setattr(suffix, "SEGMENT", 1000)
    buf = np.frombuffer((text(3000) + shared + text(2500) + shared + "z" * 400).encode(), np.uint8)
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([2]), pa.array([buf.tobytes().decode()])], ["k1", "k2", "text"])
    got = [r for b in suffix._all_runs(96, 32)(iter([batch])) for r in b.to_pylist()]
    _, start, count, anchor, *_ = suffix.window_runs(buf, np.array([0, len(buf)]), 96, 32)
    spread = lambda rows: {p: h for s, c, h in rows for p in range(s, s + c)}
    assert spread((r["pos"], r["size"] - 95, r["anchor"]) for r in got) == spread(zip(start.tolist(), count.tolist(), anchor.view(np.int64).tolist()))


def test_documents_table_against_brute_force(spark):
    t = pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    check(spark, [(r["doc_id"], r["text"]) for r in t], 400, 256)


def test_empty_table(spark):
    assert suffix.without_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_shared_strings_shorter_than_removed_ones(spark):
    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abcdé") for _ in range(rnd.randint(1, 6)))
    text = lambda n: " ".join(word() for _ in range(n))
    long, short = text(40), text(18)
    rows = [(i, text(rnd.randint(0, 60)) + rnd.choice(["", long, short, long[30:], short + " " + long]) + text(rnd.randint(0, 30))) for i in range(80)]
    rows += [(100, "x" * 500), (101, "ab" * 300), (102, None), (103, ""), (104, short), (105, short), (106, long), (107, long + "!"), (108, short + short), (109, "q" * 70), (110, "z" * 95)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = suffix.report(suffix.without_repeats(docs, length=96, gram=32, seek=64)).collect()
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == brute(rows, 96)
    assert sorted((str(r.doc_id), r.n_shared) for r in got) == [(d, gone) for d, _, gone, *_ in brute(rows, 64)]


def test_query_of_a_table_against_brute_force(spark):
    t = pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    rows = [(r["doc_id"], r["text"]) for r in t]
    from blockspectrum.llm.queries import op4_suffix_dedup

    got = op4_suffix_dedup(spark, "/root/testdata/sf0.001").collect()
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == brute(rows, 400)
    assert sorted((str(r.doc_id), r.n_shared) for r in got) == [(d, gone) for d, _, gone, *_ in brute(rows, 256)]
