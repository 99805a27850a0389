import hashlib
import random

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from blockspectrum.llm.exact import QuotientFilter, find_copies, repeated_fingerprints


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(0, 2**20 - 1), min_size=1, max_size=60), min_size=1, max_size=5), st.sampled_from([20, 33, 64]))
def test_filters_merge_without_loss(parts, bits):
    filters = [QuotientFilter.from_bytes(QuotientFilter.of(bits, np.array(p, np.uint64)).to_bytes()) for p in parts]
    merged = QuotientFilter.from_bytes(QuotientFilter.merged(filters).to_bytes())
    keys, counts = np.unique(np.array(sum(parts, []), np.uint64), return_counts=True)
    assert merged.keys.tolist() == keys.tolist() and merged.counts.tolist() == counts.tolist()


def test_repeated_fingerprints(spark):
    rnd = random.Random(1)
    values = [rnd.getrandbits(64) - 2**63 for _ in range(500)] + [2**63 - 1, -(2**63), 0, 0, -1, -1, -1] + [5] * 700
    df = spark.createDataFrame([(v,) for v in values], "fp long").repartition(5)
    for bits in (0, 3, 9):
        got = {r.fingerprint: r.seen for r in repeated_fingerprints(df, bits).collect()}
        assert got == {0: 2, -1: 3, 5: 700}


def test_copies_against_brute_force(spark):
    rows = [(i, random.Random(i % 7).choice("ab") * (1 + i % 5)) for i in range(60)]
    rows += [(100, None), (101, ""), (None, "aa"), (None, "only null"), (None, "only null"), (200, "long " * 100_000), (201, "long " * 100_000), (300, "twice"), (300, "twice"), (301, "é"), (302, "é")]
    docs = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, fp string, row int")
    got = find_copies(docs).collect()
    assert len(got) == len(rows)
    groups = {}
    for d, t in rows:
        groups.setdefault(hashlib.sha256((t or "").encode()).hexdigest(), []).append(d)
    seen = {}
    for r in got:
        own = groups[r.text_sha256]
        ids = [d for d in own if d is not None]
        assert r.group_size == len(own) and r.keep_id == (max(ids) if ids else None)
        seen.setdefault(r.text_sha256, []).append(r)
    for rs in seen.values():
        kept = [r for r in rs if r.kept]
        assert len(kept) == 1 and kept[0].doc_id == kept[0].keep_id


def test_empty_table(spark):
    assert find_copies(spark.createDataFrame([], "doc_id long, text string")).count() == 0
