"""The pipeline against the same steps done plainly in Python, and on odd tables."""

import hashlib
import math
import re
from collections import Counter

import numpy as np
from blockspectrum import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
DIR = "/root/testdata/sf0.001"


def stage(spark, k, docs):
    return corpus_pipeline.STAGES[k][1](spark, docs, DIR)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DIR}/documents.parquet")


def plain_lines(rows):
    seen, gone = {}, {}
    for r in sorted(rows, key=lambda r: r.doc_id):
        ls = r.text.split("\n")
        for p in range(len(ls) - 2):
            w = tuple(ls[p : p + 3])
            if not WORDS.search("".join(w)):
                continue
            if w in seen:
                gone.setdefault(r.doc_id, set()).update((p, p + 1, p + 2))
            seen[w] = 1
    return {r.doc_id: "\n".join(s for p, s in enumerate(r.text.split("\n")) if p not in gone.get(r.doc_id, ())) for r in rows}


def plain_quality(rows):
    """Documents within the base rule and the 0.96 quantiles of the buckets (2 % wide) of their group, language or all."""
    bucket = lambda part, whole: math.ceil(math.log(part / whole) / math.log(1.02)) if part else -1_000_000
    shares, good = {}, set()
    for r in rows:
        w = WORDS.findall(r.text)
        rep = Counter(zip(w, w[1:], w[2:]))
        covered = len({p + k for p in range(len(w) - 2) if rep[tuple(w[p : p + 3])] > 1 for k in range(3)})
        ls, chars = [x for x in r.text.split("\n") if WORDS.search(x)], sum(map(len, w))
        symbols, upper = (len(re.findall(p, r.text)) for p in (r"[#*$%&|<>]", r"[A-ZÀ-ÖØ-Þ]"))
        shares[r.doc_id] = (bucket(symbols, chars), bucket(len(ls) - len(set(ls)), len(ls)), bucket(covered, len(w)), bucket(upper, chars))
        if len(w) >= 50 and 2 * covered <= len(w):
            good.add(r.doc_id)
    for k in range(4):
        groups = {}
        for r in rows:
            for key in ((r.lang, r.source), (r.lang,), ()):
                groups.setdefault(key, []).append(shares[r.doc_id][k])
        top = {key: sorted(v)[-(-960 * len(v) // 1000) - 1] for key, v in groups.items()}
        for r in rows:
            key = next(x for x in ((r.lang, r.source), (r.lang,), ()) if len(groups[x]) >= 50 or not x)
            if shares[r.doc_id][k] > top[key]:
                good.discard(r.doc_id)
    return good


def plain_near(texts):
    def bag(t):
        w = WORDS.findall(t)
        return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()

    ids = sorted(texts)
    bags = {d: bag(texts[d]) for d in ids}
    root = {d: d for d in ids}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            x, y = bags[a], bags[b]
            if x == y or (x and y and 5 * len(x & y) >= 4 * len(x | y)):
                ra, rb = sorted((find(a), find(b)))
                root[rb] = ra
    return {d for d in ids if find(d) == d}


def plain_mix(rows):
    sizes = [(r.source, hashlib.md5(str(r.doc_id).encode()).hexdigest(), r.doc_id, len(WORDS.findall(r.text))) for r in rows]
    per = Counter()
    for s, _, _, n in sizes:
        per[s] += n
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(sorted(per))}
    target, left = dict.fromkeys(per, 0.0), 1.5 * sum(per.values())
    while left > 1e-6:
        room = [s for s in per if target[s] < 2 * per[s] - 1e-9]
        share = {s: left * weight[s] / sum(weight[x] for x in room) for s in room}
        for s in room:
            target[s] = min(2 * per[s], target[s] + share[s])
        left = 1.5 * sum(per.values()) - sum(target.values())
    line = []
    for s in per:
        upto = 0
        for epoch in (0, 1):
            for x in sorted(x for x in sizes if x[0] == s):
                upto += x[3]
                line.append((upto / target[s], s, epoch, x[1], x[2], x[3]))
    total, out, budget = 0, Counter(), 1.5 * sum(per.values())
    for _, _, _, _, d, n in sorted(line):
        total += n
        if total <= budget + 1e-6:
            out[d] += 1
    return out, target, sizes


def test_stages_against_plain_python(spark, docs):
    kept = stage(spark, 0, docs).cache()
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert {r.doc_id for r in kept.collect()} == plain_quality(docs.collect())
    lined = stage(spark, 1, kept).cache()
    assert {r.doc_id: r.text for r in lined.collect()} == plain_lines(kept.collect())
    single = stage(spark, 2, lined).cache()
    assert sorted(r.doc_id for r in single.collect()) == sorted(plain_near({r.doc_id: r.text for r in lined.collect()}))
    mixed = stage(spark, 3, single).cache()
    want, target, sizes = plain_mix(single.collect())
    got = Counter(r.doc_id for r in mixed.collect())
    differ = sum(abs(got[d] - want[d]) for d in {*got, *want})
    assert differ <= 2, differ  # sums in another order may move the last copies
    packed = stage(spark, 4, mixed).collect()
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    total = sum(len(plain.encode(r.text or "", add_special_tokens=False).ids) + 1 for r in mixed.collect())
    assert sum(r.length for r in packed) == total
    assert len({r.sequence_id for r in packed}) <= 1.1 * total / 2048 + 2


def test_run_on_odd_tables(spark, docs, tmp_path):
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", None, 0), (2, "a b c", None, "s", 5), (2, "a b c", None, "s", 5), (3, "\n\n", "en", "s", 2)], docs.schema)
    wide = docs.limit(40).unionByName(odd).selectExpr("*", "1 AS kept", "'z' AS set_key", "2 AS tile", "3 AS m_size", "4 AS l_kept", "5 AS q_kept", "6 AS o_hash")
    wide.write.parquet(f"{tmp_path}/odd/documents.parquet")
    docs.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    assert corpus_pipeline.run(spark, f"{tmp_path}/odd").count() > 0
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
    x = spark.read.parquet(f"{tmp_path}/odd/documents.parquet")
    for k in range(4):
        x = stage(spark, k, x)
        assert x.columns == wide.columns
    np.testing.assert_equal(len(corpus_pipeline.STAGES), 5)
