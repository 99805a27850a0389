import hashlib
import re

import pyarrow.parquet as pq

from blockspectrum.llm import secrets

KINDS = {
    "assign": (re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I), 2, 12),
    "access": (re.compile(r"AKIA[A-Z0-9]+"), 0, 18),
    "hex": (re.compile(r"[0-9a-f]+"), 0, 16),
}
PLANTED = "Zq8Rk2LmX0vB9tYw4HsN7pQe"
ODD = [
    "", None, 'token = "abcdefghijkl"', "token=secret:abcdefghijklmnop", "API_KEY : 'x1y2z3x1y2z3' password=short passwd:0123456789ab", "AKIAABCDEFGHIJKLMN AKIAAKIASHORT xAKIA0123456789ABCD",
    "deadbeef" * 4 + " é😀 " + "0123456789abcdef", "😀secret= " + "a" * 50, "é" * 30_000 + "token=abcdefabcdefabcdef", f"see {PLANTED} here", "an_ordinary_identifier_name and anotherOrdinaryIdentifierName2",
    "ſecret=abcdefabcdef12 toKen=abcdefabcdef12", "a" * 15 + "g" + "b" * 16, "token\n=abcdefabcdef12",
]


def plain(text):
    out = []
    for rank, (kind, (pattern, group, least)) in enumerate(KINDS.items()):
        for m in re.finditer(pattern, text or ""):
            if kind == "assign" and "ſ" in m.group(1):
                continue
            if len(m.group(group)) >= least:
                out.append((m.start(), rank, m.end(), kind))
    return sorted(out)


def test_base_spans_against_brute_force(spark):
    texts = ODD + pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["text"])["text"].to_pylist()
    rows = list(enumerate(texts)) + [(None, "token=abcdefabcdef12")] * 2
    docs = spark.createDataFrame([(*r, "c", 1) for r in rows], "doc_id long, text string, candidate string, start int")
    got = secrets.report(secrets.find_secrets(docs)).collect()
    assert len(got) == len(rows)
    for r in got:
        want = plain(texts[r.doc_id] if r.doc_id is not None else "token=abcdefabcdef12")
        said = ",".join(f"{k}:{a}:{b}" for a, _, b, k in want)
        assert r.base_sha256 == hashlib.sha256(said.encode()).hexdigest(), (r.doc_id, said, r.spans)
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x[3] == k for x in want) for k in KINDS)
        assert {s for s in r.spans.split(",") if not s.startswith("random")} == set(said.split(",")) or not said
    by = {r.doc_id: r.spans for r in got}
    assert by[9] == f"random:4:{4 + len(PLANTED)}" and by[10] == ""


def test_models_tell_random_from_ordinary(spark):
    docs = spark.createDataFrame([(1, "plain words for the ordinary side of the sample, with nothing to hide " * 20)], "doc_id long, text string")
    table = secrets.ratios(secrets.samples(secrets.scan(docs), docs))
    words = spark.createDataFrame([("x9Kd82nQ0zLw71Vb",), ("8f3a9c0d17e6b2a4",), ("ordinary_plain_words",), ("nothingToHideHere",)], "v string")
    a, b, c, d = (r[0] for r in words.select(secrets.mean_ratio(words.v, table)).collect())
    assert min(a, b) > secrets.THRESHOLD > max(c, d)


def test_likelihood_alone_decides_on_runs_and_on_what_base_spans_leave_of_them(spark):
    keys = ["x9Kd82nQ0zLw71Vb", "Zq8RkLmXvB9t", "ZqKRkLmXvBWtYwQHsNxpQe", "QZXKVWJPBGFM"]
    head, tail = "Zq8Rk2LmX0vB", "YwQHsNxpQeKv"
    plainly = ["internationalization", "state-of-the-art", "170000000000012", "2024-01-15T10", "-" * 30, "_" * 12, "=" * 20, "anotherOrdinaryName"]
    texts = [f"see {k} here" for k in keys] + [f"({head}0123456789abcdef{tail})"] + [f"see {w} here" for w in plainly]
    prose = pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["text"])["text"].to_pylist()
    docs = spark.createDataFrame(list(enumerate(texts + prose)), "doc_id long, text string")
    by = {r.doc_id: r.spans for r in secrets.report(secrets.find_secrets(docs)).collect()}
    assert [by[i] for i in range(len(keys))] == [f"random:4:{4 + len(k)}" for k in keys]
    assert by[len(keys)] == "random:1:13,hex:13:29,random:29:41"
    assert all(by[i] == "" for i in range(len(keys) + 1, len(texts))), by


def test_held_out_precision_and_recall(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = secrets.held_out(secrets.samples(secrets.scan(docs), docs))
    assert got["precision"] > 0.995 and got["recall"] > 0.9 and got["least_evidence"] <= secrets.EVIDENCE, got
    print(got)


def test_drawn_shares_follow_their_bounds(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    n = docs.filter(secrets._drawn([docs.doc_id, docs.text], 500, docs.count())).count()
    assert 350 < n < 650


def test_empty_table(spark):
    assert secrets.find_secrets(spark.createDataFrame([], "doc_id long, text string")).count() == 0
