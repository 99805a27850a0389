"""Quality rules, line removal and mixing: edge cases, and the SQL twins on odd rows."""

import duckdb
import pytest

from blockspectrum.llm import lines, mixing, near, quality, queries
from blockspectrum.llm.sql import ORACLE

BOILER = "All rights reserved\nDo not copy this\nContact us for details"
ODD = [
    (0, f"start here\n{BOILER}\nend", "en", "a"), (1, f"{BOILER}\nmore", "en", "b"), (2, None, None, None), (3, "", "de", "a"), (4, "\n\n\n\n", "en", None),
    (5, "one two three " * 200, "en", "a"), (6, "word " * 3 + "# $ % <>", "en", "a"), (7, "same\nsame\nsame\nsame\nsame", "en", "b"), (8, "é à\tü x\r\n ÀÉ", "fr", "b"),
    (9, " ".join(f"w{i % 97}" for i in range(3000)), "en", "c"), (10, "\n".join(f"line number {i}" for i in range(80)), "en", "c"), (10, "\n".join(f"line number {i}" for i in range(80)), "en", "c"),
    (11, "UPPER CASE WORDS!! " * 40, "en", "c"), (None, f"x\n{BOILER}", "en", "c"), (12, "x" * 20000, "en", "z"),
]


@pytest.fixture(scope="module")
def sf(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("odd")
    spark.createDataFrame([(*r, 5) for r in ODD], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{at}/documents.parquet")
    spark.createDataFrame([(*r, 5) for r in dict.fromkeys(ODD)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{at}/once/documents.parquet")
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{at}/none/documents.parquet")
    return str(at)


@pytest.mark.parametrize("name", ["op3_mix_sources", "op5_quality_rules", "op7_line_dedup"])
def test_twins_agree_on_odd_rows(spark, sf, name):
    at = f"{sf}/once" if name.startswith("op3") else sf  # repeated rows are mixed alike, which ranks of single rows cannot say
    got = queries.QUERIES[name](spark, at)
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{at}/documents.parquet/*.parquet'")
    want = con.sql(ORACLE[name])
    key = lambda r: [str(x) for x in r]
    assert sorted(([r[c] for c in want.columns] for r in got.collect()), key=key) == sorted((list(r) for r in want.fetchall()), key=key)
    assert queries.QUERIES[name](spark, f"{sf}/none").count() == 0


def test_later_passages_go(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {r.doc_id: r for r in lines.without_repeats(docs).filter("doc_id < 2 OR doc_id = 7 OR doc_id IS NULL").collect()}
    assert kept[0].text.endswith(f"{BOILER}\nend") and kept[1].text == "more" and kept[None].text == "x" and kept[7].text == "same"
    assert kept[1].n_chars == 4


OWN_NAMES = (
    "g_lang", "g_source", "share", "bin", "fence_symbol", "fence_upper", "q_h", "q_kept", "q_n_words", "q_symbol", "q_base_failed", "own", "l_id", "l_text", "l_all", "l_gone", "l_kept", "l_pos", "l_window",
    "l_n_lines", "g_id", "g_hash", "g_n", "stays", "o_hash", "set_key", "class_key", "best", "k", "m_place", "m_id", "m_source", "m_target", "m_size", "m_copies", "m_copy", "m_last",
)


def test_stages_return_callers_values_of_their_own_names(spark, sf):
    docs = spark.read.parquet(f"{sf}/once/documents.parquet").selectExpr("*", *[f"{k} + coalesce(doc_id, 99) AS `{c}`" for k, c in enumerate(OWN_NAMES)], "1 AS `a.b`", "2 AS `c``d`")
    for f in (quality.keep_good, lines.without_repeats, mixing.mixed, near.one_of_each):
        got = f(docs)
        assert got.columns == docs.columns
        rows = got.collect()
        assert rows and all(r[c] == k + (99 if r.doc_id is None else r.doc_id) for r in rows for k, c in enumerate(OWN_NAMES)), f
        assert all(r["a.b"] == 1 and r["c`d"] == 2 for r in rows)


def test_added_columns_take_the_place_of_the_callers(spark, sf):
    docs = spark.read.parquet(f"{sf}/once/documents.parquet").selectExpr("*", "'x' AS q_kept", "'x' AS l_kept", "'x' AS M_SIZE", "'y' AS g_lang")
    j, ls, m = quality.judge(docs), lines.dedup_lines(docs), mixing.mix_sources(docs)
    assert j.columns.count("q_kept") == 1 and dict(j.dtypes)["q_kept"] == "boolean" and {r.g_lang for r in j.collect()} == {"y"}
    assert ls.columns.count("l_kept") == 1 and {r.l_kept for r in ls.collect()} != {"x"}
    assert dict(m.dtypes)["m_size"] == "bigint" and "M_SIZE" not in m.columns and m.count() == docs.count()


def test_sketches_merge(spark, sf):
    m = quality.measure(spark.read.parquet(f"{sf}/documents.parquet")).drop("text").cache()
    halves = quality.sketch(m.filter("doc_id % 2 = 0")).unionByName(quality.sketch(m.filter("doc_id IS NULL OR doc_id % 2 = 1")))
    order = lambda d: sorted(map(str, d.collect()))
    assert order(quality.merge(halves, "g_lang", "g_source")) == order(quality.sketch(m).select("g_lang", "g_source", "share", "bin", "n"))


@pytest.mark.parametrize("rank", [500, 900, 960, 999])
def test_quantiles_of_sketches_are_exact_in_rank_and_near_in_value(spark, rank):
    m = quality.measure(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).drop("text")
    exact = {"symbol": ("q_n_symbols", "q_word_chars"), "dup_line": ("q_n_dup_lines", "q_n_lines"), "repeat": ("q_n_repeat_words", "q_n_words"), "upper": ("q_n_upper", "q_word_chars")}
    rows = m.collect()
    got = {(r.g_lang, r.share): r.top for r in quality.quantiles(quality.merge(quality.sketch(m), "g_lang"), "g_lang", rank=rank).collect()}
    for share, (part, whole) in exact.items():
        for lang in {r.lang for r in rows}:
            v = sorted(r[part] / max(1, r[whole]) for r in rows if r.lang == lang)
            want = v[-(-rank * len(v) // 1000) - 1]
            top = quality.bucket_top(got[lang, share])
            assert want <= top * (1 + 1e-9) and top <= want * quality.GROWTH * (1 + 1e-9), (share, lang)


def test_every_share_has_fences_that_follow_its_group(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    rows = quality.judge(docs, columns=["doc_id"]).select(*[f"q_fence_{s}" for s in quality.SHARES]).distinct().collect()
    for k, s in enumerate(quality.SHARES):
        assert len({r[k] for r in rows}) > 5, s


def test_mix_reaches_targets(spark):
    rows = [(i, "w " * (1 + i % 7), f"s{i % 4}" if i % 9 else None) for i in range(3000)]
    x = mixing.mix_sources(spark.createDataFrame(rows, "doc_id long, text string, source string"))
    per = x.selectExpr("*", "m_copies * m_size AS taken").groupBy("source").agg({"taken": "sum", "m_target": "max", "m_source_size": "max", "m_copies": "max"}).collect()
    assert abs(sum(r["max(m_target)"] for r in per) - 1.5 * sum(r["max(m_source_size)"] for r in per)) < 1e-6
    for r in per:
        assert abs(r["sum(taken)"] - r["max(m_target)"]) <= 8 and r["max(m_copies)"] <= 2
