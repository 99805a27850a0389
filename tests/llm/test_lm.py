import duckdb
import numpy as np
from hypothesis import given
from hypothesis import strategies as st

from blockspectrum.llm import lm, queries
from blockspectrum.llm.sql import ORACLE


@given(st.lists(st.integers(0, 2**64 - 1), min_size=1, max_size=80))
def test_keys_round_trip(values):
    keys = np.unique(np.array(values, np.uint64))
    assert lm.decoded(lm.encoded(keys)).tolist() == keys.tolist()


def test_odd_rows_against_counts_of_strings(spark, tmp_path):
    rows = [(0, "a b c a b c a b"), (1, "a b c d"), (2, None), (3, ""), (4, " \n"), (5, "a"), (6, "zz"), (7, "b a"), (8, "a b c d"), (8, "a b c d"), (None, "c d"), (9, "q " * 30_000 + "a b c")]
    spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, block int, part int").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = con.sql(ORACLE["op1_lm_scoring"])
    got = queries.QUERIES["op1_lm_scoring"](spark, str(tmp_path)).select(*want.columns).collect()
    key = lambda r: [str(x) for x in r]
    assert sorted((list(r) for r in got), key=key) == sorted((list(r) for r in want.fetchall()), key=key)


def test_empty_table(spark):
    assert lm.backoff_scores(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_copies_are_evidence_for_each_other(spark):
    rows = [(0, "some words that stand twice"), (1, "some words that stand twice"), (2, "others that stand once here")]
    got = {r.doc_id: r for r in lm.backoff_scores(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[0].n_backed_off == got[1].n_backed_off == 0 < got[2].n_backed_off and got[0].log_score > got[2].log_score
