"""Queries that time something, run to their end on small tables."""

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"


def test_overlap_ratio_gives_its_row(spark):
    (r,) = entry.queries()["overlap_ratio"](spark, D).collect()
    assert r.planes > 0 and r.train_per_s > 0 and r.codec_per_s > 0 and abs(r.ratio - r.codec_per_s / r.train_per_s) < 1e-3 * max(1, r.ratio)
