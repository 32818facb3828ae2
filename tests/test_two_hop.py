"""The registered two-hop query has no size limit."""

import __spark_entry__ as entry


def test_closure_beyond_the_guard(spark, tmp_path):
    turns = [(1, t) for t in range(60)] + [(2, t) for t in range(3)]
    spark.createDataFrame(turns, "conv_id long, turn long").write.parquet(f"{tmp_path}/conversations.parquet")
    found = entry.queries()["cc_two_hop"](spark, str(tmp_path)).collect()
    assert {tuple(r) for r in found} == {(c * 100 + t, c * 100) for c, t in turns}
