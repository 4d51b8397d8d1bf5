from __future__ import annotations

import os

from hubspan import scratch


def test_stored_tables_are_shared_and_cleared(spark):
    first = scratch.mark()
    df = scratch.stored(spark.range(10).selectExpr("id", "id * 2 as twice"), "ten")
    assert df.count() == 10 and df.columns == ["id", "twice"]
    assert scratch.shared_dir(spark).replace("file:", "").rstrip("/") and os.path.isdir(scratch.shared_dir(spark).replace("file:", ""))
    assert scratch.clear(spark, first) == 1 and scratch.clear(spark, first) == 0


def test_the_last_tables_may_stay(spark):
    first = scratch.mark()
    scratch.stored(spark.range(1), "before")
    since = scratch.mark()
    for name in ("a", "b"):
        scratch.stored(spark.range(1), name)
    last = scratch.stored(spark.range(7), "c")
    assert scratch.clear(spark, since, but_last=1) == 2 and last.count() == 7
    assert scratch.clear(spark, first) == 2


def test_cut_keeps_rows(spark):
    assert scratch.cut(spark.range(5)).count() == 5


def test_the_named_folder_is_used():
    class Session:
        class conf:
            @staticmethod
            def get(key, default=None):
                return {"spark.checkpoint.dir": "hdfs://shared/folder/"}.get(key, default)

    assert scratch.shared_dir(Session) == "hdfs://shared/folder"
