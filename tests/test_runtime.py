import os
from types import SimpleNamespace

import pytest

from approxdup.runtime import TEXTS_PER_BATCH, discard, shared_folder, small_batches, staged


def session(master, named=None):
    return SimpleNamespace(conf=SimpleNamespace(get=lambda *_: named), sparkContext=SimpleNamespace(master=master))


def test_a_cluster_without_a_shared_folder_is_refused():
    for master in ("spark://host:7077", "local-cluster[2,1,1024]", "yarn"):
        with pytest.raises(RuntimeError):
            shared_folder(session(master))
        assert shared_folder(session(master, "hdfs://x/shared/")) == "hdfs://x/shared"
    assert os.path.isabs(shared_folder(session("local[4]")))


def test_discarded_tables_are_gone_and_others_stay(spark):
    a, b = staged(spark.range(5).toDF("x"), "a"), staged(spark.range(7).toDF("x"), "b")
    discard(a)
    assert not os.path.exists(a._approxdup_path) and b.count() == 7
    discard(spark.range(3).toDF("x"))  # nothing of ours: left alone


def test_batches_are_made_smaller_but_never_larger(spark):
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    try:
        for given, want in (("10000", TEXTS_PER_BATCH), ("0", TEXTS_PER_BATCH), ("64", 64)):
            spark.conf.set(name, given)
            small_batches(spark)
            assert int(spark.conf.get(name)) == want
    finally:
        spark.conf.set(name, before)
