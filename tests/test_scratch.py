"""Written tables: where they go, and that they go away."""

from __future__ import annotations

import os
import re

import pytest

from skewjoin.sources import scratch


def test_tables_stay_until_closed(spark, tmp_path):
    s = scratch.Scratch(spark, "x", str(tmp_path))
    a, b = s.save(spark.range(5)), s.save(spark.range(7))
    s.drop(a)
    assert b.count() == 7 and os.listdir(s.root) == ["t2"]
    s.close()
    assert not os.path.exists(s.root)


def test_a_cluster_has_to_name_its_folder(spark):
    class Conf:
        def get(self, key, default=None):
            return default

    class Context:
        master = "spark://host:7077"

    class Session:
        conf, sparkContext = Conf(), Context()

    with pytest.raises(ValueError, match="checkpoint"):
        scratch.shared_folder(Session())
    named = spark.conf.get("spark.checkpoint.dir", None)
    assert scratch.shared_folder(spark) == (named.rstrip("/") if named else spark.conf.get("spark.sql.warehouse.dir") + "/_scratch")


def test_a_written_table_gives_the_drivers_freed_memory_back(spark, tmp_path):
    """Blocks that were freed below one still held stay with the process until it is told to return them."""
    jvm = spark.sparkContext._jvm
    pid = jvm.java.lang.ProcessHandle.current().pid()

    def held() -> int:
        return int(re.search(r"RssAnon:\s+(\d+)", open(f"/proc/{pid}/status").read())[1]) // 1024

    scratch.trim(spark)
    packers = [jvm.java.util.zip.Deflater() for _ in range(800)]
    for p in packers[:-1]:
        p.end()
    before = held()
    s = scratch.Scratch(spark, "x", str(tmp_path))
    s.save(spark.range(5))
    after = held()
    packers[-1].end()
    s.close()
    assert after < before - 40, (before, after)
