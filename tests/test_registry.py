"""Each registered query of the join engine against its SQL on the smallest tables, by families."""

from __future__ import annotations

import os
import subprocess
import sys

import oracle
import pytest

import __spark_entry__ as entry
from skewjoin import catalog

#: With ALL_QUERIES=1 everything; else one in a few of the large families and all of the small ones.
EVERY = {"wl_": 13, "gen_": 4, "join_": 5, "cost_": 3, "kind_": 9, "advise_": 3, "profile_": 4, "fact_": 2, "kernel_": 3, "workload_": 5}


def chosen() -> list[str]:
    seen: dict[str, int] = {}
    out = []
    for name in catalog.queries():
        family = next((f for f in EVERY if name.startswith(f)), "")
        n = seen[family] = seen.get(family, -1) + 1
        if os.environ.get("ALL_QUERIES") or not family or n % EVERY[family] == 0:
            out.append(name)
    return out


@pytest.mark.parametrize("name", chosen())
def test_query(spark, sf, name):
    df, sql = catalog.queries()[name](spark, sf), catalog.oracle_sql().get(name)
    if sql is None:
        assert df.count() > 0
    else:
        assert oracle.compare(oracle.connect(sf), df, sql) is None


@pytest.mark.parametrize("name", ["bucket_example_reads", "duo_addresses", "kind_double_keys"])
def test_examples_read_a_table(spark, sf, name):
    assert any(f.endswith("orders.parquet") for f in catalog.queries()[name](spark, sf).inputFiles())


def test_pairs_of_all_rows_are_compared_once_for_a_key(spark, sf):
    """Lines are counted by supplier below the product of both sides."""
    text = catalog.queries()["kind_builtin_shuffle_replicate_nl"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate [l_suppkey" in text


@pytest.mark.parametrize("name", ["kind_hot_split_1", "kind_hot_split_8", "kind_parallel_2_latched", "kind_parallel_4_latched", "kind_parallel_8_latched", "kind_chunked_latched_duo", "kind_chunked_private_duo"])
def test_sums_over_pairs_do_not_expand_vectors(spark, sf, name):
    """Sums by group come from the vectors; expanded pairs of a Gaussian set grow with the square of the rows."""
    df = catalog.queries()[name](spark, sf)
    vectors = [line for line in df._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Generate inline" in line]
    assert len(vectors) == ("split" in name)  # a split build has vectors of one value, its sums
    assert oracle.compare(oracle.connect(sf), df, catalog.oracle_sql()[name]) is None


def test_slot_counts_take_parts_by_the_keys(spark, sf, monkeypatch):
    from skewjoin.queries import experiments

    seen, real = [], experiments.kernel_join
    monkeypatch.setattr(experiments, "PART_KEYS", 100)
    monkeypatch.setattr(experiments, "kernel_join", lambda b, p, on, store, parts=8: (seen.append(parts), real(b, p, on, store, parts))[1])
    assert oracle.compare(oracle.connect(sf), catalog.queries()["workload_W6"](spark, sf), catalog.oracle_sql()["workload_W6"]) is None
    assert set(seen) == {15, 30, 60}


@pytest.mark.parametrize("name", ["kind_chunked_private_duo", "kind_parallel_2_latched", "kind_parallel_4_latched"])
def test_keys_of_a_set_are_hashed_once(spark, sf, name):
    """Counts, vectors and the probe read the written keys, where each of them hashed the table's rows again."""
    df = catalog.queries()[name](spark, sf)
    assert "md5" not in df._jdf.queryExecution().optimizedPlan().toString()
    assert oracle.compare(oracle.connect(sf), df, catalog.oracle_sql()[name]) is None


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_names_are_known_without_a_session():
    """The registry is imported before any session is there."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 300 and set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True, timeout=120)


def test_the_rest_does_not_import_the_optional_part():
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for folder, _, names in os.walk(os.path.join(root, "skewjoin")):
        if not folder.startswith(os.path.join(root, "skewjoin", "llm")):
            for n in names:
                if n.endswith(".py"):
                    with open(os.path.join(folder, n)) as f:
                        assert "skewjoin.llm" not in f.read(), n
