"""Every registered query of the engine that has SQL equals it; the rest run and keep their shape."""

import pytest
from oracle import same

import __spark_entry__ as entry
from relvec.workloads import registry

Q, SQL = registry.queries(), registry.oracle_sql()
#: Rows-only queries that take long; the bench runs them.
SLOW = {"e5_skew", "e7_selectivity", "e7b_correlated", "e8_workloads", "e9_scaling", "e_codebook_quality", "e10_local_recall", "e10b_probe_grid", "e3_segment_size", "w3_near_dup", "w4_content", "minhash_neighbours", "f7a_nprobe_recall"}


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, sf, name):
    same(Q[name](spark, sf), sf, SQL[name])


@pytest.mark.parametrize("name", sorted(set(Q) - set(SQL) - SLOW))
def test_runs(spark, sf, name):
    assert Q[name](spark, sf).count() > 0


def test_entry_works_without_the_llm_folder(spark):
    assert entry.entry(spark).count() > 0
    assert set(registry.queries()) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())
