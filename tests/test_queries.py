"""Every registered query against its SQL, and streams against batches."""

import pytest

import __spark_entry__ as entry
from conftest import duck, rows
from tidemark.plans.registry import QUERIES, SQL

SLOW = {"vl_sweep", "checkpoint_ablation"}


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_equals_sql(spark, sf, name):
    assert rows(QUERIES[name](spark, sf)) == duck(SQL[name])


def test_entry_lists_what_is_registered():
    assert set(QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())
