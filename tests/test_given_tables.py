"""Queries that once made their rows up: they follow the given tables, odd rows included."""

import datetime

import pytest
from conftest import duck, rows

import __spark_entry__ as entry

NAMES = ("fn_bit", "fn_map", "hist_distance_example", "hist_distance_penalty", "intervention", "join_theta", "meta_published", "meta_published_cost", "pattern_likeness", "planted_function", "planted_source")


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("odd"))
    # customers of 15 nations with unlike balances, one of them in a single band, and rows without nation or balance
    own = [(i * 7919 % 100_003, i % 15, float((i * 37 % 1100 - 99) * (1 if i % 15 else 0) + i % 15 * 331)) for i in range(600)]
    spark.createDataFrame([*own, (2**40 + 5, None, 12.0), (7, 3, None)], "c_custkey long, c_nationkey int, c_acctbal double").coalesce(1).write.parquet(f"{d}/wide")
    spark.createDataFrame([(1, 2500.25), (2, None), (3, -999.99)], "s_suppkey long, s_acctbal double").coalesce(1).write.parquet(f"{d}/few")
    at = datetime.datetime(2024, 1, 1)
    spark.createDataFrame([(i, at + datetime.timedelta(minutes=i), i % 3 + (97 if i > 60 else 0), float(i * 13 % 50)) for i in range(200)], "event_id long, ts timestamp_ntz, user_id long, value double").coalesce(1).write.parquet(f"{d}/long")
    import glob
    import shutil

    for folder, table in (("wide", "customer"), ("few", "supplier"), ("long", "events")):
        shutil.copy(glob.glob(f"{d}/{folder}/part-*.parquet")[0], f"{d}/{table}.parquet")
        shutil.rmtree(f"{d}/{folder}")
    return d


@pytest.mark.parametrize("name", NAMES)
def test_follows_the_given_table(spark, odd, name):
    assert rows(entry.queries()[name](spark, odd)) == duck(entry.oracle_sql()[name], odd)


def test_k_sweep_follows_the_given_table(spark, odd):
    costs = [r["cost"] for r in entry.queries()["meta_k_sweep"](spark, odd).orderBy("k").collect()]
    assert round(costs[2], 1) == duck(entry.oracle_sql()["meta_published_cost"], odd)[1][0][0]
    assert costs == sorted(costs, reverse=True)
