"""Queries that once made their rows up read a given table, and their results follow it."""

import datetime

import pytest

LINES = [(1, 1, 7, 1, 10.0, 20000.0, 0.02, 0.01), (1, 2, 7, 2, 40.0, 90000.0, 0.02, 0.06), (2, 3, 8, 5, 30.0, 90000.0, 0.09, 0.08)]
WANT = {
    "constraint_groups": [(15, 4, 31, 1), (10, 2, 21, 1)],
    "mask_names": [(31, 1, "wc1c2c3c4"), (20, 1, "c2c4"), (0, 1, "")],
    "subspace_lattice": [(20, 1, 2, 4), (20, 1, 2, 16), *[(31, 1, 5, 31 - (1 << i)) for i in range(5)]],
    "udtf_cuboids": [(7, 31, 5), (7, 20, 2), (8, 0, 0)],
    "udtf_lattice": [(5, 1, m, m.bit_count()) for m in range(3, 32) if m.bit_count() > 1],
    "rec_ancestors": [(5, 2, 3), (6, 1, 3)],
    "source_queries": [(1, 6 * 7919 % 25, (6 * 104729 + 1) % 25), (2, 8 * 7919 % 25, (8 * 104729 + 1) % 25), (1000, 5 * 7919 % 25, (5 * 104729 + 1) % 25)],
}


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    where = str(tmp_path_factory.mktemp("tables"))
    names = "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double"
    spark.createDataFrame(LINES, names).write.parquet(f"{where}/lineitem.parquet")
    orders = [(1, 5), (2, 6), (1000, 1005)]
    spark.createDataFrame([(*o, datetime.datetime(2020, 1, 1)) for o in orders], "o_orderkey long, o_custkey long, o_orderdate timestamp").write.parquet(f"{where}/orders.parquet")
    return where


@pytest.mark.parametrize("name", WANT)
def test_rows_come_from_the_table(spark, tables, name):
    import __spark_entry__

    df = __spark_entry__.queries()[name](spark, tables)
    assert sorted(map(tuple, df.collect())) == sorted(WANT[name])
