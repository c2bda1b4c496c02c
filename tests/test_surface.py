"""A stored index, the lowest common ancestor and the query source on small inputs."""

from dataclasses import replace

import numpy as np

from critroute.operators import labels
from critroute.plans import query, surface
from critroute.sources import queries as query_source
from critroute.sources import tables
from critroute.sources.graphs import Graph


def test_stored_index_answers_alike(spark, tmp_path):
    rng = np.random.default_rng(8)
    ends = [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (0, 5), (1, 4)]
    edges = spark.createDataFrame([(u, v, *map(int, rng.integers(1, 9, 3))) for u, v in ends], "u long, v long, w long, c1 long, c2 long")
    g = Graph(spark.createDataFrame([(v, v // 3) for v in range(6)], "v long, part int"), edges, 3)
    asked = [(i, int(s), int(t), 20, None) for i, (s, t) in enumerate(rng.integers(0, 6, (12, 2)))]
    queries = query.with_mask(spark.createDataFrame(asked, "qid long, s long, t long, k1 long, k2 long"), 3)
    ix = labels.build_index(g)
    path = str(tmp_path / "index")
    tables.save_index(ix.labels, path)
    again = replace(ix, labels=tables.load_index(spark, path).select(*ix.labels.columns))
    assert again.labels.schema.simpleString() == ix.labels.schema.simpleString()
    order = lambda df: sorted(map(tuple, df.collect()), key=lambda r: r[0])
    assert order(query.route(again, queries)) == order(query.route(ix, queries))


def test_lowest_common(spark):
    tree = spark.createDataFrame([(0, 0, [0]), (1, 1, [0, 1]), (2, 1, [0, 2]), (3, 2, [0, 1, 3])], "v long, depth int, ancestors array<long>")
    pairs = spark.createDataFrame([(1, 2), (1, 3), (2, 3)], "s long, t long")
    assert {tuple(r) for r in surface.lowest_common(tree, pairs).collect()} == {(1, 2, 0), (1, 3, 1), (2, 3, 0)}


def test_query_source_over_partitions(spark):
    query_source.register(spark)
    n = query_source.PARTITION_ROWS + 3
    df = spark.read.format("route_queries").option("rows", n).option("vertices", 7).load()
    assert df.selectExpr("count(distinct qid) n", "max(s) s", "max(t) t").collect()[0] == (n, 6, 6)
    assert spark.read.format("route_queries").option("rows", 0).load().count() == 0
