"""Queries that once made their data up read the given tables: their results follow the tables."""

from graphmend.fuse.estimate import graph_size
from graphmend.model.graph import from_tables
from graphmend.ops import catalogue
from graphmend.workloads import graph_queries


def test_savings_are_of_the_given_graph(spark, sf_dir):
    size = graph_size(from_tables(spark, sf_dir))
    rows = graph_queries.fuse_pairs_saving(spark, sf_dir).collect()
    assert rows and all(r["saving"] % size == 0 and r["saving"] > 0 and r["fused_rows"] > 0 for r in rows)


def test_best_ratio_has_the_saving_of_the_given_graph(spark, sf_dir):
    size = graph_size(from_tables(spark, sf_dir))
    assert all(r["best_saving"] >= size and 0 < r["best_ratio"] <= 0.5 for r in graph_queries.fuse_work_ratio(spark, sf_dir).collect())


def test_implications_of_the_given_orders(spark, sf_dir):
    got = {r["case"]: (r["candidates"] == r["satisfied"], r["implied"]) for r in graph_queries.implies_cases(spark, sf_dir).collect()}
    assert got["cust>region"] == (True, True) and got["cust>nation"] == got["nation>region"] == (True, False) and got["region>cust"] == (False, False)


def test_edge_list_of_the_given_customers(spark, sf_dir):
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet")
    assert sorted((r["src"], r["dst"]) for r in catalogue.op_source_edgelist(spark, sf_dir).collect()) == sorted((r[0], r[1]) for r in customers.select("c_custkey", "c_nationkey").collect())
