"""Queries that once made their data up have Spark read a given table; the vector search asks every hundredth row against all."""

import pytest

import __spark_entry__ as entry
from worldjoin.operators.metrics import tree_nodes

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["scan_inline", "constraint_ep", "literal_effects"])
def test_reads_files(spark, name):
    assert entry.queries()[name](spark, SF).inputFiles()


def test_nodes_of_every_order_size(spark):
    rows = entry.queries()["kbest_nodes"](spark, SF).collect()
    assert sum(r.parts for r in rows) == spark.read.parquet(f"{SF}/lineitem.parquet").select("l_orderkey").distinct().count()
    assert all(r.unpruned_full == tree_nodes(r.literals)["unpruned_full"] for r in rows)


def test_vectors_asked_against_all(spark):
    labels = dict(spark.read.parquet(f"{SF}/embeddings.parquet").select("vec_id", "label").collect())
    got = {(r.src, r.dst) for r in entry.queries()["sim_vector"](spark, SF).collect()}
    assert got == {(a, b) for a in labels if a % 100 == 0 for b in labels if a != b and labels[a] == labels[b]}
