"""Contracts of the entry module, and every method query against its SQL on the smallest tables."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from pairbits import queries as methods

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Slow or covered by the driver's own comparison.
SOME = [
    "emp_evidence_next", "emp_tuple_vectors", "evidence_cust5_tiles", "evidence_cust5_levelwise", "evidence_part6_classes", "evidence_supp13_tiles", "superset_counts_orders5", "project_evidence_part6", "dictionary_part6", "postings_cust5",
    "insert_delta_part6_bitmaps_greedy", "delete_delta_part6_postings", "tuple_evidence_cust5", "update_batch_cust5", "pair_count_delete_orders5", "product_plan_suffix_orders5", "product_pairs_orders5", "tree_nodes_part6", "tree_lazy_part6",
    "fd_error_sets_part6", "approx_fds_part6", "fds_part6_difference_sets", "keys_part6", "lattice_fds_cust5_up", "refresh_fds_part6", "window_evidence_session", "fd_timeline_events", "source_impact_documents", "near_pairs_events",
]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p if os.path.isfile(p) else p + '/*.parquet'}'")
    return c


def values(rows, names):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(tuple(str(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, con, sf, name):
    df = methods.QUERIES[name](spark, sf)
    got = con.execute(methods.ORACLES[name])
    names = [x[0] for x in got.description]
    assert sorted(df.columns) == sorted(names)
    assert values(df.collect(), df.columns) == values(got.fetchall(), names)


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["mask", "occ"] and df.count() > 0


def test_oracles_have_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(methods.QUERIES) <= set(entry.queries())


def test_methods_do_not_import_text_operators():
    root = os.path.dirname(methods.__file__)
    for path in glob.glob(f"{root}/**/*.py", recursive=True):
        if f"{os.sep}llm{os.sep}" not in path:
            text = open(path).read()
            assert "from .llm" not in text and "pairbits.llm" not in text and "from ..llm" not in text, path
