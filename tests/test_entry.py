"""Registered queries against their SQL on the smallest tables, and the library without its corpus operators."""

from __future__ import annotations

import os
import subprocess
import sys
from decimal import Decimal

import duckdb
import pytest

import __spark_entry__ as e

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = [n for n in e.oracle_sql() if n.startswith(("graph_", "gen_", "placement_", "edit_", "degree_", "rel_", "collective_", "messages_", "sp", "neighbors", "matrix", "simplify", "undirected", "transpose", "laplacian", "local", "message"))]


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def rows(names, values):
    order = sorted(range(len(names)), key=lambda k: names[k])
    return sorted(repr(tuple(float(v[k]) if isinstance(v[k], Decimal) else v[k] for k in order)) for v in values)


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, duck, name):
    df = e.queries()[name](spark, sf)
    out = duck.execute(e.oracle_sql()[name])
    assert rows(df.columns, df.collect()) == rows([d[0] for d in out.description], out.fetchall())


def test_entry(spark):
    assert e.entry(spark).count() > 0


def test_without_corpus_operators(tmp_path):
    """The entry file imports and keeps the graph queries when the subpackage is gone."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = (
        "import sys; sys.modules['graphstep.llm'] = None\n"
        "import __spark_entry__ as e\n"
        "q = e.queries(); assert 'pagerank_sendall' in q and not any(n.startswith('op') for n in q)"
    )
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True)
