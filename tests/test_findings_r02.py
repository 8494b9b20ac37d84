"""What the findings of the second round asked for."""

from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as e
from graphstep import collectives, derive, generate, workloads
from graphstep.kernels import paths, reach
from graphstep.model import Graph
from tests.test_entry import TABLES, rows


def repeated(spark, sf, path, n: int, **keys: str) -> str:
    """The tables in a folder, those named n times over with shifted keys."""
    for t in TABLES:
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        if t in keys:
            span = {k: df.agg(F.max(k)).first()[0] + 1 for k in keys[t].split()}
            copies = df.crossJoin(spark.range(n).withColumnRenamed("id", "copy"))
            df = copies.select(*(F.col(c) + F.col("copy") * span[c] if c in span else F.col(c) for c in df.columns)).toDF(*df.columns)
        df.write.parquet(f"{path}/{t}.parquet")
    return str(path)


def equal_sql(spark, path, name: str) -> None:
    duck = duckdb.connect()
    for t in TABLES:
        duck.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}/{t}.parquet/*.parquet'")
    df, out = e.queries()[name](spark, path), duck.execute(e.oracle_sql()[name])
    assert rows(df.columns, df.collect()) == rows([d[0] for d in out.description], out.fetchall())


# ---- F1, F2, F3 ----
@pytest.fixture(scope="module")
def long_paths(spark, sf, tmp_path_factory):
    """Users who hand over through twelve copies of each other: paths longer than the SQL follows."""
    return repeated(spark, sf, tmp_path_factory.mktemp("copies"), 12, events="event_id user_id")


@pytest.mark.parametrize("name", ["betweenness", "distance_stats", "neighbourhood_exact"])
def test_all_pairs_of_long_paths(spark, long_paths, name):
    equal_sql(spark, long_paths, name)


def test_held_searches_equal_joins(spark):
    g = Graph.of(generate.rmat_edges(spark, 6, edge_factor=3))
    for hops in (None, 0, 1, 3):
        held, joined = (sorted(reach.neighbourhood_exact(g, hops, m).collect()) for m in (None, 0))
        assert held == joined
        held, joined = ({r.vid: r.bc for r in paths.betweenness(g, max_hops=hops, most_held=m).collect()} for m in (None, 0))
        assert held == pytest.approx(joined)
    some = [r.vid for r in g.vertices.orderBy("vid").limit(7).collect()]
    held, joined = ({r.vid: r.bc for r in paths.betweenness(g, some, True, most_held=m).collect()} for m in (None, 0))
    assert held == pytest.approx(joined)


def test_held_searches_of_nothing(spark):
    g = Graph.of(spark.createDataFrame([], "src long, dst long, weight double"))
    assert reach.neighbourhood_exact(g).count() == paths.betweenness(g).count() == 0


# ---- F4 ----
def test_gather_of_more_rows_than_a_list_may_have(spark):
    df = spark.range(1_200_000).select(F.col("id").alias("v"), (F.col("id") % 4).cast("int").alias("p"))
    for parts in (collectives.gather_packed(df), collectives.emulated_gather_packed(df, "p", 4)):
        got = [x for b in parts for x in b.column(0).to_pylist()]
        assert len(got) == 1_200_000 and sum(got) == 1_200_000 * 1_199_999 // 2
    assert all(r.native > 0 and r.emulated > 0 for r in workloads.collective_speedups(df, "p", "v").collect())


# ---- F5, F6 ----
@pytest.mark.parametrize("name", ["stream_sliding", "stream_session"])
def test_windows_without_the_driver(spark, sf, tmp_path, monkeypatch, name):
    """All windows, those of the last days too, and no sink in the driver's memory."""
    path = repeated(spark, sf, tmp_path / "copies", 3, events="event_id user_id")
    monkeypatch.setattr(e._graph.stream, "run_available", None)
    equal_sql(spark, path, name)


def test_windows_of_no_events(spark, sf, tmp_path):
    spark.read.parquet(f"{sf}/events.parquet").where("false").write.parquet(f"{tmp_path}/events.parquet")
    assert all(e.queries()[name](spark, str(tmp_path)).count() == 0 for name in ("stream_sliding", "stream_session"))


# ---- F10 to F15 ----
@pytest.mark.parametrize("name", ["collective_scatter", "gen_planted", "gen_rmat", "gen_rmat_function", "gen_rmat_source", "gen_uniform"])
def test_query_grows_with_its_table(spark, sf, tmp_path, name):
    """Twice the rows of the tables give twice the edges or rows, and those of the SQL."""
    path = repeated(spark, sf, tmp_path / "copies", 2, customer="c_custkey", orders="o_orderkey", part="p_partkey", nation="n_nationkey")
    assert e.queries()[name](spark, path).count() == 2 * e.queries()[name](spark, sf).count() > 0
    equal_sql(spark, path, name)
