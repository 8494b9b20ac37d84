"""The experiments run and behave as their measures say."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphstep import derive, generate, workloads


def test_deliveries_and_bytes(spark):
    rows = {r.delivery: r for r in workloads.deliveries(spark, {"rmat": generate.rmat(spark, 8, keep_dups=False)}, steps=2).collect()}
    assert all(r.status == "ok" for r in rows.values())
    assert rows["combine"].messages < rows["plain"].messages and rows["sendall"].messages < rows["plain"].messages
    assert rows["sendall"].bytes < rows["combine"].bytes < rows["plain"].bytes


def test_freed_steps_hold_less(spark, sf):
    rows = {r.profile: r for r in workloads.memory(spark, derive.trade(spark, sf), steps=4).collect()}
    assert rows["freed"].stored < rows["kept"].stored


def test_other_comparisons(spark, sf):
    df = spark.range(1000).select(F.col("id").alias("v"), (F.col("id") % 4).cast("int").alias("p"))
    assert {r.routine for r in workloads.collective_speedups(df, "p", "v").collect()} == {"alltoall", "allreduce", "gather", "broadcast", "reduce_scatter", "scan"}
    assert all(r.status == "ok" for r in workloads.compared(spark, derive.hop(spark, sf), steps=2).collect())
    assert workloads.coverage(spark).where("engine").count() == len(workloads.FEATURES)


def test_suite_on_real_graphs(spark, sf):
    rows = workloads.real_graphs(spark, {"hop": derive.hop(spark, sf)}, steps=2).collect()
    assert [r.kernel for r in rows] == ["in_out_degree", "pagerank", "spectral"] and all(r.status == "ok" for r in rows)
