"""The corpus pipeline stage by stage against plain forms, and the registered queries."""

from __future__ import annotations

import pytest

from graphstep.llm import packing, quality_rules, queries

from . import brute
from .test_operators import base_scan, by_id, check_packing

pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    rows = {r.doc_id: r.text for r in docs.collect()}
    names = [n for n, _ in pipeline.STAGES]
    assert names == ["quality rules", "MinHash near-dedup", "substring dedup", "secret scans", "best-fit packing"]
    step = dict(pipeline.STAGES)
    book = by_id(quality_rules.ledger(docs))
    kept = step["quality rules"](spark, docs, sf).cache()
    assert kept.columns == columns
    assert set(by_id(kept)) == {d for d, r in book.items() if r.failed_bits == 0}
    one = step["MinHash near-dedup"](spark, kept, sf).cache()
    comp = brute.near([(d, rows[d]) for d in by_id(kept)], 5)[1]
    assert one.columns == columns and set(by_id(one)) == {d for d, c in comp.items() if d == c}
    cut = step["substring dedup"](spark, one, sf).cache()
    want = brute.substring_dedup([(d, rows[d]) for d in by_id(one)])
    assert cut.columns == columns
    for d, r in by_id(cut).items():
        assert len(brute.words(r.text)) == want[d][0] - want[d][1]
    clean = step["secret scans"](spark, cut, sf).cache()
    assert clean.columns == columns and set(by_id(clean)) == set(by_id(cut))
    assert all(not base_scan(r.text)[1] for r in by_id(clean).values())
    check_packing(step["best-fit packing"](spark, clean, sf), packing.CAPACITY)


def test_run_and_empty_documents(spark, sf, tmp_path):
    assert pipeline.run(spark, sf).count() > 0
    spark.read.parquet(f"{sf}/documents.parquet").where("false").write.parquet(f"{tmp_path}/documents.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_every_operator_is_registered():
    names = list(queries.queries())
    assert all(sum(n.startswith(f"op{k}_") for n in names) == 1 for k in range(1, 11)) and "pipeline" in names
