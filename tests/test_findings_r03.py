"""What the findings of the third round asked for."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as e
from graphstep import generate
from graphstep.kernels import held, paths, reach
from graphstep.kernels.paths import betweenness
from graphstep.model import Graph
from tests.test_findings_r02 import equal_sql, repeated


@pytest.fixture(scope="module")
def very_long_paths(spark, sf, tmp_path_factory):
    """Users who hand over through thirty copies of each other: shortest paths of up to thirty hops."""
    return repeated(spark, sf, tmp_path_factory.mktemp("copies"), 30, events="event_id user_id")


# ---- F1 ----
def plain(src, dst, n: int, source: int, most=None) -> np.ndarray:
    """Dependencies on one source, edge by edge."""
    hop, ways, delta = {source: 0}, {source: 1}, np.zeros(n)
    edges, t = list(zip(src.tolist(), dst.tolist(), strict=True)), 0
    while t in hop.values() and (most is None or t < most):
        t += 1
        for a, b in edges:
            if hop.get(a) == t - 1 and hop.get(b, t) == t:
                hop[b], ways[b] = t, ways.get(b, 0) + ways[a]
    for k in range(t, 0, -1):
        for a, b in edges:
            if hop.get(a) == k - 1 and hop.get(b) == k:
                delta[a] += ways[a] / ways[b] * (1 + delta[b])
    delta[source] = 0
    return delta


@pytest.mark.parametrize("visits", [0, 1, 4])
def test_dependencies_of_a_block_equal_those_of_its_sources(monkeypatch, visits):
    """Chains, hubs of more than a piece and crowds; a block is searched as a whole or in parts."""
    rng = np.random.default_rng(3)
    monkeypatch.setattr(held, "_VISITS", visits)
    monkeypatch.setattr(held, "_PIECE", 8)
    monkeypatch.setattr(held, "_CELLS", 64)
    star = np.arange(1, 60)
    pairs = np.unique(rng.integers(0, 40, (160, 2)), axis=0)
    graphs = [
        (np.arange(39), np.arange(1, 40)),
        (np.concatenate([star, star * 0]), np.concatenate([star * 0, star])),
        tuple(pairs[pairs[:, 0] != pairs[:, 1]].T),
    ]
    for src, dst in graphs:
        h = held.Held(np.arange(max(src.max(), dst.max()) + 1), src, dst)
        for most in (None, 0, 1, 2):
            for block in (h.sources[:1], h.sources[3:20], h.sources):
                want = sum(plain(src, dst, len(h.ids), s, most) for s in block)
                assert held._dependencies(h, block, most) == pytest.approx(want)


def test_betweenness_searches_blocks_and_reads_the_table_once(spark, sf, monkeypatch):
    """Sources go in blocks, and the graph of the events is made once."""
    given, whole = [], held._over_sources
    monkeypatch.setattr(held, "_over_sources", lambda df, h, block, *a: given.append(block) or whole(df, h, block, *a))
    monkeypatch.setattr(paths, "betweenness", lambda g: given.append(g.vertices.inputFiles()) or betweenness(g))
    e.queries()["betweenness"](spark, sf).collect()
    files, block = given
    assert block == 64 and not any("events" in f for f in files)


# ---- F2 ----
def test_betweenness_of_paths_of_any_length(spark, very_long_paths):
    equal_sql(spark, very_long_paths, "betweenness")
    hops = 450 * 449 * e.queries()["distance_stats"](spark, very_long_paths).first().mean_distance
    bc = e.queries()["betweenness"](spark, very_long_paths).agg(F.sum("bc")).first()[0]
    assert bc == pytest.approx(hops - 450 * 449)  # a path of k hops leads through k - 1 vertices


# ---- F3 ----
def test_distances_of_any_length(spark, very_long_paths):
    equal_sql(spark, very_long_paths, "distance_stats")
    (row,) = e.queries()["distance_stats"](spark, very_long_paths).collect()
    assert row.pairs == 450 * 449  # each user reaches every other


def test_bits_of_all_sources_at_once_equal_joins(spark):
    """Sources of more than a word, levels with few edges and with many, and chunks of edges."""
    g = Graph.of(generate.rmat_edges(spark, 7, edge_factor=2))
    joined = dict(tuple(r) for r in reach.neighbourhood_exact(g, most_held=0).collect())
    assert joined == dict(tuple(r) for r in reach.neighbourhood_exact(g).collect())
    chain = np.arange(200)
    h = held.Held(chain, chain[:-1], chain[1:])
    assert held._reached(h, h.sources, None) == list(range(200, 0, -1))


def test_sources_near_each_other_are_together():
    """Two chains whose ids alternate: each is searched as a whole."""
    h = held.Held(np.arange(20), np.arange(18), np.arange(18) + 2)
    assert h.sources.tolist() == [*range(0, 20, 2), *range(1, 20, 2)]
    assert held.Held(np.array([7, 3]), np.array([3, 3]), np.array([5, 4])).sources.tolist() == [0, 3]
