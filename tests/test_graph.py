"""Kernels on hand-made graphs, against plain forms, and across deliveries."""

from __future__ import annotations

import heapq
from collections import Counter, defaultdict, deque

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphstep import baselines, collectives, derive, frame, generate, io, linalg, matrix, measures, programs, sources, stream
from graphstep.closures import ClosureProgram, Outcome, iterate_closure
from graphstep.kernels import degree, pagerank, partition, paths, reach, spectral, traverse
from graphstep.memory import StepStore, profile, stored_bytes
from graphstep.model import Graph
from graphstep.placement import Placement, global_id, local_id, owner
from graphstep.session import pinned
from graphstep.store import fresh_path, stage
from graphstep.superstep import Deliverer, VertexProgram, choose_delivery, hubs, iterate

HANDS = {
    "loop": [(0, 0)],
    "two": [(0, 1), (1, 0)],
    "ring": [(0, 1), (1, 2), (2, 3), (3, 0)],
    "hub_out": [(0, k) for k in range(1, 6)],
    "hub_in": [(k, 0) for k in range(1, 6)],
    "path": [(k, k + 1) for k in range(5)],
    "diamond": [(0, 1), (0, 2), (1, 3), (2, 3), (3, 4)],
    "sink": [(0, 2), (1, 2)],
    "twice": [(0, 1), (0, 1), (1, 2)],
    "joined": [(0, 1), (1, 2), (2, 0), (2, 3), (3, 4), (4, 5), (5, 3)],
    "apart": [(0, 1), (5, 6), (6, 5), (9, 9)],
}


def graph(spark, edges, extra=()):
    e = spark.createDataFrame([(a, b, float(w[0]) if w else 1.0) for a, b, *w in edges], "src long, dst long, weight double")
    g = Graph.of(e)
    return g.add_vertices(spark.createDataFrame([(v,) for v in extra], "vid long")) if extra else g


def plain_pagerank(edges, vertices, k, d=0.85, dangling="leak"):
    n, out = len(vertices), Counter(a for a, *_ in edges)
    r = {v: 1 / n for v in vertices}
    for _ in range(k):
        new = dict.fromkeys(vertices, 0.0)
        for a, b, *_ in edges:
            new[b] += r[a] / out[a]
        lost = sum(r[v] for v in vertices if not out[v])
        r = {v: (1 - d) / n + d * (new[v] + (lost / n if dangling == "redistribute" else r[v] if dangling == "self" and not out[v] else 0)) for v in vertices}
    return r


@pytest.fixture(scope="module")
def many(spark):
    """All hand graphs side by side: ids of graph k start at 100 k."""
    edges = [(a + 100 * k, b + 100 * k) for k, es in enumerate(HANDS.values()) for a, b in es]
    return graph(spark, edges, [5000]), edges


@pytest.fixture(scope="module")
def hop(spark, sf):
    g = derive.hop(spark, sf)
    return Graph(stage(g.vertices), stage(g.edges))


@pytest.mark.parametrize("delivery", ["plain", "combine", "sendall", "grid", "split", "auto"])
def test_pagerank_deliveries(many, delivery):
    g, edges = many
    vs = {v for e in edges for v in e} | {5000}
    want = plain_pagerank(edges, vs, 4)
    got, report = pagerank.pagerank(g, max_iter=4, delivery=delivery)
    got = {r.vid: r.rank for r in got.collect()}
    assert set(got) == vs and max(abs(got[v] - want[v]) for v in vs) < 1e-12
    assert report.steps == 4 and report.status == "stopped" and len(report.deltas) == 4


@pytest.mark.parametrize("dangling", ["redistribute", "self"])
def test_pagerank_dangling(many, dangling):
    g, edges = many
    vs = {v for e in edges for v in e} | {5000}
    want = plain_pagerank(edges, vs, 3, dangling=dangling)
    got = {r.vid: r.rank for r in pagerank.pagerank(g, max_iter=3, dangling=dangling)[0].collect()}
    assert max(abs(got[v] - want[v]) for v in vs) < 1e-12


def test_pagerank_limits_and_options(hop):
    n = hop.vertices.count()
    assert pagerank.pagerank(hop, max_iter=0)[0].agg(F.sum("rank")).first()[0] == pytest.approx(1)
    assert pagerank.pagerank(hop, max_iter=30, eps=1.0)[1].steps == 1
    one = pagerank.pagerank(hop, max_iter=1, places=1)[0].agg(F.count("*"), F.sum("rank")).first()
    assert one[0] == n and one[1] <= 1 + 1e-12
    top = pagerank.pagerank(hop, max_iter=2, personal=[hop.vertices.first().vid])[0]
    assert top.agg(F.sum("rank")).first()[0] <= 1 + 1e-12
    assert pagerank.pagerank(hop, max_iter=2, weighted=True, places=64)[0].count() == n


def test_one_exchange_in_a_step(hop):
    """A sendall step with its join to the state shuffles messages once and nothing else."""
    spark = hop.edges.sparkSession
    with pinned(spark, 4):
        from graphstep.session import cut

        state = hop.owners(4).withColumn("out_deg", F.lit(1)).withColumn("rank", F.lit(1.0))
        state = cut(state.repartitionById(4, F.col("owner")).sortWithinPartitions("owner", "vid"))
        program = pagerank.program(10, 0.85, 3, None, "leak")
        for delivery, most in (("sendall", 1), ("plain", 1), ("combine", 1), ("grid", 2)):
            via = Deliverer(hop.edges, program, delivery, 4, None)
            joined = state.join(via.deliver(state), (F.col("owner") == F.col("part")) & (F.col("vid") == F.col("to_vid")), "left")
            plan = joined._jdf.queryExecution().executedPlan().toString()
            shuffles = sum("Exchange" in x for x in _outside_cache(plan))
            assert shuffles == most, (delivery, plan)
            via.close()


def _outside_cache(plan):
    """Lines of a plan that are not inside a cached relation."""
    depth, out = None, []
    for line in plan.splitlines():
        at = len(line) - len(line.lstrip(" :+-*(0123456789)"))
        if depth is not None and at > depth:
            continue
        depth = None
        if "InMemoryRelation" in line:
            depth = at
            continue
        out.append(line)
    return out


def test_user_program_spreads_the_largest_value(spark):
    g = graph(spark, HANDS["ring"] + [(7, 8)])
    p = VertexProgram(init={"m": F.col("vid")}, message=F.col("m"), merge="max", apply={"m": F.greatest("m", "msg")}, halt=F.col("m") == F.col("old_m"), contribute={"top": (F.col("m"), "max")})
    out, report = iterate(g, p)
    assert {r.vid: r.m for r in out.collect()} == {0: 3, 1: 3, 2: 3, 3: 3, 7: 7, 8: 8}
    assert report.status == "converged" and report.totals[-1]["top"] == 8


def plain_bfs(edges, start, both=False):
    near = defaultdict(list)
    for a, b, *_ in edges:
        near[a].append(b)
        if both:
            near[b].append(a)
    level, todo = {start: 0}, deque([start])
    while todo:
        v = todo.popleft()
        for w in near[v]:
            if w not in level:
                level[w] = level[v] + 1
                todo.append(w)
    return level


@pytest.mark.parametrize("delivery", ["plain", "combine", "sendall", "grid"])
def test_bfs_and_sssp(spark, hop, delivery):
    edges = [(r.src, r.dst, r.weight) for r in hop.edges.collect()]
    s = traverse.smallest_vertex(hop)
    got = {r.vid: r for r in traverse.bfs(hop, s, delivery=delivery)[0].collect()}
    want = plain_bfs(edges, s)
    assert {v: r.level for v, r in got.items() if r.level is not None} == want
    assert all(r.parent in got and want[r.parent] == r.level - 1 for v, r in got.items() if r.level)
    dist, heap = {}, [(0.0, s)]
    while heap:
        d, v = heapq.heappop(heap)
        if v not in dist:
            dist[v] = d
            for a, b, w in edges:
                if a == v and b not in dist:
                    heapq.heappush(heap, (d + w, b))
    out = {r.vid: r.dist for r in traverse.sssp(hop, s, delivery=delivery)[0].collect()}
    assert {v: d for v, d in out.items() if d is not None} == dist


def test_sssp_negative_weights(spark):
    with pytest.raises(ValueError, match="negative weight"):
        traverse.sssp(graph(spark, [(0, 1, -1)]), 0)
    with pytest.raises(ValueError, match="cycle"):
        traverse.sssp(graph(spark, [(0, 1, 1), (1, 0, -3)]), 0, allow_negative=True)


@pytest.mark.parametrize("method", ["label", "star", "matvec"])
def test_wcc(many, method):
    g, edges = many
    got = {r.vid: r.comp for r in traverse.wcc(g, method).collect()}
    for v in got:
        assert got[v] == min(plain_bfs(edges, v, both=True))


def test_star_components_on_a_long_path_and_a_hub(spark):
    from graphstep.kernels.star import star_components

    path = spark.createDataFrame([(k, k + 1) for k in range(300)] + [(1000 + k, 999) for k in range(500)], "src long, dst long")
    assert {r.comp for r in star_components(path).where("vid < 900").collect()} == {0}
    assert star_components(path).where("comp = 999").count() == 501
    assert star_components(path.where("false")).count() == 0


@pytest.mark.parametrize("method", ["colour", "forward_backward"])
def test_scc(many, method):
    g, edges = many
    got = {r.vid: r.comp for r in traverse.scc(g, method=method).collect()}
    ahead = {v: set(plain_bfs(edges, v)) for v in got}
    for v in got:
        assert got[v] == min(w for w in ahead[v] if v in ahead[w])


def test_degrees(many):
    g, edges = many
    got = {r.vid: (r.in_deg, r.out_deg) for r in degree.degrees(g).collect()}
    i, o = Counter(b for _, b in edges), Counter(a for a, _ in edges)
    assert got == {v: (i[v], o[v]) for v in got} and got[5000] == (0, 0)
    assert sum(r.n_vertices for r in degree.degree_distribution(g, "in").collect()) == len(got)


def test_counters_are_near_the_exact_neighbourhood(hop):
    exact = [r.new_pairs for r in reach.neighbourhood_exact(hop, 3).orderBy("t").collect()]
    upto = np.cumsum(exact)
    upto = np.append(upto, [upto[-1]] * (4 - len(upto)))  # no row for a step that reaches nothing new
    errors = {}
    for b in (4, 8):
        est = [r.reached for r in reach.hyperanf(hop, b, 3)[0].orderBy("t").collect()]
        assert all(x <= y + 1e-9 for x, y in zip(est, est[1:]))
        errors[b] = abs(est[-1] - upto[len(est) - 1]) / upto[len(est) - 1]
    assert errors[8] < 0.1 and errors[4] < 0.5
    sketch = [r.reached for r in reach.hyperanf(hop, 8, 3, "sketch")[0].orderBy("t").collect()]
    assert abs(sketch[-1] - upto[len(sketch) - 1]) / upto[len(sketch) - 1] < 0.1


def test_diameter_of_a_path(spark):
    assert reach.diameter_sweep(graph(spark, HANDS["path"])).first().diameter == 5


def test_betweenness_sums_to_distances_less_one(hop):
    pairs = reach.neighbourhood_exact(hop).where("t > 0").agg(F.sum((F.col("t") - 1) * F.col("new_pairs"))).first()[0]
    assert paths.betweenness(hop).agg(F.sum("bc")).first()[0] == pytest.approx(pairs)


def test_betweenness_of_a_diamond(spark):
    got = {r.vid: r.bc for r in paths.betweenness(graph(spark, HANDS["diamond"])).collect()}
    assert got == pytest.approx({0: 0, 1: 1, 2: 1, 3: 3, 4: 0})


def test_spanning_forest(spark, hop):
    edges = [(r.weight, min(r.src, r.dst), max(r.src, r.dst)) for r in hop.edges.collect()] + [(1.0, 900, 901), (1.0, 901, 902), (1.0, 900, 902)]
    g = hop.add_edges(spark.createDataFrame([(a, b, w) for w, a, b in edges[-3:]], "src long, dst long, weight double"))
    up: dict = {}

    def find(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    total = n = 0
    for w, a, b in sorted(edges):
        if find(a) != find(b):
            up[find(a)] = find(b)
            total, n = total + w, n + 1
    got = paths.msf(g).agg(F.count("*"), F.sum("weight")).first()
    assert (got[0], got[1]) == (n, total)


def test_max_flow(spark):
    g = graph(spark, [(0, 1, 3), (0, 2, 2), (1, 2, 1), (1, 3, 2), (2, 3, 3), (4, 4, 9)])
    value, flow, side = paths.max_flow(g, 0, 3)
    flows = {(r.src, r.dst): r.flow for r in flow.collect()}
    cap = {(0, 1): 3, (0, 2): 2, (1, 2): 1, (1, 3): 2, (2, 3): 3}
    assert value == 5 and all(0 <= flows[e] <= cap[e] for e in cap)
    for v in (1, 2):
        assert sum(f for (a, _), f in flows.items() if a == v) == sum(f for (_, b), f in flows.items() if b == v)
    inside = {r.vid for r in side.where("source_side").collect()}
    assert 0 in inside and 3 not in inside and sum(c for (a, b), c in cap.items() if a in inside and b not in inside) == value


def dense(df, n):
    out = np.zeros((n, n))
    for r in df.collect():
        out[r.src, r.dst] += r.weight
    return out


def test_linear_algebra(spark):
    rng = np.random.default_rng(0)
    a = rng.integers(-3, 4, (6, 6)).astype(float)
    m = spark.createDataFrame([(i, j, float(a[i, j])) for i in range(6) for j in range(6) if a[i, j]], "src long, dst long, weight double")
    x = spark.createDataFrame([(i, float(i - 2)) for i in range(6)], "i long, x double")
    v, vec = np.arange(6) - 2.0, lambda d: np.array([dict((r.i, r.x) for r in d.collect()).get(i, 0.0) for i in range(6)])
    assert np.allclose(vec(linalg.spmv(m, x)), a @ v) and np.allclose(vec(linalg.spmv(m, x, trans=True)), a.T @ v)
    assert np.allclose(vec(linalg.spmv(m, x, 2.0, 3.0, x)), 2 * a @ v + 3 * v)
    for p in (Placement.rows(4), Placement.cols(4), Placement.blocks(2, 2)):
        assert np.allclose(vec(linalg.spmv(m, x, placement=p)), a @ v)
    assert np.allclose(dense(linalg.spgemm(m, m), 6), a @ a) and np.allclose(dense(linalg.add(m, linalg.transpose(m), 2, -1), 6), 2 * a - a.T)
    assert linalg.amax(x) == 5 and linalg.asum(x) == np.abs(v).sum() and np.allclose(vec(linalg.axpy(2.0, x, linalg.scal(3.0, x))), 5 * v)
    assert np.allclose(vec(linalg.multiply(x, x)), v * v) and np.allclose(vec(linalg.row_sums(m)), a.sum(1)) and np.allclose(vec(linalg.col_sums(m)), a.sum(0))
    s = np.abs(a) + np.abs(a).T
    sm = spark.createDataFrame([(i, j, float(s[i, j])) for i in range(6) for j in range(6) if s[i, j]], "src long, dst long, weight double")
    assert np.allclose(dense(linalg.laplacian(sm), 6).sum(1), 0)
    e = linalg.lanczos(linalg.laplacian(sm, "sym"), 2, ncv=6, which="SA")
    d = np.diag(1 / np.sqrt(s.sum(1)))
    want = np.sort(np.linalg.eigvalsh(np.eye(6) - d @ s @ d))[:2]
    assert np.allclose(e.values, want, atol=1e-6)


def test_spectral_finds_planted_blocks(spark):
    g, truth = generate.planted_blocks(spark, 7)
    got = spectral.spectral_clustering(g, 2, tol=1e-2, max_restarts=1, ncv=10)
    both = got.where("cluster >= 0").join(truth, "vid").select("cluster", "block")
    assert measures.cluster_agreement(both, "cluster", "block") >= 0.95


@pytest.mark.parametrize("method", ["multilevel", "local"])
def test_partition_is_balanced_and_no_worse_than_hashing(hop, method):
    p = stage(partition.partition_graph(hop, 2, rounds=2, method=method))
    assert p.count() == hop.vertices.count() and measures.imbalance(p) <= 1.25
    hashed = hop.vertices.select("vid", F.pmod(F.xxhash64("vid"), F.lit(2)).alias("part"))
    assert measures.edge_cut(hop.edges, p).first().cut <= measures.edge_cut(hop.edges, hashed).first().cut


def test_partition_finds_planted_blocks_through_levels(spark):
    g, truth = generate.planted_blocks(spark, 7)
    p = stage(partition.partition_graph(g, 2, rounds=2))
    assert measures.imbalance(p) <= 1.1
    assert measures.edge_cut(g.edges, p).first().cut <= 2 * measures.edge_cut(g.edges, truth.withColumnRenamed("block", "part")).first().cut


def test_partition_of_small_graphs(spark):
    none = Graph.of(spark.createDataFrame([], "src long, dst long, weight double"))
    assert partition.partition_graph(none, 3).count() == 0
    pair = Graph.of(spark.createDataFrame([(4, 9, 1.0), (9, 9, 5.0)], "src long, dst long, weight double"))
    assert {r.vid for r in partition.partition_graph(pair, 2, rounds=1).collect()} == {4, 9}
    with pytest.raises(ValueError, match="known method"):
        partition.partition_graph(pair, 2, method="other")


def test_bisection_cuts_the_bridge():
    w = np.zeros((8, 8))
    for side in (range(4), range(4, 8)):
        for x in side:
            for y in side:
                w[x, y] = x != y
    w[3, 4] = w[4, 3] = 1
    parts = partition.bisect(w, np.ones(8), 2)
    assert len(set(parts[:4])) == len(set(parts[4:])) == 1 and parts[0] != parts[4]


def plain_cuthill_mckee(near, start):
    """Vertices in the order in which a queue visits them, those of one parent by degree."""
    order, seen = [start], {start}
    for v in order:
        new = sorted(near[v] - seen, key=lambda w: (len(near[w]), w))
        seen.update(new)
        order += new
    return order


def test_bandwidth_order_is_reverse_cuthill_mckee(spark):
    rng = np.random.default_rng(3)
    at = [int(x) for x in rng.permutation(60)]
    e = [(at[i], at[i + d], 1.0) for i in range(60) for d in (1, 2, 3) if i + d < 60 and not (i < 40 <= i + d)] + [(at[5], at[5], 1.0)]
    g = Graph.of(spark.createDataFrame(e, "src long, dst long, weight double"))
    got = partition.bandwidth_order(g)
    position = {r.vid: r.position for r in got.collect()}
    assert sorted(position.values()) == list(range(60))
    near = defaultdict(set)
    for a, b, _ in e:
        if a != b:
            near[a].add(b)
            near[b].add(a)
    turned = sorted(position, key=lambda v: -position[v])
    for part in (at[:40], at[40:]):
        mine = [v for v in turned if v in set(part)]
        assert mine == plain_cuthill_mckee(near, mine[0])
    given = spark.createDataFrame([(v, v) for v in range(60)], "vid long, position long")
    assert partition.bandwidth(g, got).first().bandwidth <= 6 < partition.bandwidth(g, given).first().bandwidth


def test_bandwidth_order_of_an_empty_graph(spark):
    empty = Graph(spark.createDataFrame([], "vid long"), spark.createDataFrame([], "src long, dst long, weight double"))
    assert partition.bandwidth_order(empty).collect() == []


def test_nested_dissection_fills_less_than_the_given_order(spark):
    side = 8
    e = [(r * side + c, r * side + c + d, 1.0) for r in range(side) for c in range(side) for d in ((1,) if c + 1 < side else ()) + ((side,) if r + 1 < side else ())]
    at = {r.vid: r.position for r in partition.fill_order(Graph.of(spark.createDataFrame(e, "src long, dst long, weight double")), 4).collect()}
    assert sorted(at.values()) == list(range(side * side))

    def fill(position):
        near, added = defaultdict(set), 0
        for s, d, _ in e:
            near[position[s]].add(position[d])
            near[position[d]].add(position[s])
        for k in range(side * side):
            later = {x for x in near[k] if x > k}
            for x in later:
                added += len(later - near[x]) - 1
                near[x] |= later - {x}
        return added

    assert fill(at) < fill({v: v for v in range(side * side)})


def test_rmat(spark):
    with pytest.raises(ValueError, match="sum to"):
        generate.rmat_edges(spark, 4, d=0.30)
    assert generate.rmat_edges(spark, 4, d=0.30, normalise=True).count() == 256
    e = generate.rmat_edges(spark, 10).distinct().agg(F.count("*"), F.sum("src"), F.sum("dst")).first()
    assert tuple(e) == (15484, 6426763, 6414089)
    assert generate.rmat_edges(spark, 6, fast=True).agg(F.max("src")).first()[0] < 64


def test_placement(spark):
    df = spark.range(100).select(owner("id", 8).alias("o"), local_id("id", 8).alias("l"), "id")
    assert df.where(global_id("o", "l", 8) != F.col("id")).isEmpty()
    with pytest.raises(ValueError):
        Placement.rows(6)
    e = spark.createDataFrame([(a, b, 1.0) for a in range(8) for b in range(8)], "src long, dst long, weight double")
    placed = Placement.blocks(2, 2).place(e).withColumn("at", F.spark_partition_id())
    assert placed.where("at != part").isEmpty()


def test_message_counts_choose_delivery(spark, many):
    g, edges = many
    c = measures.count_messages(g, 4).first()
    assert c.plain == len(edges) and c.combine == len({(a & 3, b) for a, b in edges}) and c.sendall == len({(a, b & 3) for a, b in edges})
    star = graph(spark, [(0, 4 * k) for k in range(1, 40)])
    assert choose_delivery(star, 4) == "sendall"
    into = graph(spark, [(k, k % 9 if k % 2 else 0) for k in range(10, 90)])
    assert choose_delivery(into, 4) != "sendall"


def test_hubs_are_spread(spark):
    """A vertex with most of the edges, in and out: no place holds more than a fair share and some."""
    star = [(0, k) for k in range(1, 2000)] + [(k, 0) for k in range(1, 2000)] + [(k, k + 1) for k in range(1, 200)]
    g = graph(spark, star)
    assert [r.vid for r in hubs(g.edges, 8).collect()] == [0]
    program = VertexProgram(init={"x": F.lit(1).cast("long")}, message=F.col("x"), apply={"x": F.coalesce("msg", F.lit(0)).cast("long")})
    with pinned(spark, 8):
        via = {d: Deliverer(g.edges, program, d, 8, None) for d in ("sendall", "split")}
        most = {d: max(r["count"] for r in v.edges.groupBy(F.spark_partition_id()).count().collect()) for d, v in via.items()}
        for v in via.values():
            v.close()
    assert most["split"] < 1.5 * len(star) / 8 < most["sendall"]
    got = {r.vid: r.x for r in iterate(g, program, "split", 1, 8)[0].collect()}
    assert got == {v: sum(b == v for _, b in star) for v in range(2000)}


def test_messages_to_named_vertices_and_changed_edges(spark):
    g = graph(spark, [(0, 1), (1, 2), (2, 0)], [7])
    assert {r.vid: r.heard for r in programs.halved(g).collect()} == {0: 3, 1: 2, 2: 1, 7: 0}  # 7 names 3, which is no vertex
    for delivery in ("plain", "combine", "sendall", "grid", "split"):
        got = {r.vid: r.walks for r in programs.ascending_walks(g, 2, delivery).collect()}
        assert got == {0: 1, 1: 2, 2: 2, 7: 0}, delivery
    with pytest.raises(ValueError):
        iterate(g, VertexProgram(init={"x": F.lit(0)}, message=None, apply={}))


def test_closure_programs(spark):
    g = graph(spark, [(0, 1), (1, 2), (2, 3), (0, 3)], [9])

    def longest(step, vid, state, messages):
        far = max(messages, default=state["far"])
        grew = step == 1 or far > state["far"]
        to = ((9, far + 1), (404, far)) if grew and vid == 3 else ()
        return Outcome({"far": max(far, state["far"])}, message=far + 1 if grew else None, to=to)

    out, steps = iterate_closure(g, ClosureProgram(longest, {"far": F.lit(0)}, {"far": "int"}, "int"))
    assert {r.vid: r.far for r in out.collect()} == {0: 0, 1: 1, 2: 2, 3: 3, 9: 4} and steps <= 6
    votes = {r.vid: r.label for r in programs.label_votes(graph(spark, [(0, 2), (1, 2), (1, 3), (0, 3)]), 2).collect()}
    assert votes == {0: 0, 1: 1, 2: 0, 3: 0}
    empty = Graph(g.vertices.where("false"), g.edges.where("false"))
    assert programs.label_votes(empty).count() == 0 and programs.largest_value(empty, "split").count() == 0


def test_agreement_and_modularity(spark):
    rows = [(0, 0, "a"), (1, 0, "a"), (2, 1, "b"), (3, 1, "b")]
    df = spark.createDataFrame(rows, "vid long, part int, other string")
    assert measures.adjusted_rand(df, "part", "other").first().ari == 1.0
    assert measures.adjusted_rand(df.withColumn("one", F.lit(1)), "one", "one").first().ari == 1.0
    g = graph(spark, [(0, 1), (1, 0), (2, 3), (3, 2)])
    assert measures.modularity(g.edges, df).first().modularity == pytest.approx(0.5)


def test_rmat_source_equals_the_generator(spark):
    sources.register(spark)
    same = spark.read.format("graph_rmat").option("scale", 5).option("partitions", 3).load()
    want = generate.rmat_edges(spark, 5)
    assert same.exceptAll(want).isEmpty() and want.exceptAll(same).isEmpty()


def test_edits_and_matrix(spark):
    g = graph(spark, [(0, 1, 2), (1, 2, 3), (2, 2, 1)])
    assert g.update_edge_attr(spark.createDataFrame([(0, 1, 9.0)], "src long, dst long, weight double"), "weight").edges.agg(F.sum("weight")).first()[0] == 13
    assert g.remove_vertices(spark.createDataFrame([(2,)], "vid long")).edges.count() == 1
    m = matrix.to_matrix(g, Placement.blocks(2, 2))
    assert m.flat().count() == 3 and matrix.neighbors(m, spark.createDataFrame([(2,)], "vid long"), "in").count() == 2
    assert matrix.edge_attrs(m, spark.createDataFrame([(1, 2)], "src long, dst long")).first().weight == 3
    assert matrix.vertex_attrs(m, spark.createDataFrame([(1,)], "vid long")).count() == 1


@pytest.mark.parametrize("fmt", ["text", "csv", "json", "parquet", "orc"])
def test_io_round_trip(spark, hop, fmt, tmp_path):
    sep = {"sep": "\t"} if fmt == "text" else {"sep": ","}
    io.write_edges(Graph(hop.vertices, hop.edges.repartition(7)), f"{tmp_path}/g", fmt, **sep)
    back = io.read_edges(spark, f"{tmp_path}/g", fmt, **sep).edges
    assert back.count() == hop.edges.count() and back.exceptAll(hop.edges.select("src", "dst", "weight")).isEmpty()


def test_text_with_comments_and_no_final_newline(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# a comment\n1\t2\t0.5\n\n3\t4\nbad line\n5\t6\t7")
    got = sorted(tuple(r) for r in io.read_edges(spark, str(tmp_path / "e.txt")).edges.collect())
    assert got == [(1, 2, 0.5), (3, 4, 1.0), (5, 6, 7.0)]


def test_ids(spark):
    df = spark.createDataFrame([(f"k{k % 37:02d}",) for k in range(100)], "k string").repartition(5)
    for method in ("rank", "offset"):
        got = {r.k: r.vid for r in io.assign_ids(df, "k", method).collect()}
        assert got == {f"k{k:02d}": k for k in range(37)}


def test_baselines_agree(hop):
    want = {r.vid: r.rank for r in pagerank.pagerank(hop, max_iter=2)[0].collect()}
    for f in (lambda: baselines.object_pagerank(hop, max_iter=2, threads=2), lambda: baselines.matvec_pagerank(hop, max_iter=2), lambda: baselines.naive_loop(hop, max_iter=2)):
        got = {r.vid: r.rank for r in f().collect()}
        assert max(abs(got[v] - want[v]) for v in want) < 1e-12


def test_collectives(spark):
    df = spark.range(20).select(F.col("id").alias("k"), (F.col("id") % 4).cast("int").alias("p"))
    assert collectives.emulated_allreduce(df, "k", "p", 4) == 190 == collectives.allreduce(df, F.sum("k").alias("s")).first().s
    assert [r.scan for r in collectives.scan(df, "k", "k").orderBy("k").collect()] == np.cumsum(range(20)).tolist()
    assert collectives.submit(lambda: 7).result() == 7
    assert collectives.barrier(df.repartition(2)).count() == 20
    with pytest.raises(ValueError):
        collectives.gather(df, limit=5)


def test_memory_steps(spark):
    store = StepStore(keep_last=1)
    for k in range(3):
        store.put(spark.range(1000).withColumn("k", F.lit(k)))
    assert len(store.held) == 1 and stored_bytes(spark) > 0
    store.clear()
    assert profile("offheap")["spark.memory.offHeap.enabled"] == "true"


def test_late_events_are_dropped(spark, tmp_path):
    times = [("2024-01-01 00:00:00", 1), ("2024-01-03 00:00:00", 1), ("2024-01-01 00:00:01", 1)]
    for k, (t, u) in enumerate(times):
        spark.createDataFrame([(t, u, 1.0)], "ts string, user_id long, value double").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/f{k}")
    src = f"{tmp_path}/in/*"
    events = stream.event_stream(spark, src)
    out = stream.run_available(stream.windowed_degree(events, "1 hour"))
    assert sum(r.n for r in out.collect()) <= 2


def test_incremental_components(spark, tmp_path):
    for k, e in enumerate([[(1, 2), (5, 6)], [(2, 5)]]):
        spark.createDataFrame(e, "src long, dst long").coalesce(1).write.parquet(f"{tmp_path}/in/f{k}")
    edges = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    stream.incremental_components(edges, f"{tmp_path}/labels").start().awaitTermination()
    assert {(r.vid, r.comp) for r in spark.read.parquet(f"{tmp_path}/labels/1").collect()} == {(1, 1), (2, 1), (5, 1), (6, 1)}


def test_frame_operators(spark):
    a = spark.createDataFrame([(1, 1.0), (1, 5.0), (2, 3.0)], "k long, t double")
    b = spark.createDataFrame([(1, 0.5, "x"), (1, 4.0, "y")], "k long, t double, v string")
    assert sorted((r.k, r.t, r.v) for r in frame.join_asof(a, b, "k", "t", "v").collect()) == [(1, 1.0, "x"), (1, 5.0, "y"), (2, 3.0, None)]
    assert sorted((r.k, r.t, r.v) for r in frame.join_asof(a, b, "k", "t", "v", "forward").collect()) == [(1, 1.0, "y"), (1, 5.0, None), (2, 3.0, None)]
    assert frame.join_broadcast(a, b, "k", limit=0).count() == 4
    assert frame.planned_bytes(a) > 0


def test_working_tables_are_shared(spark):
    folder = spark.conf.get("spark.checkpoint.dir", None)
    assert fresh_path(spark, "x").startswith(folder or "file:")
