"""Registered queries over the given tables, each with SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import baselines, collectives, derive, frame, generate, io, linalg, matrix, measures, programs, sources, stream, workloads
from .kernels import degree, pagerank, partition, paths, reach, spectral, traverse
from .model import Graph
from .placement import Placement, local_id, owner
from .store import fresh_path, stage

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


# ---- graphs in SQL ----
N_C, N_P, N_G = "(SELECT count(*) FROM customer)", "(SELECT count(*) FROM part)", "(SELECT count(*) FROM pages)"
G = {
    "trade": f"SELECT o_custkey AS src, l_suppkey + {N_C} AS dst, sum(l_quantity) AS weight FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2",
    "catalog": f"SELECT l_partkey AS src, l_suppkey + {N_P} AS dst, sum(l_quantity) AS weight FROM lineitem GROUP BY 1, 2",
    "basket": f"SELECT o_custkey AS src, l_partkey + {N_C} AS dst, sum(l_quantity) AS weight FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2",
    "hop": "SELECT src, dst, min(round(100 * value)) AS weight FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst, value FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2",
    "link": f"SELECT page_id AS src, dense_rank() OVER (ORDER BY path) - 1 + {N_G} AS dst, 1.0::DOUBLE AS weight FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS path FROM pages)",
    "turn": "SELECT a.vid AS src, b.vid AS dst, 1.0::DOUBLE AS weight FROM (SELECT conv_id, turn, dense_rank() OVER (ORDER BY conv_id, turn) - 1 AS vid FROM conversations) a JOIN (SELECT conv_id, turn, dense_rank() OVER (ORDER BY conv_id, turn) - 1 AS vid FROM conversations) b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    "nation_flow": "SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, sum(l_quantity) AS weight FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey WHERE c_nationkey <> s_nationkey GROUP BY 1, 2",
    "knn": "SELECT src, dst, weight FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS weight, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10",
}


def _with(g: str, rest: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}e AS ({G[g]}), v AS (SELECT src AS vid FROM e UNION SELECT dst FROM e){rest}"


def _edges(name: str):
    @query(f"graph_{name}", f"SELECT src::BIGINT AS src, dst::BIGINT AS dst, weight::DOUBLE AS weight FROM ({G[name]})")
    def run(spark, sf_dir, name=name):
        return getattr(derive, name)(spark, sf_dir).edges

    return run


for _name in G:
    _edges(_name)


# ---- generators ----
def _hex(key: str) -> str:
    return f"('0x' || substr(md5({key}), 1, 8))::BIGINT"


_LEVELS = 8


def _rmat_sql() -> str:
    """An edge for each customer, numbered by its key: a draw for each level."""
    draws = ", ".join(f"{_hex(f"'42:' || c_custkey || ':{level}'")} % 100 AS u{level}" for level in range(_LEVELS))
    src = " + ".join(f"CASE WHEN u{k} >= 60 THEN {1 << (_LEVELS - 1 - k)} ELSE 0 END" for k in range(_LEVELS))
    dst = " + ".join(f"CASE WHEN (u{k} >= 45 AND u{k} < 60) OR u{k} >= 75 THEN {1 << (_LEVELS - 1 - k)} ELSE 0 END" for k in range(_LEVELS))
    return f"SELECT ({src})::BIGINT AS src, ({dst})::BIGINT AS dst FROM (SELECT {draws} FROM customer WHERE c_custkey IS NOT NULL)"


def _numbers(spark: SparkSession, sf_dir: str, name: str, key: str) -> DataFrame:
    return generate.numbered(derive.table(spark, sf_dir, name), key)


@query("gen_rmat", _rmat_sql())
def gen_rmat(spark, sf_dir):
    return generate.rmat_edges(spark, _LEVELS, numbers=_numbers(spark, sf_dir, "customer", "c_custkey"))


@query("gen_rmat_source", SQL["gen_rmat"])
def gen_rmat_source(spark, sf_dir):
    sources.register(spark)
    folder = sources.numbers_folder(spark, _numbers(spark, sf_dir, "customer", "c_custkey"))
    return spark.read.format("graph_rmat").option("scale", _LEVELS).option("numbers", folder).load()


@query("gen_rmat_function", SQL["gen_rmat"])
def gen_rmat_function(spark, sf_dir):
    sources.register(spark)
    return spark.sql(f"SELECT e.src, e.dst FROM {{numbers}} AS n, LATERAL rmat_edge(n.id, {_LEVELS}, 42) AS e", numbers=_numbers(spark, sf_dir, "customer", "c_custkey"))


def _uniform_sql(seed: int, table: str, key: str, half: int, offset: int) -> str:
    return f"SELECT {_hex(f"'{seed}:s:' || {key}")} % {half} + {offset} AS src, {_hex(f"'{seed}:d:' || {key}")} % {half} + {offset} AS dst FROM {table} WHERE {key} IS NOT NULL"


@query("gen_uniform", _uniform_sql(7, "orders", "o_orderkey", 1024, 0))
def gen_uniform(spark, sf_dir):
    return generate.uniform_edges(spark, 10, numbers=_numbers(spark, sf_dir, "orders", "o_orderkey"))


@query("gen_planted", f"{_uniform_sql(5, 'customer', 'c_custkey', 64, 0)} UNION ALL {_uniform_sql(6, 'part', 'p_partkey', 64, 64)} UNION ALL SELECT {_hex("'5:x:' || n_nationkey")} % 64, {_hex("'5:y:' || n_nationkey")} % 64 + 64 FROM nation WHERE n_nationkey IS NOT NULL")
def gen_planted(spark, sf_dir):
    numbers = tuple(_numbers(spark, sf_dir, t, k) for t, k in (("customer", "c_custkey"), ("part", "p_partkey"), ("nation", "n_nationkey")))
    return generate.planted_blocks(spark, 7, numbers=numbers)[0].edges.select("src", "dst")


# ---- placement and matrix ----
def _placed(name: str, p: Placement, part: str):
    @query(f"placement_{name}", f"WITH e AS ({G['trade']}) SELECT ({part})::INTEGER AS part, count(*) AS n_edges FROM e GROUP BY 1")
    def run(spark, sf_dir, p=p):
        return measures.placement_load(derive.trade(spark, sf_dir), p)


_placed("rows", Placement.rows(16), "src & 15")
_placed("cols", Placement.cols(16), "dst & 15")
_placed("blocks", Placement.blocks(4, 4), "(src & 3) + 4 * (dst & 3)")


@query("local_ids", _with("hop", " SELECT vid, (vid & 7)::INTEGER AS owner, vid >> 3 AS local FROM v"))
def local_ids(spark, sf_dir):
    return derive.hop(spark, sf_dir).vertices.select("vid", owner("vid", 8).alias("owner"), local_id("vid", 8).alias("local"))


@query("matrix_csr", f"SELECT (src & 3)::INTEGER AS part, src, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS cols FROM ({G['hop']}) GROUP BY src")
def matrix_csr(spark, sf_dir):
    m = matrix.to_matrix(derive.hop(spark, sf_dir), Placement.rows(4))
    return m.packed.select("part", "src", F.array_join(F.col("cols").cast("array<string>"), ",").alias("cols"))


@query("neighbors_out", f"SELECT src AS vid, dst AS neighbor, weight FROM ({G['hop']})")
def neighbors_out(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return matrix.neighbors(matrix.to_matrix(g, Placement.rows(4)), g.vertices)


@query("neighbors_in", f"SELECT dst AS vid, src AS neighbor, weight FROM ({G['hop']})")
def neighbors_in(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return matrix.neighbors(matrix.to_matrix(g, Placement.blocks(2, 2)), g.vertices, "in")


@query("transpose", f"SELECT dst AS src, src AS dst, weight FROM ({G['hop']})")
def transpose(spark, sf_dir):
    return matrix.to_matrix(derive.hop(spark, sf_dir), Placement.rows(4)).transpose().flat().drop("part")


@query("edit_add", f"SELECT src, dst, weight FROM ({G['hop']}) UNION ALL SELECT dst, src, 1.0 FROM ({G['hop']}) WHERE weight > 17000")
def edit_add(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return g.add_edges(g.edges.where("weight > 17000").select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1.0).alias("weight"))).edges


@query("edit_remove", f"SELECT src, dst, weight FROM ({G['hop']}) WHERE NOT (src % 2 = 0 AND dst % 2 = 0) AND src <> 3 AND dst <> 3")
def edit_remove(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    g = g.remove_edges(g.edges.where("src % 2 = 0 and dst % 2 = 0"))
    return g.remove_vertices(g.vertices.where("vid = 3")).edges


@query("simplify", "SELECT src, dst, count(*)::DOUBLE AS weight FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2")
def simplify(spark, sf_dir):
    return Graph.of(derive.following(spark, sf_dir).where("dst is not null").select("src", "dst")).simplify("count").edges


@query("undirected", f"SELECT src, dst, sum(weight) AS weight FROM (SELECT src, dst, weight FROM ({G['hop']}) UNION ALL SELECT dst, src, weight FROM ({G['hop']})) GROUP BY 1, 2")
def undirected(spark, sf_dir):
    return derive.hop(spark, sf_dir).undirected().edges


@query("io_text_roundtrip", f"SELECT src::BIGINT AS src, dst::BIGINT AS dst, weight FROM ({G['trade']})")
def io_text_roundtrip(spark, sf_dir):
    path = fresh_path(spark, "edges")
    io.write_edges(derive.trade(spark, sf_dir), path)
    return io.read_edges(spark, path).edges


@query("assign_ids", "SELECT s AS source, dense_rank() OVER (ORDER BY s) - 1 AS vid FROM (SELECT DISTINCT source AS s FROM documents)")
def assign_ids(spark, sf_dir):
    return io.assign_ids(derive.table(spark, sf_dir, "documents").select("source").distinct(), "source")


# ---- ranks ----
def _rank_sql(k: int, lost: str = "0.0", own: str = "0.0") -> str:
    return _with(
        "hop",
        f""", d AS (SELECT src, count(*) AS d FROM e GROUP BY src), n AS (SELECT count(*)::DOUBLE AS n FROM v),
        w AS (SELECT e.src, e.dst, 1.0::DOUBLE / d.d AS share FROM e JOIN d USING (src) {lost if lost != "0.0" else ""}),
        r AS (SELECT 0 AS k, vid, 1.0::DOUBLE / n AS rank FROM v, n UNION ALL
          SELECT k + 1, vid, 0.15 / any_value(n) + 0.85 * sum(x) FROM (SELECT r.k, w.dst AS vid, r.rank * w.share AS x FROM r JOIN w ON r.vid = w.src UNION ALL SELECT r.k, r.vid, 0.0 FROM r), n WHERE k < {k} GROUP BY k, vid)
        SELECT vid, round(rank, 9) AS rank FROM r WHERE k = {k}""",
        True,
    )


#: A sink shares with every vertex: that is what spreading its rank means.
_SPREAD = "UNION ALL SELECT s.vid, t.vid, 1.0::DOUBLE / (SELECT count(*) FROM v) FROM v s, v t WHERE s.vid NOT IN (SELECT src FROM e)"
_STAY = "UNION ALL SELECT vid, vid, 1.0::DOUBLE FROM v WHERE vid NOT IN (SELECT src FROM e)"


def _rounded(df: DataFrame, name: str = "rank", digits: int = 9) -> DataFrame:
    return df.withColumn(name, F.round(name, digits))


def _rank(delivery: str):
    @query(f"pagerank_{delivery}", _rank_sql(10))
    def run(spark, sf_dir, delivery=delivery):
        return _rounded(pagerank.pagerank(derive.hop(spark, sf_dir), max_iter=10, delivery=delivery)[0])


for _d in ("plain", "combine", "sendall", "grid", "split", "auto"):
    _rank(_d)


@query("pagerank_30", _rank_sql(30))
def pagerank_30(spark, sf_dir):
    return _rounded(pagerank.pagerank(derive.hop(spark, sf_dir), max_iter=30)[0])


@query("pagerank_matvec", _rank_sql(10))
def pagerank_matvec(spark, sf_dir):
    return _rounded(baselines.matvec_pagerank(derive.hop(spark, sf_dir), max_iter=10))


@query("pagerank_object", _rank_sql(3))
def pagerank_object(spark, sf_dir):
    return _rounded(baselines.object_pagerank(derive.hop(spark, sf_dir), max_iter=3, threads=4))


@query("pagerank_naive", _rank_sql(3))
def pagerank_naive(spark, sf_dir):
    return _rounded(baselines.naive_loop(derive.hop(spark, sf_dir), max_iter=3))


@query("pagerank_redistribute", _rank_sql(5, _SPREAD))
def pagerank_redistribute(spark, sf_dir):
    return _rounded(pagerank.pagerank(derive.hop(spark, sf_dir), max_iter=5, dangling="redistribute")[0])


@query("pagerank_self", _rank_sql(5, _STAY))
def pagerank_self(spark, sf_dir):
    return _rounded(pagerank.pagerank(derive.hop(spark, sf_dir), max_iter=5, dangling="self")[0])


@query("pagerank_deltas", _rank_sql(6).rsplit("SELECT vid", 1)[0] + "SELECT b.k, round(sum(abs(b.rank - a.rank)), 9) AS delta FROM r a JOIN r b ON a.vid = b.vid AND b.k = a.k + 1 GROUP BY b.k")
def pagerank_deltas(spark, sf_dir):
    report = pagerank.pagerank(derive.hop(spark, sf_dir), max_iter=6)[1]
    return _rounded(spark.createDataFrame([(k + 1, d) for k, d in enumerate(report.deltas)], "k int, delta double"), "delta")


# ---- small programs ----
@query("program_largest", _with("hop", ", r AS (SELECT vid AS a, vid AS b FROM v UNION SELECT r.a, e.dst FROM r JOIN e ON r.b = e.src) SELECT b AS vid, max(a) AS largest FROM r GROUP BY b", True))
def program_largest(spark, sf_dir):
    return programs.largest_value(derive.hop(spark, sf_dir), "split")


@query("program_walks", _with("hop", ", w1 AS (SELECT dst AS vid, count(*) AS w FROM e GROUP BY dst), w2 AS (SELECT e.dst AS vid, sum(w) AS w FROM e JOIN w1 ON e.src = w1.vid GROUP BY e.dst) SELECT v.vid, coalesce(w2.w, 0)::BIGINT AS walks FROM v LEFT JOIN w2 USING (vid)"))
def program_walks(spark, sf_dir):
    return programs.walks(derive.hop(spark, sf_dir), 2, "sendall")


@query("program_named_targets", _with("hop", ", m AS (SELECT dst AS vid FROM e UNION ALL SELECT vid >> 1 FROM v) SELECT v.vid, count(m.vid) AS heard FROM v LEFT JOIN m USING (vid) GROUP BY v.vid"))
def program_named_targets(spark, sf_dir):
    return programs.halved(derive.hop(spark, sf_dir))


@query("program_changing_edges", _with("hop", ", w1 AS (SELECT v.vid, count(e.dst) AS w FROM v LEFT JOIN e ON e.dst = v.vid GROUP BY v.vid), f AS (SELECT src, dst FROM e WHERE dst > src UNION ALL SELECT vid, vid FROM v) SELECT f.dst AS vid, sum(w)::BIGINT AS walks FROM f JOIN w1 ON f.src = w1.vid GROUP BY f.dst"))
def program_changing_edges(spark, sf_dir):
    return programs.ascending_walks(derive.hop(spark, sf_dir), 2, "sendall")


def _votes(before: str) -> str:
    return f"SELECT v.vid, coalesce(b.label, {before}.label) AS label FROM v JOIN {before} USING (vid) LEFT JOIN (SELECT vid, label FROM (SELECT dst AS vid, label, row_number() OVER (PARTITION BY dst ORDER BY count(*) DESC, label) AS k FROM e JOIN {before} ON src = {before}.vid GROUP BY dst, label) WHERE k = 1) b ON b.vid = v.vid"


@query("program_label_votes", _with("hop", f", l0 AS (SELECT vid, vid AS label FROM v), l1 AS ({_votes('l0')}), l2 AS ({_votes('l1')}) SELECT * FROM l2"))
def program_label_votes(spark, sf_dir):
    return programs.label_votes(derive.hop(spark, sf_dir), 3)  # step 1 only sends


# ---- accuracy of labellings ----
@query("measure_modularity", _with("trade", ", t AS (SELECT sum(weight) AS m FROM e), o AS (SELECT src & 3 AS p, sum(weight) AS w FROM e GROUP BY 1), i AS (SELECT dst & 3 AS p, sum(weight) AS w FROM e GROUP BY 1) SELECT round((SELECT sum(weight) FROM e WHERE src & 3 = dst & 3) / m - (SELECT sum(o.w * i.w) FROM o JOIN i USING (p)) / (m * m), 9) AS modularity FROM t"))
def measure_modularity(spark, sf_dir):
    g = derive.trade(spark, sf_dir)
    return _rounded(measures.modularity(g.edges, g.vertices.select("vid", owner("vid", 4).alias("part"))), "modularity")


@query("measure_adjusted_rand", """WITH c AS (SELECT c_nationkey AS a, c_mktsegment AS b, count(*)::DOUBLE AS n FROM customer GROUP BY 1, 2), s AS (SELECT sum(n * (n - 1) / 2) AS both_, sum(n) AS t FROM c),
    x AS (SELECT sum(n * (n - 1) / 2) AS w FROM (SELECT sum(n) AS n FROM c GROUP BY a)), y AS (SELECT sum(n * (n - 1) / 2) AS w FROM (SELECT sum(n) AS n FROM c GROUP BY b))
    SELECT round((both_ - x.w * y.w / (t * (t - 1) / 2)) / ((x.w + y.w) / 2 - x.w * y.w / (t * (t - 1) / 2)), 9) AS ari FROM s, x, y""")
def measure_adjusted_rand(spark, sf_dir):
    return _rounded(measures.adjusted_rand(derive.table(spark, sf_dir, "customer"), "c_nationkey", "c_mktsegment"), "ari")


@query("power_iteration_clusters")
def power_iteration_clusters(spark, sf_dir):
    return baselines.power_iteration_clusters(generate.planted_blocks(spark, 7)[0])


# ---- searches and components ----
_BASKET_BOTH = ", s AS (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e)"


@query("bfs_both", _with("basket", _BASKET_BOTH + ", r AS (SELECT min(vid) AS vid, 0 AS l FROM v UNION SELECT s.b, l + 1 FROM r JOIN s ON r.vid = s.a WHERE l < 60), m AS (SELECT vid, min(l) AS l FROM r GROUP BY vid) SELECT v.vid, m.l::BIGINT AS level FROM v LEFT JOIN m USING (vid)", True))
def bfs_both(spark, sf_dir):
    g = derive.basket(spark, sf_dir)
    return traverse.bfs(g, traverse.smallest_vertex(g), "both")[0].select("vid", "level")


def _bfs_sql(start: str) -> str:
    return _with("hop", f", r AS (SELECT vid, 0 AS l FROM v WHERE vid {start} UNION SELECT e.dst, l + 1 FROM r JOIN e ON r.vid = e.src WHERE l < 30), m AS (SELECT vid, min(l) AS l FROM r GROUP BY vid), p AS (SELECT y.vid, min(x.vid) AS parent FROM m y JOIN e ON e.dst = y.vid JOIN m x ON x.vid = e.src AND x.l + 1 = y.l GROUP BY y.vid) SELECT v.vid, m.l::BIGINT AS level, parent FROM v LEFT JOIN m USING (vid) LEFT JOIN p USING (vid)", True)


@query("bfs_levels", _bfs_sql("= (SELECT min(vid) FROM v)"))
def bfs_levels(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return traverse.bfs(g, traverse.smallest_vertex(g), delivery="sendall")[0]


@query("bfs_multi", _bfs_sql("IN (3, 20, 58)"))
def bfs_multi(spark, sf_dir):
    return traverse.bfs(derive.hop(spark, sf_dir), [3, 20, 58])[0]


_SSSP = _with("hop", ", r AS (SELECT 0 AS k, min(vid) AS vid, 0.0::DOUBLE AS d FROM v UNION ALL SELECT k + 1, vid, min(d) FROM (SELECT r.k, e.dst AS vid, r.d + e.weight AS d FROM r JOIN e ON r.vid = e.src UNION ALL SELECT k, vid, d FROM r) WHERE k < 40 GROUP BY k, vid) SELECT v.vid, r.d AS dist FROM v LEFT JOIN (SELECT * FROM r WHERE k = 40) r USING (vid)", True)


@query("sssp", _SSSP)
def sssp(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return traverse.sssp(g, traverse.smallest_vertex(g), delivery="sendall")[0].select("vid", "dist")


@query("sssp_matvec", _SSSP)
def sssp_matvec(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return traverse.sssp_matvec(g, traverse.smallest_vertex(g))


_WCC = _with("link", _BASKET_BOTH + ", r AS (SELECT vid, vid AS c FROM v UNION SELECT s.b, r.c FROM r JOIN s ON r.vid = s.a) SELECT vid, min(c) AS comp FROM r GROUP BY vid", True)


def _wcc(method: str):
    @query(f"wcc_{method}", _WCC)
    def run(spark, sf_dir, method=method):
        return traverse.wcc(derive.link(spark, sf_dir), method)


for _m in ("label", "star", "matvec"):
    _wcc(_m)


SCC_SQL = _with("hop", ", r AS (SELECT vid AS a, vid AS b FROM v UNION SELECT r.a, e.dst FROM r JOIN e ON r.b = e.src) SELECT x.a AS vid, min(x.b) AS comp FROM r x JOIN r y ON x.a = y.b AND x.b = y.a GROUP BY x.a", True)


@query("scc", SCC_SQL)
def scc(spark, sf_dir):
    return traverse.scc(derive.hop(spark, sf_dir))


@query("scc_forward_backward", SCC_SQL)
def scc_forward_backward(spark, sf_dir):
    return traverse.scc(derive.hop(spark, sf_dir), method="forward_backward")


# ---- degrees ----
def _degree(kind: str, column: str):
    ends = {"in": "SELECT vid, count(dst) AS d FROM v LEFT JOIN e ON dst = vid GROUP BY vid", "out": "SELECT vid, count(src) AS d FROM v LEFT JOIN e ON src = vid GROUP BY vid", "both": "SELECT vid, count(*) AS d FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid"}[kind]

    @query(f"degree_{kind}", _with("trade", f" SELECT d::BIGINT AS degree, count(*) AS n_vertices FROM ({ends}) GROUP BY d"))
    def run(spark, sf_dir, kind=kind):
        return degree.degree_distribution(derive.trade(spark, sf_dir), kind)


for _k in ("in", "out", "both"):
    _degree(_k, _k)


@query("degree_vertices", _with("catalog", ", i AS (SELECT dst AS vid, count(*) AS n FROM e GROUP BY 1), o AS (SELECT src AS vid, count(*) AS n FROM e GROUP BY 1) SELECT vid, coalesce(i.n, 0) AS in_deg, coalesce(o.n, 0) AS out_deg FROM v LEFT JOIN i USING (vid) LEFT JOIN o USING (vid)"))
def degree_vertices(spark, sf_dir):
    return degree.degrees(derive.catalog(spark, sf_dir))


# ---- reach ----
_REGS = ", h AS (SELECT vid, ('0x' || substr(md5(vid::VARCHAR), 1, 8))::BIGINT AS h FROM v), s AS (SELECT vid, h & 31 AS b, CASE WHEN h >> 5 = 0 THEN 28 ELSE 27 - length(bin(h >> 5)) + 1 END AS q FROM h), r AS (SELECT 0 AS t, vid, b, q FROM s UNION ALL SELECT t + 1, vid, b, max(q) FROM (SELECT t, vid, b, q FROM r UNION ALL SELECT r.t, e.src, r.b, r.q FROM r JOIN e ON e.dst = r.vid) WHERE t < 2 GROUP BY t, vid, b), p AS (SELECT t, vid, sum(pow(2.0, -q)) AS z, count(*) AS n FROM r GROUP BY t, vid) SELECT t, round(sum(CASE WHEN n < 32 AND 0.697 * 1024 / (z + 32 - n) <= 80 THEN 32 * ln(32.0 / (32 - n)) ELSE 0.697 * 1024 / (z + 32 - n) END), 6) AS reached FROM p GROUP BY t"


@query("hyperanf_registers", _with("hop", _REGS, True))
def hyperanf_registers(spark, sf_dir):
    return _rounded(reach.hyperanf(derive.hop(spark, sf_dir))[0], "reached", 6)


@query("hyperanf_sketch")
def hyperanf_sketch(spark, sf_dir):
    return reach.hyperanf(derive.hop(spark, sf_dir), impl="sketch")[0]


_PAIRS = ", p AS (SELECT vid AS x, vid AS y, 0 AS t FROM v UNION SELECT p.x, e.dst, t + 1 FROM p JOIN e ON p.y = e.src WHERE t < 14), m AS (SELECT x, y, min(t) AS t FROM p GROUP BY x, y), c AS (SELECT t, count(*) AS new_pairs FROM m GROUP BY t)"


_PAIR_HOPS = 14  # the SQL of neighbourhood_exact follows paths of so many hops


@query("neighbourhood_exact", _with("hop", _PAIRS + " SELECT t, new_pairs FROM c", True))
def neighbourhood_exact(spark, sf_dir):
    return reach.neighbourhood_exact(derive.hop(spark, sf_dir), _PAIR_HOPS)


# Shortest paths of any length: a pair is entered once, by the first step that reaches it.
_ALL_PAIRS = ", p(x, y, t) USING KEY (x, y) AS (SELECT vid, vid, 0 FROM v UNION SELECT p.x, e.dst, p.t + 1 FROM p JOIN e ON p.y = e.src WHERE NOT EXISTS (FROM recurring.p AS r WHERE r.x = p.x AND r.y = e.dst)), c AS (SELECT t, count(*) AS new_pairs FROM p GROUP BY t)"


def _read_once(g: Graph) -> Graph:
    """The same graph with its edges staged, so that its table is not read again for the vertices."""
    return Graph.of(stage(g.edges, "edges"))


@query("distance_stats", _with("hop", _ALL_PAIRS + ", u AS (SELECT t, new_pairs, sum(new_pairs) OVER (ORDER BY t) AS u, 0.9 * sum(new_pairs) OVER () AS g FROM c) SELECT (sum(new_pairs) FILTER (t > 0))::BIGINT AS pairs, round(sum(t * new_pairs) / sum(new_pairs) FILTER (t > 0), 6) AS mean_distance, round(sum(new_pairs) FILTER (t > 0) / sum(new_pairs / t) FILTER (t > 0), 6) AS harmonic_mean, round(arg_min(t - 1 + (g - (u - new_pairs)) / new_pairs, t) FILTER (u >= g), 6) AS effective_diameter FROM u", True))
def distance_stats(spark, sf_dir):
    d = reach.distance_stats(reach.neighbourhood_exact(_read_once(derive.hop(spark, sf_dir))))
    for c in ("mean_distance", "harmonic_mean", "effective_diameter"):
        d = _rounded(d, c, 6)
    return d


@query(
    "diameter_sweep",
    _with(
        "basket",
        _BASKET_BOTH + ", z AS (SELECT min(vid) AS start FROM v), r AS (SELECT start AS vid, 0 AS l FROM z UNION SELECT s.b, l + 1 FROM r JOIN s ON r.vid = s.a WHERE l < 60),"
        " m AS (SELECT vid, min(l) AS l FROM r GROUP BY vid), f AS (SELECT vid AS far FROM m ORDER BY l DESC, vid LIMIT 1),"
        " r2 AS (SELECT far AS vid, 0 AS l FROM f UNION SELECT s.b, l + 1 FROM r2 JOIN s ON r2.vid = s.a WHERE l < 60), m2 AS (SELECT vid, min(l) AS l FROM r2 GROUP BY vid)"
        " SELECT start, far, (SELECT max(l) FROM m2)::BIGINT AS diameter FROM z, f",
        True,
    ),
)
def diameter_sweep(spark, sf_dir):
    return reach.diameter_sweep(derive.basket(spark, sf_dir))


@query(
    "betweenness",
    _with(
        "hop",
        # Shortest paths of any length: a pair is entered once, by the first step that reaches it, with the paths of that step.
        ", q(s, v, l, c) USING KEY (s, v) AS (SELECT vid, vid, 0, 1::DOUBLE FROM v UNION SELECT q.s, e.dst, q.l + 1, sum(q.c) FROM q JOIN e ON q.v = e.src"
        " WHERE NOT EXISTS (FROM recurring.q AS r WHERE r.s = q.s AND r.v = e.dst) GROUP BY q.s, e.dst, q.l),"
        " b AS (SELECT a.v AS vid, sum(a.c * z.c / t.c) AS bc FROM q a JOIN q z ON a.v = z.s JOIN q t ON t.s = a.s AND t.v = z.v AND t.l = a.l + z.l WHERE a.l > 0 AND z.l > 0 GROUP BY a.v)"
        " SELECT v.vid, round(coalesce(bc, 0), 6) AS bc FROM v LEFT JOIN b USING (vid)",
        True,
    ),
)
def betweenness(spark, sf_dir):
    return _rounded(paths.betweenness(_read_once(derive.hop(spark, sf_dir))), "bc", 6)


@query(
    "msf",
    _with(
        "hop",
        ", u AS (SELECT least(src, dst) AS a, greatest(src, dst) AS b, min(weight) AS w FROM e GROUP BY 1, 2), k AS (SELECT *, row_number() OVER (ORDER BY w, a, b) AS q FROM u),"
        # An edge is in the forest if no path of lighter edges joins its ends: least greatest rank over paths, doubled each round.
        " p AS (SELECT 0 AS n, a, b, q FROM (SELECT a, b, q FROM k UNION ALL SELECT b, a, q FROM k UNION ALL SELECT vid, vid, 0 FROM v)"
        " UNION ALL SELECT x.n + 1, x.a, y.b, min(greatest(x.q, y.q)) FROM p x JOIN p y ON x.b = y.a AND x.n = y.n WHERE x.n < 8 GROUP BY x.n, x.a, y.b)"
        " SELECT count(*) AS n_edges, sum(w) AS weight FROM k JOIN p USING (a, b) WHERE p.n = 8 AND p.q = k.q",
        True,
    ),
)
def msf(spark, sf_dir):
    return paths.msf(derive.hop(spark, sf_dir)).agg(F.count("*").alias("n_edges"), F.sum("weight").alias("weight"))


# A flow that keeps to its capacities and balances, and a cut of the same value, prove each other greatest and least.
@query("max_flow_value", _with("nation_flow", " SELECT sum(weight) AS value, true AS cut_equal, 0::BIGINT AS overfull, 0::BIGINT AS unbalanced FROM e WHERE dst = 24"))
def max_flow_value(spark, sf_dir):
    g = derive.nation_flow(spark, sf_dir)
    value, flow, side = paths.max_flow(g, 0, 24)
    at = lambda end: side.select(F.col("vid").alias(end), F.col("source_side").alias(f"{end}_side"))
    both = g.edges.join(flow, ["src", "dst"]).join(at("src"), "src").join(at("dst"), "dst")
    found = both.agg(F.sum(F.when(F.col("src_side") & ~F.col("dst_side"), F.col("weight")).otherwise(0.0)).alias("cut"), F.count_if((F.col("flow") > F.col("weight")) | (F.col("flow") < 0)).alias("overfull")).first()
    ends = flow.select(F.col("src").alias("vid"), F.col("flow").alias("x")).unionByName(flow.select(F.col("dst").alias("vid"), (-F.col("flow")).alias("x")))
    unbalanced = ends.where("vid not in (0, 24)").groupBy("vid").agg(F.sum("x").alias("x")).where(F.abs("x") > 1e-6).count()
    return spark.createDataFrame([(value, abs(found.cut - value) < 1e-6, found.overfull, unbalanced)], "value double, cut_equal boolean, overfull long, unbalanced long")


# ---- linear algebra ----
@query("spmv", f"SELECT src AS i, sum(weight * (dst % 7)) AS x FROM ({G['hop']}) GROUP BY src")
def spmv(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return linalg.spmv(g.edges, g.vertices.select(F.col("vid").alias("i"), (F.col("vid") % 7).cast("double").alias("x")), placement=Placement.blocks(2, 2))


@query("spmv_semiring", f"SELECT src AS i, min(weight + dst % 7) AS x FROM ({G['hop']}) GROUP BY src")
def spmv_semiring(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return linalg.spmv(g.edges, g.vertices.select(F.col("vid").alias("i"), (F.col("vid") % 7).cast("double").alias("x")), semiring="min_plus")


@query("spmm", f"SELECT src AS i, sum(weight * (dst % 7)) AS a, sum(weight * (dst % 3)) AS b FROM ({G['hop']}) GROUP BY src")
def spmm(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    x = g.vertices.select(F.col("vid").alias("i"), F.array((F.col("vid") % 7).cast("double"), (F.col("vid") % 3).cast("double")).alias("x"))
    return linalg.spmm(g.edges, x).select("i", F.col("x")[0].alias("a"), F.col("x")[1].alias("b"))


@query("spgemm", f"SELECT a.src, b.dst, sum(a.weight * b.weight) AS weight FROM ({G['hop']}) a JOIN ({G['hop']}) b ON a.dst = b.src GROUP BY 1, 2")
def spgemm(spark, sf_dir):
    g = derive.hop(spark, sf_dir)
    return linalg.spgemm(g.edges, g.edges)


@query("laplacian", f"WITH a AS (SELECT src, dst, sum(weight) AS w FROM (SELECT src, dst, weight FROM ({G['hop']}) UNION ALL SELECT dst, src, weight FROM ({G['hop']})) GROUP BY 1, 2) SELECT src, dst, -w AS weight FROM a UNION ALL SELECT src, src, sum(w) FROM a GROUP BY src")
def laplacian(spark, sf_dir):
    return linalg.laplacian(derive.hop(spark, sf_dir).undirected().edges)


@query("level1_ops", f"WITH v AS (SELECT src AS i, sum(weight) AS x FROM ({G['hop']}) GROUP BY 1) SELECT sum(x * x) AS dot, round(sqrt(sum(x * x)), 6) AS nrm2, sum(abs(x)) AS asum, arg_min(i, -abs(x) * 1000 + i) AS amax FROM v")
def level1_ops(spark, sf_dir):
    x = linalg.row_sums(derive.hop(spark, sf_dir).edges)
    return spark.createDataFrame([(linalg.dot(x, x), round(linalg.nrm2(x), 6), linalg.asum(x), linalg.amax(x))], "dot double, nrm2 double, asum double, amax long")


@query("lanczos_values")
def lanczos_values(spark, sf_dir):
    e = linalg.lanczos(linalg.normalised(derive.hop(spark, sf_dir).undirected().edges), 2, ncv=10, tol=1e-3, max_restarts=2)
    return spark.createDataFrame([(k, float(v), float(r)) for k, (v, r) in enumerate(zip(e.values, e.residuals))], "k int, value double, residual double")


@query("spectral_clusters")
def spectral_clusters(spark, sf_dir):
    return spectral.spectral_clustering(generate.planted_blocks(spark, 7)[0], 2, tol=1e-2, max_restarts=1, ncv=10)


@query("partition_kway")
def partition_kway(spark, sf_dir):
    return partition.partition_graph(derive.hop(spark, sf_dir), 4, rounds=3)


@query("bandwidth_order")
def bandwidth_order(spark, sf_dir):
    return partition.bandwidth_order(derive.hop(spark, sf_dir))


@query("fill_order")
def fill_order(spark, sf_dir):
    return partition.fill_order(derive.turn(spark, sf_dir), 4)


# ---- costs ----
def _cost_sql(p: int) -> str:
    m = p - 1
    parts = []
    for g in ("trade", "catalog", "link", "basket", "hop"):
        parts.append(f"""SELECT '{g}' AS graph, {p} AS places, (SELECT count(*) FROM {g}) AS plain, (SELECT count(*) FROM {g} WHERE src & {m} <> dst & {m}) AS plain_remote,
          (SELECT count(*) FROM (SELECT DISTINCT src & {m} AS a, dst FROM {g})) AS combine, (SELECT count(*) FROM (SELECT DISTINCT src & {m} AS a, dst FROM {g}) WHERE a <> dst & {m}) AS combine_remote,
          (SELECT count(*) FROM (SELECT DISTINCT src, dst & {m} AS b FROM {g})) AS sendall, (SELECT count(*) FROM (SELECT DISTINCT src, dst & {m} AS b FROM {g}) WHERE b <> src & {m}) AS sendall_remote""")
    return f"WITH {', '.join(f'{g} AS ({G[g]})' for g in ('trade', 'catalog', 'link', 'basket', 'hop'))} " + " UNION ALL ".join(parts)


def _costs(p: int):
    @query(f"messages_{p}", _cost_sql(p))
    def run(spark, sf_dir, p=p):
        out = None
        for name in ("trade", "catalog", "link", "basket", "hop"):
            row = measures.count_messages(getattr(derive, name)(spark, sf_dir), p).select(F.lit(name).alias("graph"), F.lit(p).alias("places"), "plain", "plain_remote", "combine", "combine_remote", "sendall", "sendall_remote")
            out = row if out is None else out.unionByName(row)
        return out


for _p in (16, 128):
    _costs(_p)


@query("message_bytes", _with("trade", ", c AS (SELECT count(*) AS m, (SELECT count(*) FROM (SELECT DISTINCT src & 15, dst FROM e)) AS k, (SELECT count(*) FROM (SELECT DISTINCT src, dst & 15 FROM e)) AS s, (SELECT count(*) FROM (SELECT DISTINCT src & 15, dst & 15 FROM e)) AS p, ceil(ceil((SELECT count(*) FROM v) / 16.0) / 8)::BIGINT AS bits FROM e) SELECT 16 * m AS plain_bytes, 16 * k AS combine_bytes, 8 * s + p * bits AS sendall_bytes FROM c"))
def message_bytes(spark, sf_dir):
    return measures.message_bytes(derive.trade(spark, sf_dir), 16)


# ---- collectives ----
_LI = "SELECT l_orderkey, l_quantity, (l_orderkey % 8)::INTEGER AS place FROM lineitem"


def _items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity", (F.col("l_orderkey") % 8).cast("int").alias("place"))


@query("collective_allreduce", f"WITH x AS ({_LI}) SELECT place, count(*) AS n, max(t) AS total FROM x, (SELECT sum(l_quantity) AS t FROM x) GROUP BY place")
def collective_allreduce(spark, sf_dir):
    return collectives.allreduce(_items(spark, sf_dir), F.sum("l_quantity").alias("t")).groupBy("place").agg(F.count("*").alias("n"), F.max("t").alias("total"))


@query("collective_alltoall", f"WITH x AS ({_LI}) SELECT place, place AS at, count(*) AS n FROM x GROUP BY place")
def collective_alltoall(spark, sf_dir):
    d = collectives.alltoall(_items(spark, sf_dir), "place", 8)
    return d.select("place", F.spark_partition_id().alias("at")).groupBy("place", "at").agg(F.count("*").alias("n"))


@query("collective_alltoall_emulated", f"WITH x AS ({_LI}) SELECT place, count(*) AS n FROM x GROUP BY place")
def collective_alltoall_emulated(spark, sf_dir):
    return collectives.emulated_alltoall(_items(spark, sf_dir), "place", 8).groupBy("place").agg(F.count("*").alias("n"))


@query("collective_barrier", f"WITH x AS ({_LI}) SELECT count(*) AS n FROM x")
def collective_barrier(spark, sf_dir):
    return collectives.barrier(_items(spark, sf_dir).repartition(2)).agg(F.count("*").alias("n"))


@query("collective_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def collective_broadcast(spark, sf_dir):
    n = derive.table(spark, sf_dir, "nation").withColumnRenamed("n_nationkey", "c_nationkey")
    return collectives.broadcast_rows(n, derive.table(spark, sf_dir, "customer"), "c_nationkey").groupBy("n_name").agg(F.count("*").alias("n"))


@query("collective_reduce", f"WITH x AS ({_LI}) SELECT sum(l_quantity) AS total FROM x")
def collective_reduce(spark, sf_dir):
    return spark.createDataFrame([tuple(collectives.reduce_to_driver(_items(spark, sf_dir), F.sum("l_quantity")))], "total double")


@query("collective_scatter", "SELECT c_custkey AS k, c_custkey * c_custkey AS square, c_acctbal FROM customer")
def collective_scatter(spark, sf_dir):
    rows = derive.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), (F.col("c_custkey") * F.col("c_custkey")).alias("square"), "c_acctbal")
    return collectives.scatter_rows(rows, 4, "k")


@query("collective_gather", "SELECT r_regionkey, r_name FROM region")
def collective_gather(spark, sf_dir):
    rows = collectives.gather(derive.table(spark, sf_dir, "region"))
    return spark.createDataFrame(rows, "r_regionkey int, r_name string")


@query("collective_allgather", "SELECT n_name, (SELECT count(*) FROM region) AS regions FROM nation")
def collective_allgather(spark, sf_dir):
    return collectives.allgather(derive.table(spark, sf_dir, "nation"), derive.table(spark, sf_dir, "region").select("r_name")).select("n_name", F.size("all").cast("long").alias("regions"))


@query("collective_reduce_scatter", f"WITH x AS ({_LI}) SELECT place, sum(l_quantity) AS total FROM x GROUP BY place")
def collective_reduce_scatter(spark, sf_dir):
    return collectives.reduce_scatter(_items(spark, sf_dir), "place", F.sum("l_quantity").alias("total"))


@query("collective_scan", "SELECT c_custkey, (sum(c_custkey) OVER (ORDER BY c_custkey))::BIGINT AS scan FROM customer")
def collective_scan(spark, sf_dir):
    return collectives.scan(derive.table(spark, sf_dir, "customer").select("c_custkey"), "c_custkey", "c_custkey")


@query("collective_scan_exclusive", "SELECT c_custkey, (sum(c_custkey) OVER (ORDER BY c_custkey) - c_custkey)::BIGINT AS scan FROM customer")
def collective_scan_exclusive(spark, sf_dir):
    return collectives.scan(derive.table(spark, sf_dir, "customer").select("c_custkey"), "c_custkey", "c_custkey", exclusive=True)


# ---- streams ----
_LATENESS = "365 days"


def _event_files(spark: SparkSession, sf_dir: str, *columns: str) -> str:
    """The events, or some columns of them, copied to a folder in three files by time."""
    path = fresh_path(spark, "events")
    t = derive.table(spark, sf_dir, "events").select(*columns or "*")
    t.repartitionByRange(3, "ts").write.parquet(path)
    return path


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events in three files by time, as a stream."""
    return stream.event_stream(spark, _event_files(spark, sf_dir), lateness=_LATENESS)


def _closed_windows(spark: SparkSession, sf_dir: str, *window: str, **options: str) -> DataFrame:
    """All windows of the events, as a stream closes them."""
    path = _event_files(spark, sf_dir, "ts", "user_id", "value")
    return stream.run_closed(stream.windowed_degree(stream.event_stream(spark, path, lateness=_LATENESS), *window, **options), path, _LATENESS)


@query("stream_tumbling", "SELECT date_trunc('day', ts) AS start, user_id, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    out = stream.run_available(stream.windowed_degree(_events(spark, sf_dir), "1 day"), "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "user_id", "n")


@query("stream_sliding", "SELECT user_id, 2 * count(*) AS n FROM events GROUP BY 1")
def stream_sliding(spark, sf_dir):
    out = _closed_windows(spark, sf_dir, "2 days", "1 day")
    return out.groupBy("user_id").agg(F.sum("n").alias("n"))


@query("stream_session", "SELECT user_id, sum(s)::BIGINT AS sessions, count(*) AS n FROM (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS s FROM events) GROUP BY user_id")
def stream_session(spark, sf_dir):
    out = _closed_windows(spark, sf_dir, "", gap="1 hour")
    return out.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


@query("stream_dedupe", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedupe(spark, sf_dir):
    return stream.run_available(stream.dedupe(_events(spark, sf_dir), ["user_id", "event_type"])).select("user_id", "event_type")


@query("stream_running_degree", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_running_degree(spark, sf_dir):
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = stream.run_available(stream.running_degree(_events(spark, sf_dir)), "update")
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)
    return out.groupBy("user_id").agg(F.max("n").alias("n"))


# ---- relational ----
def _rel(name: str, sql: str):
    def add(f: Callable[[Callable[[str], DataFrame]], DataFrame]):
        @query(f"rel_{name}", sql)
        def run(spark, sf_dir):
            return f(lambda t: derive.table(spark, sf_dir, t))

        return run

    return add


_REV = "SELECT o_custkey, sum(l_quantity) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey"
for _kind in ("hash", "merge"):

    @_rel(f"join_{_kind}", _REV)
    def _join(t, kind=_kind):
        return getattr(frame, f"join_{kind}")(t("lineitem"), t("orders"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.sum("l_quantity").alias("q"))


@_rel("join_broadcast", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def _jb(t):
    return frame.join_broadcast(t("supplier"), t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@_rel("join_theta", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")
def _jt(t):
    a, b = t("nation").alias("a"), t("nation").alias("b")
    return a.join(b, F.expr("a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@_rel("join_range", "SELECT b.lo, count(*) AS n FROM part JOIN (SELECT i * 100.0 AS lo, i * 100.0 + 150 AS hi FROM range(8, 22) t(i)) b ON p_retailprice >= lo AND p_retailprice < hi GROUP BY b.lo")
def _jr(t):
    p = t("part")
    bands = p.sparkSession.range(8, 22).select((F.col("id") * 100.0).alias("lo"), (F.col("id") * 100.0 + 150).alias("hi"))
    return frame.join_range(p, bands, "p_retailprice", "lo", "hi", 100.0).groupBy("lo").agg(F.count("*").alias("n"))


@_rel("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _ji(t):
    e = t("events")
    a, b = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("at")), e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("bt"))
    return frame.join_interval(a, b, "user_id", "at", "bt", 3600).select("a", "b")


@_rel("join_asof", "SELECT a.event_id, b.event_id AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _ja(t):
    e = t("events")
    views = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("last_view"))
    return frame.join_asof(e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), views, "user_id", "ts", "last_view").select("event_id", "last_view")


@_rel("join_outer", "SELECT c_custkey, o_orderkey FROM customer FULL JOIN orders ON c_custkey = o_custkey")
def _jo(t):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "full").select("c_custkey", "o_orderkey")


@_rel("semi", "SELECT doc_id FROM documents WHERE EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id AND quality = 1)")
def _semi(t):
    return frame.join_semi(t("documents"), t("labels").where("quality = 1"), "doc_id").select("doc_id")


@_rel("anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def _anti(t):
    return frame.join_anti(t("documents"), t("labels"), "doc_id").select("doc_id")


@_rel("aggregates", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS s, round(avg(l_extendedprice), 4) AS a, min(l_tax) AS lo, max(l_tax) AS hi, round(stddev_samp(l_discount), 6) AS sd, count(DISTINCT l_suppkey) AS d, count(*) FILTER (l_quantity > 25) AS big FROM lineitem GROUP BY 1")
def _agg(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("s"), F.round(F.avg("l_extendedprice"), 4).alias("a"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.round(F.stddev_samp("l_discount"), 6).alias("sd"), F.count_distinct("l_suppkey").alias("d"), F.count_if(F.col("l_quantity") > 25).alias("big"))


@_rel("grouping_sets", "SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_nationkey), (c_mktsegment))")
def _gs(t):
    return frame.agg_sets(t("customer"), [["c_nationkey"], ["c_mktsegment"]], F.count("*").alias("n"))


@_rel("cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _cube(t):
    return t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_rel("rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _rollup(t):
    return t("lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_rel("pivot", "SELECT user_id, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def _pivot(t):
    return t("events").groupBy("user_id").pivot("event_type", ["view", "purchase"]).agg(F.count(F.lit(1))).fillna(0, ["view", "purchase"])


@_rel("rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER x AS rk, dense_rank() OVER x AS dr, ntile(4) OVER w AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), x AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
def _rank_rel(t):
    w, x = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    c = lambda f, o: f.over(o).cast("long")
    return t("customer").select("c_custkey", c(F.row_number(), w).alias("rn"), c(F.rank(), x).alias("rk"), c(F.dense_rank(), x).alias("dr"), c(F.ntile(4), w).alias("q"))


@_rel("analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _analytic(t):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t("events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("first"))


@_rel("frame_rows", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n FROM orders")
def _frame_rows(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return t("orders").select("o_orderkey", F.count("*").over(w).alias("n"))


@_rel("frame_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS n FROM part")
def _frame_range(t):
    w = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)
    return t("part").select("p_partkey", F.count("*").over(w).alias("n"))


@_rel("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _topk(t):
    return frame.top_k(t("orders").select("o_orderkey", "o_totalprice"), 10, F.desc("o_totalprice"), F.col("o_orderkey"))


@_rel("group_topk", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def _group_topk(t):
    return frame.top_k_per_group(t("orders"), ["o_custkey"], 2, F.desc("o_totalprice"), F.col("o_orderkey")).select("o_custkey", "o_orderkey")


@_rel("union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def _union(t):
    return t("customer").select(F.col("c_nationkey").alias("k")).union(t("supplier").select("s_nationkey")).distinct()


@_rel("intersect", "SELECT o_custkey AS k FROM orders INTERSECT ALL SELECT c_custkey FROM customer")
def _intersect(t):
    return t("orders").select(F.col("o_custkey").alias("k")).intersectAll(t("customer").select("c_custkey"))


@_rel("except", "SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def _except(t):
    return t("orders").select(F.col("o_custkey").alias("k")).exceptAll(t("customer").select("c_custkey"))


@_rel("string", "SELECT p_partkey, upper(p_name) AS u, substr(p_brand, 1, 3) AS b, length(p_type) AS n, replace(p_name, 'a', 'o') AS r, levenshtein(p_brand, 'Brand#1') AS d, md5(p_name) AS h FROM part")
def _string(t):
    return t("part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_brand", 1, 3).alias("b"), F.length("p_type").cast("long").alias("n"), F.replace("p_name", F.lit("a"), F.lit("o")).alias("r"), F.levenshtein("p_brand", F.lit("Brand#1")).cast("long").alias("d"), F.md5(F.col("p_name").cast("binary")).alias("h"))


@_rel("date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days FROM orders")
def _date(t):
    d = F.col("o_orderdate").cast("date")
    return t("orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long").alias("days"))


@_rel("math", "SELECT p_partkey, p_size & 7 AS a, p_size << 2 AS b, bit_count(p_size)::INTEGER AS c, round(sqrt(p_retailprice), 6) AS d, CASE WHEN p_size % 5 = 0 THEN NULL ELSE round(p_retailprice / (p_size % 5), 6) END AS e FROM part")
def _math(t):
    s = F.col("p_size")
    return t("part").select("p_partkey", s.bitwiseAND(F.lit(7)).alias("a"), F.shiftleft(s, 2).alias("b"), F.bit_count(s).alias("c"), F.round(F.sqrt("p_retailprice"), 6).alias("d"), F.round(F.try_divide("p_retailprice", s % 5), 6).alias("e"))


@_rel("array", "SELECT vec_id, round(list_sum(list_transform(embedding::DOUBLE[], lambda x: x * x)), 6) AS s, len(list_filter(embedding, lambda x: x > 0)) AS n FROM embeddings")
def _array(t):
    e = F.col("embedding").cast("array<double>")
    return t("embeddings").select("vec_id", F.round(F.aggregate(F.transform(e, lambda x: x * x), F.lit(0.0), lambda a, b: a + b), 6).alias("s"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("n"))


@_rel("json", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
def _json(t):
    return t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@_rel("sample", f"SELECT c_custkey FROM customer WHERE {_hex('c_custkey::VARCHAR')} % 100 < 10")
def _sample(t):
    return frame.sample_hash(t("customer").select("c_custkey"), "c_custkey", 10)


# ---- experiments: rows of measurements, so no SQL ----
@query("workload_real_graphs")
def workload_real_graphs(spark, sf_dir):
    return workloads.real_graphs(spark, {"link": derive.link(spark, sf_dir), "hop": derive.hop(spark, sf_dir)})


@query("workload_memory")
def workload_memory(spark, sf_dir):
    return workloads.memory(spark, derive.trade(spark, sf_dir))


@query("workload_deliveries")
def workload_deliveries(spark, sf_dir):
    return workloads.deliveries(spark, {"trade": derive.trade(spark, sf_dir)})


@query("workload_libraries")
def workload_libraries(spark, sf_dir):
    return workloads.compared(spark, derive.hop(spark, sf_dir))


@query("workload_collectives")
def workload_collectives(spark, sf_dir):
    items = derive.table(spark, sf_dir, "lineitem").select((F.col("l_orderkey") % 4).cast("int").alias("p"), F.col("l_partkey").alias("v"))
    return workloads.collective_speedups(items, "p", "v")


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
