"""The published experiments on the given tables, as tables of measurements.

    python -m graphstep.workloads scaling /root/testdata/sf0.01
    python -m graphstep.workloads libraries
    python -m graphstep.workloads deliveries /root/testdata/sf0.01
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, collectives, derive, generate, measures
from .kernels import degree, pagerank, reach, spectral, traverse
from .model import Graph
from .store import delete, stage

KERNELS = {
    "pagerank": lambda g: pagerank.pagerank(g, max_iter=30)[0],
    "bfs": lambda g: traverse.bfs(g, traverse.smallest_vertex(g))[0],
    "sssp": lambda g: traverse.sssp(g, traverse.smallest_vertex(g))[0],
    "wcc": lambda g: traverse.wcc(g, "label"),
    "spectral": lambda g: spectral.spectral_clustering(g, 2),
    "hyperanf": lambda g: reach.hyperanf(g, 5, 2)[0],
    "degree": lambda g: degree.degree_distribution(g),
}

#: Kernels of the paper's comparison of features, and whether each library here has them.
FEATURES = ("pagerank", "bfs", "sssp", "wcc", "scc", "degree", "hyperanf", "spectral", "betweenness", "max_flow", "spanning_forest", "diameter")


def ready(g: Graph) -> Graph:
    """The graph with its lists written and read again, so that timings leave loading out."""
    return Graph(stage(g.vertices, "v"), stage(g.edges, "e"))


def seconds(run) -> tuple[float | None, str]:
    """Seconds of a run to its last row, or its failure."""
    began = time.perf_counter()
    try:
        run().write.format("noop").mode("overwrite").save()
        return time.perf_counter() - began, "ok"
    except Exception as x:
        return None, "oom" if "OutOfMemory" in str(x) else "failed"


def deliveries(spark: SparkSession, graphs: dict[str, Graph], steps: int = 10, places: int = 16) -> DataFrame:
    """(graph, delivery, seconds, messages, bytes) of PageRank under each delivery."""
    rows = []
    for name, g in graphs.items():
        g = ready(g)
        counts, sizes = measures.count_messages(g, places).first(), measures.message_bytes(g, places).first()
        for d in ("plain", "combine", "sendall", "grid", "split"):
            s, status = seconds(lambda: pagerank.pagerank(g, max_iter=steps, delivery=d)[0])
            rows.append((name, d, s, status, counts.asDict().get(d), sizes.asDict().get(f"{d}_bytes")))
    return spark.createDataFrame(rows, "graph string, delivery string, seconds double, status string, messages long, bytes long")


def memory(spark: SparkSession, g: Graph, steps: int = 30) -> DataFrame:
    """(profile, seconds, stored): PageRank that deletes the state of each step once the next is there, against one that keeps all."""
    g, rows = ready(g), []
    for name in ("freed", "kept"):
        began = time.perf_counter()
        _, report = pagerank.pagerank(g, max_iter=steps, keep_states=name == "kept")
        rows.append((name, time.perf_counter() - began, report.stored))
        for at in report.files:
            delete(spark, at)
    return spark.createDataFrame(rows, "profile string, seconds double, stored long")


def real_graphs(spark: SparkSession, graphs: dict[str, Graph], steps: int = 30, clusters: int = 2) -> DataFrame:
    """(graph, kernel, vertices, edges, seconds, status) of the published suite on graphs of real tables."""
    rows = []
    for name, g in graphs.items():
        g = ready(g)
        n, m = g.vertices.count(), g.edges.count()
        suite = {
            "in_out_degree": lambda: degree.degrees(g),
            "pagerank": lambda: pagerank.pagerank(g, max_iter=steps)[0],
            "spectral": lambda: spectral.spectral_clustering(g, clusters),
        }
        rows += [(name, kernel, n, m, *seconds(run)) for kernel, run in suite.items()]
    return spark.createDataFrame(rows, "graph string, kernel string, vertices long, edges long, seconds double, status string")


def collective_speedups(df: DataFrame, key: str, value: str, places: int = 4) -> DataFrame:
    """(routine, native, emulated, speedup)."""
    timed = lambda f: measures.timed(f)[1]
    pairs = {
        "alltoall": (lambda: collectives.alltoall(df, key, places).count(), lambda: collectives.emulated_alltoall(df, key, places).count()),
        "allreduce": (lambda: collectives.allreduce(df, F.sum(value).alias("t")).count(), lambda: collectives.emulated_allreduce(df, value, key, places)),
    }
    few = df.select(key).distinct()
    pairs |= {
        "gather": (lambda: sum(b.num_rows for b in collectives.gather_packed(df)), lambda: sum(b.num_rows for b in collectives.emulated_gather_packed(df, key, places))),
        "broadcast": (lambda: collectives.broadcast_rows(few, df, key).count(), lambda: collectives.emulated_broadcast(few, df, key, key, places).count()),
        "reduce_scatter": (lambda: collectives.reduce_scatter(df, key, F.sum(value).alias("t")).collect(), lambda: collectives.emulated_reduce_scatter(df, key, value, places)),
        "scan": (lambda: collectives.scan(df, value, value).agg(F.max("scan")).first(), lambda: collectives.emulated_scan(df, value, value).agg(F.max("scan")).first()),
    }
    rows = [(name, *(t := (timed(a), timed(b))), measures.speedup(t[1], t[0])) for name, (a, b) in pairs.items()]
    return df.sparkSession.createDataFrame(rows, "routine string, native double, emulated double, speedup double")


def compared(spark: SparkSession, g: Graph, steps: int = 5) -> DataFrame:
    """(library, seconds, status) of PageRank: the engine, products of matrices, objects without a combiner."""
    g = ready(g)
    runs = {"engine": lambda: pagerank.pagerank(g, max_iter=steps)[0], "matvec": lambda: baselines.matvec_pagerank(g, max_iter=steps), "objects": lambda: baselines.object_pagerank(g, max_iter=steps)}
    return spark.createDataFrame([(name, *seconds(f)) for name, f in runs.items()], "library string, seconds double, status string")


def thread_scaling(scale: int = 10, threads: tuple[int, ...] = (1, 2, 4), steps: int = 5) -> list[dict]:
    """The libraries under more threads, on one graph (strong) and on graphs in proportion (weak); a process for each."""
    out = []
    for kind in ("strong", "weak"):
        for k, n in enumerate(threads):
            s = scale if kind == "strong" else scale - len(threads) + 1 + k
            done = subprocess.run([sys.executable, "-m", "graphstep.workloads", "libraries_one", str(n), str(s), str(steps)], capture_output=True, text=True, check=True, env=os.environ)
            out += [{"kind": kind} | row for row in json.loads(done.stdout.strip().splitlines()[-1])]
    return out


def coverage(spark: SparkSession) -> DataFrame:
    """(kernel, engine, matvec, objects): which of the libraries here has a kernel."""
    matvec = {"pagerank", "sssp", "wcc", "spectral"}
    return spark.createDataFrame([(f, True, f in matvec, f == "pagerank") for f in FEATURES], "kernel string, engine boolean, matvec boolean, objects boolean")


def _session(threads: int) -> SparkSession:
    spark = SparkSession.builder.master(f"local[{threads}]").config("spark.sql.shuffle.partitions", str(max(4, threads))).config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def one_scale(threads: int, scale: int, uniform: bool = False) -> dict:
    """Seconds of the seven kernels on one generated graph, in this process."""
    spark = _session(threads)
    g = ready(generate.uniform_graph(spark, scale) if uniform else generate.rmat(spark, scale))
    KERNELS["degree"](g).count()
    out = {name: seconds(lambda: f(g))[0] for name, f in KERNELS.items()}
    return {"threads": threads, "scale": scale, "graph": "uniform" if uniform else "rmat"} | {k: v and round(v, 2) for k, v in out.items()}


def scaling(kind: str = "strong", scale: int = 12, uniform: bool = False) -> list[dict]:
    """One process for each number of threads: the same graph (strong), or one of a size in proportion (weak); R-MAT or the uniform control."""
    runs = [(1, scale), (2, scale), (4, scale)] if kind == "strong" else [(1, scale - 2), (2, scale - 1), (4, scale)]
    out = []
    for threads, s in runs:
        done = subprocess.run([sys.executable, "-m", "graphstep.workloads", "one", str(threads), str(s), *["uniform"] * uniform], capture_output=True, text=True, check=True, env=os.environ)
        out.append(json.loads(done.stdout.strip().splitlines()[-1]))
    return out


def main(args: list[str]) -> None:
    if args[0] == "one":
        print(json.dumps(one_scale(int(args[1]), int(args[2]), "uniform" in args)))
    elif args[0] == "libraries_one":
        threads, scale, steps = map(int, args[1:4])
        spark = _session(threads)
        rows = compared(spark, generate.rmat(spark, scale), steps).collect()
        print(json.dumps([{"threads": threads, "scale": scale} | r.asDict() for r in rows]))
    elif args[0] == "libraries":
        for row in thread_scaling():
            print(json.dumps(row), flush=True)
    elif args[0] == "scaling":
        for uniform in (False, True):
            for kind in ("strong", "weak"):
                for row in scaling(kind, uniform=uniform):
                    print(kind, json.dumps(row), flush=True)
    elif args[0] == "deliveries":
        spark = _session(4)
        deliveries(spark, {n: getattr(derive, n)(spark, args[1]) for n in ("trade", "catalog")} | {"rmat12": generate.rmat(spark, 12, keep_dups=False)}).show()
    else:
        raise SystemExit(__doc__)


if __name__ == "__main__":
    main(sys.argv[1:])
