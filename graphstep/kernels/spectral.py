"""Spectral clustering."""

from __future__ import annotations

from pyspark.ml.clustering import KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg import lanczos, normalised
from ..model import Graph
from ..store import stage
from .traverse import wcc


def spectral_clustering(g: Graph, k: int = 2, tol: float = 1e-3, max_restarts: int = 6, seed: int = 1, ncv: int = 12) -> DataFrame:
    """(vid, cluster) on the largest component; -1 elsewhere.  Clusters are named by the order of their smallest vertex."""
    comp = stage(wcc(g, "star"), "comp")
    sizes = comp.groupBy("comp").agg(F.count("*").alias("n"))
    main = sizes.agg(F.min_by("comp", F.struct(-F.col("n"), "comp")).alias("c")).first().c
    inside = comp.where(F.col("comp") == main).select("vid")
    both = g.undirected().edges
    a = both.join(inside, both.src == inside.vid, "left_semi")
    if inside.count() <= k:
        named = inside.select("vid", F.lit(0).alias("cluster"))
    else:
        eigen = lanczos(normalised(a), k, ncv, tol, max_restarts, seed)
        norm = F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, v: s + v * v))
        rows = stage(eigen.vectors.select(F.col("i").alias("vid"), array_to_vector(F.transform("x", lambda v: v / F.greatest(norm, F.lit(1e-300)))).alias("features")), "rows")
        model = KMeans(k=k, seed=seed, maxIter=30).fit(rows)
        raw = model.transform(rows).select("vid", F.col("prediction").alias("c"))
        firsts = sorted(raw.groupBy("c").agg(F.min("vid").alias("v")).collect(), key=lambda r: r.v)  # k rows
        name = F.create_map(*(F.lit(x) for j, r in enumerate(firsts) for x in (r.c, j)))
        named = raw.select("vid", F.element_at(name, F.col("c")).alias("cluster"))
    return g.vertices.select("vid").join(named, "vid", "left").select("vid", F.coalesce("cluster", F.lit(-1)).cast("int").alias("cluster"))
