"""Partitioning of graphs into balanced parts of small cut, and orderings from it.

Multilevel: heavy edges are matched and merged until a graph of at most ``BASE``
vertices for each part is left; the driver bisects that one recursively; on the
way back each level is refined by moves of vertices.  Moves are admitted in
buckets of gain, counted by part, so no task sees all the moves to a part.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..io import assign_ids
from ..model import Graph
from ..store import drop, stage
from ..superstep import VertexProgram, iterate
from .traverse import wcc

BASE, MOST_ON_DRIVER = 32, 1024
_SLOTS = 64


def _by_part(values: dict[int, float], part: str) -> Column:
    """The value of a part, from at most k literals."""
    return F.element_at(F.create_map(*(F.lit(x) for kv in values.items() for x in kv)), F.col(part))


def _match(vertices: DataFrame, edges: DataFrame, largest: int) -> DataFrame:
    """(vid, root): mutual choices of the heaviest edge are merged under the smaller id.

    An edge counts by its weight over the sizes of its ends, so that heavy vertices
    do not draw all choices.  Equal ones are ordered by a hash that both ends share, so the best edge of
    any neighbourhood is always mutual.  No pair grows beyond ``largest``.
    """
    size = vertices.select(F.col("vid").alias("dst"), F.col("size").alias("dst_size"))
    own = vertices.select(F.col("vid").alias("src"), F.col("size").alias("src_size"))
    lot = F.xxhash64(F.least("src", "dst"), F.greatest("src", "dst"))
    fits = edges.join(own, "src").join(size, "dst").where(F.col("src_size") + F.col("dst_size") <= largest)
    choice = fits.groupBy("src").agg(F.max_by("dst", F.struct(F.col("weight") / (F.col("src_size") * F.col("dst_size")), lot, F.least("src", "dst"), F.greatest("src", "dst"))).alias("mate"))
    back = choice.select(F.col("src").alias("mate"), F.col("mate").alias("src"))
    pairs = choice.join(back, ["src", "mate"]).select(F.col("src").alias("vid"), F.least("src", "mate").alias("root"))
    return vertices.select("vid").join(pairs, "vid", "left").select("vid", F.coalesce("root", "vid").alias("root"))


def _merge(vertices: DataFrame, edges: DataFrame, roots: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The graph whose vertices are the roots; weights of parallel edges add up."""
    v = vertices.join(roots, "vid").groupBy(F.col("root").alias("vid")).agg(F.sum("size").alias("size"))
    a, b = roots.toDF("src", "a"), roots.toDF("dst", "b")
    e = edges.join(a, "src").join(b, "dst").where("a <> b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("weight").alias("weight"))
    return stage(v, "coarse-v"), stage(e, "coarse-e")


def _grow(w: np.ndarray, size: np.ndarray, share: float) -> np.ndarray:
    """One side of a bisection: of several starts, the grown region with the smallest cut."""
    n, want = len(size), share * size.sum()
    best, least = np.zeros(n, bool), np.inf
    for start in np.unique(np.linspace(0, n - 1, min(n, 8)).astype(int)):
        inside, pull, total = np.zeros(n, bool), np.zeros(n), 0
        at = start
        while total + size[at] / 2 <= want:
            inside[at] = True
            total += size[at]
            pull += w[at]
            if inside.all():
                break
            # The next one gains most: pulled in by the region, least by the rest.
            at = int(np.argmax(np.where(inside, -np.inf, 2 * pull - w.sum(axis=1))))
        cut = w[inside][:, ~inside].sum()
        if cut < least:
            best, least = inside, cut
    return best


def bisect(w: np.ndarray, size: np.ndarray, k: int) -> np.ndarray:
    """Parts of a small graph by recursive bisection; sibling parts have adjacent numbers."""
    if k == 1 or len(size) == 0:
        return np.zeros(len(size), int)
    left = _grow(w, size, (k // 2) / k)
    out = np.empty(len(size), int)
    out[left] = bisect(w[np.ix_(left, left)], size[left], k // 2)
    out[~left] = k // 2 + bisect(w[np.ix_(~left, ~left)], size[~left], k - k // 2)
    return out


def _by_ranges(g: Graph, k: int) -> DataFrame:
    """(vid, part): balanced ranges of vertices by component and id."""
    keyed = wcc(g, "star").select("vid", F.struct("comp", "vid").alias("o"))
    ids = stage(assign_ids(keyed, "o").drop("o").toDF("v0", "pos"), "ranges")
    n = ids.count()
    return ids.select(F.col("v0").alias("vid"), F.floor(F.col("pos") * k / n).cast("int").alias("part"))


def _admit(moves: DataFrame, key: str, budget: dict[int, float], over: bool = False) -> DataFrame:
    """The best moves whose sizes fit the budget of each part, in whole buckets of gain.

    With ``over`` the bucket that crosses the budget is taken as well.
    """
    level = F.when(F.col("gain") > 0, -F.floor(F.log2("gain"))).otherwise(1024 + F.floor(F.log2(1 - F.col("gain"))))
    moves = moves.withColumn("slot", level.cast("long") * _SLOTS + F.pmod(F.xxhash64("vid", F.lit(3)), F.lit(_SLOTS)))
    buckets = moves.groupBy(key, "slot").agg(F.sum("size").alias("s"))
    upto = F.sum("s").over(Window.partitionBy(key).orderBy("slot").rowsBetween(Window.unboundedPreceding, 0))
    used = upto - F.col("s") < _by_part(budget, key) if over else upto <= _by_part(budget, key)
    return moves.join(buckets.withColumn("ok", used).where("ok").select(key, "slot"), [key, "slot"], "left_semi").drop("slot")


def refine(vertices: DataFrame, edges: DataFrame, part: DataFrame, k: int, cap: float, rounds: int) -> DataFrame:
    """(vid, part) after moves that lower the cut, or that empty parts above ``cap``."""
    part = stage(part, "part")
    for r in range(rounds):
        placed = part.join(vertices, "vid")
        sizes = dict.fromkeys(range(k), 0) | {row.part: row.s for row in placed.groupBy("part").agg(F.sum("size").alias("s")).collect()}  # k rows
        room = {p: float(max(0, cap - s)) for p, s in sizes.items()}
        excess = {p: float(max(0, s - cap)) for p, s in sizes.items()}
        crowded = any(excess.values())
        emptiest = min(sizes, key=lambda p: (sizes[p], p))
        near = edges.join(part.select(F.col("vid").alias("dst"), F.col("part").alias("p")), "dst").groupBy(F.col("src").alias("vid"), "p").agg(F.sum("weight").alias("w"))
        if crowded:
            near = near.unionByName(placed.where(_by_part(excess, "part") > 0).select("vid", F.lit(emptiest).alias("p"), F.lit(0.0).alias("w")))
        other = (F.col("p") != F.col("part")) & (_by_part(room, "p") >= F.col("size"))
        own = F.coalesce(F.sum(F.when(F.col("p") == F.col("part"), F.col("w"))), F.lit(0.0))
        best = near.join(placed, "vid").groupBy("vid", "part", "size").agg(F.max_by(F.when(other, F.col("p")), F.when(other, F.struct("w", -F.col("p")))).alias("to"), F.max(F.when(other, F.col("w"))).alias("w"), own.alias("own"))
        want = best.where("to is not null").select("vid", "part", "size", "to", (F.col("w") - F.col("own")).alias("gain"))
        if crowded:
            want = _admit(want.where(_by_part(excess, "part") > 0), "part", excess, over=True)
        else:
            # Half of the vertices may move in a round, so that neighbours do not swap.
            want = want.where((F.col("gain") > 0) & (F.pmod(F.xxhash64("vid", F.lit(r)), F.lit(2)) == 0))
        moves = _admit(want, "to", room).select("vid", "to")
        part = stage(part.join(moves, "vid", "left").select("vid", F.coalesce("to", "part").alias("part")), "part")
    return part


def partition_graph(g: Graph, k: int, imbalance: float = 0.05, rounds: int = 4, method: str = "multilevel") -> DataFrame:
    """(vid, part) with parts of at most (1 + imbalance) n / k vertices, up to one vertex of the level refined.

    ``local`` refines balanced ranges at one level, in twice as many rounds.  The
    driver gets a graph only if it has ``MOST_ON_DRIVER`` vertices or fewer;
    where merging stalls above that, the coarsest parts are balanced ranges.
    """
    if k < 1 or method not in ("multilevel", "local"):
        raise ValueError("needs a part and a known method")
    edges = stage(g.undirected().edges.where("src <> dst").select("src", "dst", "weight"), "both")
    vertices = stage(g.vertices.select("vid", F.lit(1).cast("long").alias("size")), "sized")
    n = vertices.count()
    cap = float(int(n / k * (1 + imbalance)) + 1)
    if method == "local":
        return refine(vertices, edges, _by_ranges(g, k), k, cap, 2 * rounds)
    target = min(BASE * k, MOST_ON_DRIVER)
    largest, left, levels = max(2, int(1.5 * n / target)), n, []
    while left > target:
        roots = stage(_match(vertices, edges, largest), "roots")
        v, e = _merge(vertices, edges, roots)
        fewer = v.count()
        if fewer > 0.97 * left:
            drop(v), drop(e), drop(roots)
            break
        levels.append((vertices, edges, roots))
        vertices, edges, left = v, e, fewer
    if left <= MOST_ON_DRIVER:
        top = sorted(vertices.collect(), key=lambda x: x.vid)
        at = {x.vid: j for j, x in enumerate(top)}
        w = np.zeros((left, left))
        for x in edges.collect():  # at most MOST_ON_DRIVER squared
            w[at[x.src], at[x.dst]] = x.weight
        parts = bisect(w, np.array([x.size for x in top], float), k)
        part = g.edges.sparkSession.createDataFrame([(x.vid, int(p)) for x, p in zip(top, parts)], "vid long, part int")
    else:
        part = _by_ranges(Graph(vertices.select("vid"), edges), k)
    part = refine(vertices, edges, part, k, cap, rounds)
    for vertices, edges, roots in reversed(levels):
        down = roots.join(part.withColumnRenamed("vid", "root"), "root").select("vid", "part")
        part = refine(vertices, edges, down, k, cap, rounds)
    return part


def fill_order(g: Graph, parts: int = 4) -> DataFrame:
    """(vid, position) by nested dissection: both halves of a region, then what separates them.

    The bits of a part name its halves from the largest region down.  Of an edge
    between parts, the end in the higher one joins the separator of the smallest
    region that holds both.  ``parts`` is raised to a power of two.
    """
    depth = max(1, (parts - 1).bit_length())
    p = stage(partition_graph(g, 1 << depth), "part")
    e = g.undirected().edges
    ends = e.join(p.toDF("src", "a"), "src").join(p.toDF("dst", "b"), "dst").where("a > b")
    shared = F.lit(depth) - F.length(F.bin(F.col("a").bitwiseXOR(F.col("b"))))
    parted = ends.groupBy(F.col("src").alias("vid")).agg(F.min(shared).alias("level"))
    bits = F.lpad(F.bin("part"), depth, "0")
    region = F.when(F.col("level").isNull(), bits).otherwise(F.concat(F.expr(f"substring(lpad(bin(part), {depth}, '0'), 1, level)"), F.lit("2")))
    keyed = p.join(parted, "vid", "left").select("vid", F.struct(region.alias("region"), "vid").alias("o"))
    return assign_ids(keyed, "o").drop("o").toDF("v0", "position").select(F.col("v0").alias("vid"), "position")


def _levels(vertices: DataFrame, edges: DataFrame, starts: DataFrame) -> DataFrame:
    """(vid, comp, degree, level): steps from the start of the own component."""
    marked = vertices.join(starts.select(F.col("start").alias("vid"), F.lit(True).alias("first")), "vid", "left").withColumn("first", F.coalesce("first", F.lit(False)))
    spread = VertexProgram(
        init={"comp": F.col("comp"), "degree": F.col("degree"), "level": F.when(F.col("first"), 0).cast("long")},
        message=F.col("level") + 1,
        merge="min",
        apply={"level": F.least("level", "msg")},
        halt=F.col("level").eqNullSafe(F.col("old_level")),
        starts=F.col("level").isNotNull(),
    )
    return iterate(Graph(marked, edges), spread, max_supersteps=1_000_000)[0]


def bandwidth_order(g: Graph, sweeps: int = 2) -> DataFrame:
    """(vid, position) by reverse Cuthill-McKee: neighbours get near positions.

    Every component is searched from a vertex far from another one, found in so
    many sweeps.  A level is ordered by the first placed neighbour in the level
    before, then by degree and id, for all components at once; the whole order is
    turned round at the end.
    """
    both = g.undirected().edges.where("src != dst").select("src", "dst").distinct()
    both = stage(both.withColumn("weight", F.lit(1.0)), "both")
    degrees = both.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"))
    v = stage(wcc(g, "star").join(degrees, "vid", "left").select("vid", "comp", F.coalesce("degree", F.lit(0)).cast("long").alias("degree")), "rcm")
    starts = v.groupBy("comp").agg(F.min_by("vid", F.struct("degree", "vid")).alias("start"))
    for _ in range(sweeps):
        far = _levels(v, both, starts)
        starts = stage(far.groupBy("comp").agg(F.min_by("vid", F.struct(-F.col("level"), "degree", "vid")).alias("start")), "starts")
    levels = stage(_levels(v, both, starts), "levels")
    deepest = levels.agg(F.max("level").alias("m")).first().m
    ranked, before = [], None
    for k in range(0 if deepest is None else deepest + 1):
        here = levels.where(F.col("level") == k).select(F.col("vid").alias("v"), "comp", "degree")
        if before is None:
            keyed = here.select("v", "comp", F.struct("comp").alias("o"))
        else:
            parent = both.join(before.select(F.col("v").alias("src"), "rank"), "src").groupBy(F.col("dst").alias("v")).agg(F.min("rank").alias("parent"))
            keyed = here.join(parent, "v").select("v", "comp", F.struct("parent", "degree", "v").alias("o"))
        before = stage(assign_ids(keyed, "o").select("v", "comp", F.lit(k).alias("level"), F.col("vid").alias("rank")), "rank")
        ranked.append(before)
    if not ranked:
        return g.vertices.select("vid", F.lit(0).cast("long").alias("position"))
    whole = reduce(DataFrame.unionByName, ranked)
    turned = whole.select("v", F.struct(-F.col("comp"), -F.col("level"), -F.col("rank")).alias("o"))
    return assign_ids(turned, "o").select(F.col("v").alias("vid"), F.col("vid").alias("position"))


def bandwidth(g: Graph, order: DataFrame) -> DataFrame:
    """One row: the greatest and the mean distance between the positions of an edge's ends."""
    at = lambda end: order.select(F.col("vid").alias(end), F.col("position").alias(f"{end}_at"))
    apart = F.abs(F.col("src_at") - F.col("dst_at"))
    return g.edges.join(at("src"), "src").join(at("dst"), "dst").agg(F.max(apart).alias("bandwidth"), F.avg(apart).alias("mean_distance"))
