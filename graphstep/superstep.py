"""Vertex programs run in supersteps, with four ways to deliver messages.

State, edges and routes are placed once by the bits of the ids, one partition
for each place, so a step shuffles messages and nothing else.  The
state of a step is cut by a checkpoint, and that of the step before deleted:

``plain``    one record for each edge.
``combine``  records are merged for each destination before they leave a place.
``sendall``  one record for each (source, destination place), fanned out on
             arrival; valid if the message does not depend on the edge, or the
             edge's part can be added where the edge is (``on_arrival``).
``grid``     edges in blocks of rows x columns: a source's record goes to at
             most one place in each column, is fanned out there, merged for each
             destination, and sent on; fan-out stays bounded as places grow.
``split``    as grid, but only hubs are spread: an edge with a hub at either end
             lies where a hash of its ends says, any other at its destination.
             No place then holds all edges of one vertex.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .measures import count_messages
from .model import Graph
from .placement import Placement, owner
from .session import Steps, default_places, pinned
from .store import drop, stage

MERGES: dict[str, tuple[Callable[[Column], Column], Callable[[Column], Column]]] = {
    "sum": (F.sum, F.sum),
    "min": (F.min, F.min),
    "max": (F.max, F.max),
    "count": (F.count, F.sum),
    "bit_or": (F.bit_or, F.bit_or),
    "any": (F.bool_or, F.bool_or),
}

#: Two merged messages made one; either may be null.
JOINS: dict[str, Callable[[Column, Column], Column]] = {
    "sum": lambda a, b: F.coalesce(a + b, a, b),
    "min": F.least,
    "max": F.greatest,
    "count": lambda a, b: F.coalesce(a + b, a, b),
    "bit_or": lambda a, b: F.coalesce(a.bitwiseOR(b), a, b),
    "any": lambda a, b: F.coalesce(a | b, a, b),
}


@dataclass(frozen=True)
class VertexProgram:
    """Hooks as column expressions.

    ``init``: state columns from ``vid``, ``out_deg`` and vertex attributes.
    ``message``: sent along an edge, from the sender's state and ``out_deg``; it
    sees no column of the edge, so every delivery applies to every program.
    ``on_arrival``: the message at the edge, from ``msg`` and the edge's columns.
    ``apply``: new state from the old and ``msg``, null if there is none.
    ``halt``: true where the vertex votes to halt, from the new state and the
    old under the prefix ``old_``; a message wakes it.  ``send``: which vertices
    send in the next step, all awake ones by default.
    ``contribute``: name -> (expression over new and old state, "sum" ...); the
    totals go to ``stop`` in the same step and to ``apply`` in the next, there
    as ``agg_<name>``.
    ``send_to``: an array of structs (dst, msg) from the sender's state, for
    vertices it knows without an edge; ids that are no vertex get nothing.
    ``message`` may be None if that is all that is sent.
    ``keep_edge`` and ``add_edges`` change a vertex's own out-edges after it has
    run, for the steps that follow: a condition over its new state and the edge's
    columns as ``edge_<name>``, and an array of structs of the edges' columns but
    ``src``.  A step in which they are set places the edges anew.
    """

    init: dict[str, Column]
    message: Column | None
    apply: dict[str, Column]
    merge: str = "sum"
    on_arrival: Column | None = None
    halt: Column | None = None
    contribute: dict[str, tuple[Column, str]] = field(default_factory=dict)
    direction: str = "out"
    stop: Callable[[int, dict[str, Any]], bool] | None = None
    starts: Column | None = None  # vertices awake at first; all by default
    uses_aggregates: bool = False
    send_to: Column | None = None
    keep_edge: Column | None = None
    add_edges: Column | None = None


@dataclass
class RunReport:
    """What a run did: seconds, awake vertices and totals of each step."""

    steps: int = 0
    status: str = "limit"
    delivery: str = ""
    seconds: list[float] = field(default_factory=list)
    active: list[int] = field(default_factory=list)
    stored: int = 0  # bytes of state left in the shared folder,
    files: list[str] = field(default_factory=list)  # in these
    totals: list[dict[str, Any]] = field(default_factory=list)

    @property
    def deltas(self) -> list[Any]:
        return [t.get("delta") for t in self.totals]


def _directed(g: Graph, direction: str) -> DataFrame:
    e = g.edges
    back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *(c for c in e.columns if c not in ("src", "dst")))
    return {"out": lambda: e, "in": lambda: back, "both": lambda: e.unionByName(back)}[direction]()


def hubs(edges: DataFrame, places: int, share: int = 4, ends: tuple[str, ...] = ("src", "dst")) -> DataFrame:
    """(vid): vertices with more than 1 / (share * places) of the edges at an end.

    No more than 2 * share * places can have so many, whatever the graph.
    """
    most = edges.count() / (share * places)
    found = [edges.groupBy(F.col(c).alias("vid")).agg(F.count("*").alias("d")).where(F.col("d") > most).select("vid") for c in ends]
    return reduce(DataFrame.union, found).distinct()


def _spread(edges: DataFrame, places: int) -> DataFrame:
    """Edges with the place ``spread``; needs ``dst_owner``.  Equal edges stay together: simplify() merges them."""
    found = hubs(edges, places)
    for end in ("src", "dst"):
        mark = found.select(F.col("vid").alias(end), F.lit(True).alias(f"{end}_hub"))
        edges = edges.join(F.broadcast(mark), end, "left")  # bounded, see hubs()
    hashed = F.pmod(F.xxhash64("src", "dst"), F.lit(places)).cast("int")
    at = F.when(F.coalesce("src_hub", "dst_hub"), hashed).otherwise(F.col("dst_owner"))
    return edges.withColumn("spread", at).drop("src_hub", "dst_hub")


class Deliverer:
    """Static frames for one way of delivery, and the plan of one step."""

    def __init__(self, edges: DataFrame, program: VertexProgram, delivery: str, places: int, grid: Placement | None):
        self.program, self.delivery, self.places = program, delivery, places
        first, self.again = MERGES[program.merge]
        self.first = first
        e = edges.withColumn("src_owner", owner("src", places)).withColumn("dst_owner", owner("dst", places))
        if delivery in ("plain", "combine"):
            self.edges = e.repartitionById(places, F.col("src_owner")).sortWithinPartitions("src_owner", "src").persist()
        elif delivery in ("sendall", "grid", "split"):
            at = "dst_owner"
            if delivery == "split":
                e, at = _spread(e, places), "spread"
            if delivery == "grid":
                grid = grid or Placement.blocks(1 << ((places.bit_length() - 1) // 2), places >> ((places.bit_length() - 1) // 2))
                if grid.places != places:
                    raise ValueError("a grid needs rows times columns places")
                e, at = e.withColumn("block", grid.part()), "block"
            self.edges = e.repartitionById(places, F.col(at)).sortWithinPartitions(at, "src").persist()
            routes = e.select("src_owner", "src", F.col(at).alias("to")).distinct()
            self.routes = routes.repartitionById(places, F.col("src_owner")).sortWithinPartitions("src_owner", "src").persist()
            self.at = at
        else:
            raise ValueError(f"no such delivery: {delivery}")

    def _arrived(self) -> Column:
        return self.program.on_arrival if self.program.on_arrival is not None else F.col("msg")

    def direct(self, senders: DataFrame) -> DataFrame:
        """As deliver(), of messages to named vertices: merged at the sender's place and again at the owner's."""
        named = senders.select(F.col("owner").alias("s_owner"), F.inline(self.program.send_to).alias("to_vid", "msg"))
        here = named.groupBy("s_owner", "to_vid").agg(self.first("msg").alias("msg"))
        sent = here.select(owner("to_vid", self.places).alias("part"), "to_vid", "msg").repartitionById(self.places, F.col("part"))
        return sent.groupBy("part", "to_vid").agg(self.again("msg").alias("msg"))

    def deliver(self, senders: DataFrame) -> DataFrame:
        """(part, to_vid, msg): merged messages at the owners of their destinations."""
        P = self.places
        sent = senders.select(F.col("owner").alias("s_owner"), F.col("vid").alias("s_vid"), self.program.message.alias("msg"))
        if self.delivery in ("plain", "combine"):
            on = (F.col("s_owner") == F.col("src_owner")) & (F.col("s_vid") == F.col("src"))
            out = sent.join(self.edges, on).select("src_owner", F.col("dst_owner").alias("part"), F.col("dst").alias("to_vid"), self._arrived().alias("msg"))
            if self.delivery == "combine":
                out = out.groupBy("src_owner", "part", "to_vid").agg(self.first("msg").alias("msg")).select("part", "to_vid", "msg")
                return out.repartitionById(P, F.col("part")).groupBy("part", "to_vid").agg(self.again("msg").alias("msg"))
            return out.select("part", "to_vid", "msg").repartitionById(P, F.col("part")).groupBy("part", "to_vid").agg(self.first("msg").alias("msg"))
        on = (F.col("s_owner") == F.col("src_owner")) & (F.col("s_vid") == F.col("src"))
        shipped = sent.join(self.routes, on).select("to", "s_vid", "msg").repartitionById(P, F.col("to"))
        fanned = shipped.join(self.edges, (F.col("to") == F.col(self.at)) & (F.col("s_vid") == F.col("src"))).select(F.col(self.at).alias("here"), F.col("dst_owner").alias("part"), F.col("dst").alias("to_vid"), self._arrived().alias("msg"))
        if self.delivery == "sendall":
            return fanned.groupBy("here", "to_vid").agg(self.first("msg").alias("msg")).select(F.col("here").alias("part"), "to_vid", "msg")
        merged = fanned.groupBy("here", "part", "to_vid").agg(self.first("msg").alias("msg")).select("part", "to_vid", "msg")
        return merged.repartitionById(P, F.col("part")).groupBy("part", "to_vid").agg(self.again("msg").alias("msg"))

    def close(self) -> None:
        self.edges.unpersist()
        if hasattr(self, "routes"):
            self.routes.unpersist()


def choose_delivery(g: Graph, places: int, payload: int = 8, direction: str = "out") -> str:
    """The delivery with the least estimated bytes, or ``split`` where a vertex would put more than a place's share of the edges in one place."""
    edges = _directed(g, direction)
    counts = count_messages(Graph(g.vertices, edges), places).first()
    if counts.plain < 1.2 * counts.combine and counts.plain < 1.2 * counts.sendall:
        chosen = "plain"  # merging would cost time and save little
    else:
        by = {"combine": (8 + payload) * counts.combine, "sendall": payload * counts.sendall + counts.bitmap_bytes}
        chosen = min(by, key=by.get)
    stored_by = "dst" if chosen == "sendall" else "src"
    return chosen if hubs(edges, places, 1, (stored_by,)).isEmpty() else "split"


def _changed(edges: DataFrame, state: DataFrame, program: VertexProgram) -> DataFrame:
    """The edges after the vertices that ran in this step have changed their own."""
    names = edges.columns
    ran = state.where("__run").withColumn("__ran", F.lit(True)).drop("__run")
    marked = edges.select(*(F.col(c).alias(f"edge_{c}") for c in names)).join(ran, F.col("edge_src") == F.col("vid"), "left")
    keep = F.lit(True) if program.keep_edge is None else F.col("__ran").isNull() | F.coalesce(program.keep_edge, F.lit(False))
    out = marked.where(keep).select(*(F.col(f"edge_{c}").alias(c) for c in names))
    if program.add_edges is not None:
        out = out.unionByName(ran.select(F.col("vid").alias("src"), F.inline(program.add_edges)).select(*names))
    return stage(out, "edges")


def iterate(g: Graph, program: VertexProgram, delivery: str = "combine", max_supersteps: int = 100, places: int | None = None, grid: Placement | None = None, keep_states: bool = False) -> tuple[DataFrame, RunReport]:
    """Runs the program; gives (vid, state columns) and a report.

    Step 0 is ``init`` alone.  In each later step a vertex runs if it is awake
    or has a message.  Ends when ``stop`` says so, when nothing is awake, or
    after so many steps.  With ``keep_states`` the files of superseded states stay
    until the caller deletes ``RunReport.files``.
    """
    spark = g.edges.sparkSession
    P = places or default_places(spark)
    report = RunReport()
    with pinned(spark, P):
        edges = _directed(g, program.direction)
        if delivery == "auto":
            delivery = choose_delivery(g, P, direction=program.direction)
        report.delivery = delivery
        via = Deliverer(edges, program, delivery, P, grid)
        degrees = edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("out_deg"))
        base = g.vertices.join(degrees, "vid", "left").withColumn("out_deg", F.coalesce("out_deg", F.lit(0)).cast("long")).withColumn("owner", owner("vid", P))
        names = list(program.init)
        if program.message is None and program.send_to is None:
            raise ValueError("a program sends along its edges, to named vertices, or both")
        awake = program.starts if program.starts is not None else F.lit(True)
        state = base.select("owner", "vid", "out_deg", *(c.alias(n) for n, c in program.init.items())).withColumn("active", awake)
        steps = Steps(keep_states)
        state, _ = steps.put(state.repartitionById(P, F.col("owner")).sortWithinPartitions("owner", "vid"))
        totals: dict[str, Any] = {}

        def received(state: DataFrame, via: Deliverer) -> DataFrame:
            """The state with ``msg``, and ``__run`` for those that are awake or have one."""
            senders = state.where("active")
            ways = ([via.deliver(senders)] if program.message is not None else []) + ([via.direct(senders)] if program.send_to is not None else [])
            msg, woken, out = None, F.lit(False), state
            for i, way in enumerate(ways):
                way = way.select(F.col("part").alias(f"__part{i}"), F.col("to_vid").alias(f"__to{i}"), F.col("msg").alias(f"__msg{i}"))
                out = out.join(way, (F.col("owner") == F.col(f"__part{i}")) & (F.col("vid") == F.col(f"__to{i}")), "left")
                msg = F.col("__msg0") if msg is None else JOINS[program.merge](msg, F.col(f"__msg{i}"))
                woken = woken | F.col(f"__to{i}").isNotNull()
            return out.withColumn("msg", msg).withColumn("__run", F.col("active") | woken)

        for k in range(1, max_supersteps + 1):
            began = time.perf_counter()
            joined = received(state, via)
            for name, value in totals.items() if program.uses_aggregates else ():
                joined = joined.withColumn(f"agg_{name}", F.lit(value))
            fresh = {n: F.when(F.col("__run"), program.apply[n]).otherwise(F.col(n)) for n in names if n in program.apply}
            both = joined.select("owner", "vid", "out_deg", "__run", *(F.col(n).alias(f"old_{n}") for n in names), *(fresh.get(n, F.col(n)).alias(n) for n in names))
            stays = F.lit(True) if program.halt is None else ~program.halt
            both = both.withColumn("active", F.col("__run") & stays)
            exprs = [MERGES[how][0](expr).alias(name) for name, (expr, how) in program.contribute.items()]
            kept, row = steps.put(both, F.count_if("active").alias("__active"), *exprs)
            n_active = row.pop("__active")
            totals = row
            state = kept.select("owner", "vid", "out_deg", *names, "active")
            if program.keep_edge is not None or program.add_edges is not None:
                via.close()
                before, edges = edges, _changed(edges, kept.select("vid", "__run", *names), program)
                drop(before)
                via = Deliverer(edges, program, delivery, P, grid)
                degrees = edges.groupBy(F.col("src").alias("__v")).agg(F.count("*").alias("__d"))
                state = state.join(degrees, F.col("vid") == F.col("__v"), "left").select("owner", "vid", F.coalesce("__d", F.lit(0)).cast("long").alias("out_deg"), *names, "active")
                state, _ = steps.put(state.repartitionById(P, F.col("owner")).sortWithinPartitions("owner", "vid"))
            report.steps = k
            report.seconds.append(time.perf_counter() - began)
            report.active.append(n_active)
            report.totals.append(totals)
            if program.stop and program.stop(k, totals):
                report.status = "stopped"
                break
            if not n_active:
                report.status = "converged"
                break
        via.close()
        report.stored, report.files = steps.stored(spark), steps.files
        return state.select("vid", *names), report
