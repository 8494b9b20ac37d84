"""Vertex programs whose step is a Python function over a vertex's messages.

For steps that column expressions cannot say.  The messages of a vertex reach
the function as an iterator over Arrow batches sorted by vertex, so memory is
bounded by a batch whatever number of messages a hub gets.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import chain, groupby
from typing import Any

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Graph
from .placement import owner
from .session import default_places, pinned
from .store import drop, stage


@dataclass(frozen=True)
class Outcome:
    """What a vertex leaves: its state, a message for all out-neighbours or None, messages by id, its vote to halt."""

    state: dict[str, Any]
    message: Any = None
    to: tuple[tuple[int, Any], ...] = ()
    halt: bool = True


@dataclass(frozen=True)
class ClosureProgram:
    """``compute(step, vid, state, messages)`` gives an Outcome; ``messages`` can be read once.

    ``init`` are state columns over the vertices' columns and ``types`` their
    SQL types in the same order; ``message_type`` is the type of a message.
    In step 1 every vertex runs; later, those awake or with a message.
    """

    compute: Callable[[int, int, dict[str, Any], Iterator[Any]], Outcome]
    init: dict[str, Column]
    types: dict[str, str]
    message_type: str


def _runner(program: ClosureProgram, step: int, schema: pa.Schema):
    compute, names = program.compute, list(program.init)

    def result(vid, state, active, message=None, to=()):
        return {"vid": vid, **state, "active": active, "message": message, "to": [{"dst": d, "msg": m} for d, m in to]}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = chain.from_iterable(b.to_pylist() for b in batches)
        done = []
        for vid, group in groupby(rows, key=lambda r: r["vid"]):
            head = next(group)
            if head["kind"]:  # messages to an id that is no vertex
                continue
            state = {n: head[n] for n in names}
            first = next(group, None)
            if head["active"] or first is not None:
                got = (r["msg"] for r in chain([first] if first else [], group))
                out = compute(step, vid, state, got)
                done.append(result(vid, {n: out.state[n] for n in names}, not out.halt, out.message, out.to))
            else:
                done.append(result(vid, state, False))
            if len(done) == 1024:
                yield pa.RecordBatch.from_pylist(done, schema)
                done = []
        if done:
            yield pa.RecordBatch.from_pylist(done, schema)

    return run


def iterate_closure(g: Graph, program: ClosureProgram, max_supersteps: int = 100, places: int | None = None) -> tuple[DataFrame, int]:
    """(vid, state columns) and the steps taken; ends when all have halted and nothing is on its way."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string as parse

    spark = g.edges.sparkSession
    P = places or default_places(spark)
    state_type = ", ".join(f"`{n}` {program.types[n]}" for n in program.init)
    out_type = parse(f"vid long, {state_type}, active boolean, message {program.message_type}, `to` array<struct<dst: long, msg: {program.message_type}>>")
    arrow = to_arrow_schema(out_type)
    names = list(program.init)
    with pinned(spark, P):
        state = stage(g.vertices.select("vid", *(c.cast(program.types[n]).alias(n) for n, c in program.init.items()), F.lit(True).alias("active")), "closure")
        sent = None
        for k in range(1, max_supersteps + 1):
            rows = state.select("vid", F.lit(0).alias("kind"), *names, "active", F.lit(None).cast(program.message_type).alias("msg"))
            if sent is not None:
                blank = [F.lit(None).cast(program.types[n]).alias(n) for n in names]
                rows = rows.unionByName(sent.select("vid", F.lit(1).alias("kind"), *blank, F.lit(None).cast("boolean").alias("active"), "msg"))
            placed = rows.withColumn("place", owner("vid", P)).repartitionById(P, F.col("place")).sortWithinPartitions("vid", "kind").drop("place")
            after = stage(placed.mapInArrow(_runner(program, k, arrow), out_type), "closure")
            drop(state)
            state = after
            along = state.where("message IS NOT NULL").select("vid", "message").join(g.edges.select("src", "dst"), F.col("vid") == F.col("src")).select(F.col("dst").alias("vid"), F.col("message").alias("msg"))
            sent = along.unionByName(state.select(F.inline("to").alias("vid", "msg")))
            left = state.agg(F.count_if(F.col("active") | F.col("message").isNotNull() | (F.size("to") > 0))).first()[0]
            if not left:
                break
    return state.select("vid", *names), k
