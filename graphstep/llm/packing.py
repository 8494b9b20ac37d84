"""Conflict-constrained best-fit packing of documents into training sequences.

Documents are cut into pieces of at most ``capacity`` tokens.  Full pieces fill
a sequence each; the rest is packed.  Two pieces conflict if they come from the
same duplicate cluster (which includes the same document) or, unless allowed,
from the same source; conflicting pieces never share a sequence.

Pieces are dealt by a hash of their row to groups of about ``group_size``, and
each group is packed by one task, largest piece first.  Open bins are ordered by what is left
in them and carry bitmaps of their sources and clusters.  For each piece the
search starts at the tightest bin that holds it and goes on to the next larger
until one is compatible; if none is, a new bin opens.  Groups are bounded in
size, so a hot source, cluster or repeated row is spread over tasks.  Rows are
numbered as the table of token counts is written; the numbers tell repeated rows
apart, so no two pieces share a sequence by accident, and they say which group a
piece falls in, so another layout of the input may pack it with other pieces.

Defined cases: a null or empty text has no tokens and gets no piece; a null
source is a source of its own for each document; a null id is allowed and passes
through; repeated rows are duplicates of each other, each with pieces of its
own; an empty table gives an empty result; columns that are not named are not
looked at.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import stage
from . import text as tx

CAPACITY, GROUP_SIZE = 2048, 4096

SCHEMA = "group_id int, bin_id long, slot int, doc_id long, piece int, first_token long, n_tokens long, source string, cluster long"


def best_fit(sizes: list[int], sources: list[int], clusters: list[int], capacity: int) -> list[int]:
    """The bin of each piece.  A source or cluster below 0 conflicts with nothing.

    Bins with equal room are one entry of the order, kept apart by source
    bitmap so that the search passes over incompatible ones together.
    """
    order = sorted(range(len(sizes)), key=lambda k: (-sizes[k], k))
    rooms: list[int] = []  # ascending rooms in use
    at: dict[int, dict[int, list[tuple[int, int]]]] = {}  # room -> source bitmap -> [(bin, cluster bitmap)]
    out, bins = [0] * len(sizes), 0

    def put(room: int, seen: int, entry: tuple[int, int]) -> None:
        if room not in at:
            insort(rooms, room)
            at[room] = {}
        at[room].setdefault(seen, []).append(entry)

    for k in order:
        need = sizes[k]
        source = 1 << sources[k] if sources[k] >= 0 else 0
        cluster = 1 << clusters[k] if clusters[k] >= 0 else 0
        found = None
        for room in rooms[bisect_left(rooms, need) :]:
            for seen, entries in at[room].items():
                if seen & source:
                    continue
                for e, (_, held) in enumerate(entries):
                    if not held & cluster:
                        found = (room, seen, e)
                        break
                if found:
                    break
            if found:
                break
        if found:
            room, seen, e = found
            number, held = at[room][seen].pop(e)
            if not at[room][seen]:
                del at[room][seen]
                if not at[room]:
                    del at[room]
                    rooms.pop(bisect_left(rooms, room))
        else:
            room, seen, number, held = capacity, 0, bins, 0
            bins += 1
        out[k] = number
        if room > need:
            put(room - need, seen | source, (number, held | cluster))
    return out


def _pack_group(capacity: int, same_source: bool):
    def run(key: tuple, group: pa.Table) -> pa.Table:
        g = key[0].as_py()
        order = np.lexsort((group.column("piece").to_numpy(), group.column("row").to_numpy()))
        group = group.take(pa.array(order))
        sizes = group.column("n_tokens").to_pylist()
        names = group.column("source").to_pylist()
        source_no: dict = {}
        sources = [-1 if same_source or s is None else source_no.setdefault(s, len(source_no)) for s in names]
        values, inverse, counts = np.unique(group.column("cluster").to_numpy(), return_inverse=True, return_counts=True)
        local = np.where(counts > 1, np.cumsum(counts > 1) - 1, -1)  # only clusters that meet here need a bit
        bins = np.array(best_fit(sizes, sources, local[inverse].tolist(), capacity), np.int64)
        by_bin = np.argsort(bins, kind="stable")
        slot = np.zeros(len(bins), np.int32)
        firsts = np.searchsorted(bins[by_bin], bins[by_bin])
        slot[by_bin] = np.arange(len(bins)) - firsts
        base = np.int64(g) << np.int64(32)
        return pa.table({"group_id": pa.array(np.full(len(bins), g, np.int32)), "bin_id": pa.array(base + bins), "slot": pa.array(slot), "doc_id": group.column("doc_id"), "piece": group.column("piece"), "first_token": group.column("first_token"), "n_tokens": group.column("n_tokens"), "source": group.column("source"), "cluster": group.column("cluster")})

    return run


def counted(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source", cluster: str | None = None) -> DataFrame:
    """(doc_id, doc_key, source, cluster, tokens) of every document; a word is a token.

    Without a cluster column, texts with the same words in lower case form one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in tx.pieces(batch.column("text")):
                h, n = p.word_hashes(lower=True), p.counts()
                first = np.cumsum(n) - n
                place = np.arange(len(h)) - first[p.doc]
                total = np.zeros(p.rows, np.uint64)
                np.add.at(total, p.doc, tx.mix(h + tx.mix(place.astype(np.uint64))))
                prints = pa.array(tx.mix(total + n.astype(np.uint64)).view(np.int64))
                rows = batch.slice(p.first, p.rows)
                own = rows.column("given") if cluster else prints
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), prints, rows.column("source"), own, pa.array(n, pa.int64())], ["doc_id", "doc_key", "source", "cluster", "tokens"])

    given = [F.col(cluster).cast("long").alias("given")] if cluster else []
    chosen = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"), F.col(source).cast("string").alias("source"), *given)
    return chosen.mapInArrow(run, "doc_id long, doc_key long, source string, cluster long, tokens long")


def pack(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source", cluster: str | None = None, capacity: int = CAPACITY, group_size: int = GROUP_SIZE, same_source: bool = False) -> DataFrame:
    """One row per piece: its sequence (``bin_id``), its place there, and which tokens of which document it holds."""
    # Written with the row numbers, so that every read sees the same ones.
    sized = stage(counted(docs, id_col, text, source, cluster).where("tokens > 0").withColumn("row", F.monotonically_increasing_id()), "sized")
    cap = F.lit(capacity).cast("long")
    last = F.floor((F.col("tokens") - 1) / cap).cast("int")
    pieces = sized.withColumn("cluster", F.coalesce("cluster", "doc_key")).select("*", F.explode(F.sequence(F.lit(0), last)).alias("piece"))
    pieces = pieces.select("row", "doc_id", "source", "cluster", "piece", (F.col("piece") * cap).alias("first_token"), F.least(cap, F.col("tokens") - F.col("piece") * cap).alias("n_tokens"))
    n = sized.where(F.col("tokens") % cap != 0).count()  # a document has one piece that is not full, if any
    groups = max(1, -(-n // group_size))
    full = pieces.where(F.col("n_tokens") == cap)
    # A full piece is a sequence of its own, with a number below 0; files are read in the same order each time.
    alone = full.select(F.lit(-1).alias("group_id"), (-1 - F.monotonically_increasing_id()).alias("bin_id"), F.lit(0).alias("slot"), "doc_id", "piece", "first_token", "n_tokens", "source", "cluster")
    group = F.pmod(F.xxhash64("row"), F.lit(groups)).cast("int")
    part = pieces.where(F.col("n_tokens") < cap).withColumn("g", group).groupBy("g").applyInArrow(_pack_group(capacity, same_source), SCHEMA)
    return part.unionByName(alone)


def fill_rate(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row: sequences, tokens in them, and the share of their room that is used."""
    per = packed.groupBy("bin_id").agg(F.sum("n_tokens").alias("used"))
    return per.agg(F.count("*").alias("sequences"), F.sum("used").alias("tokens"), (F.sum("used") / (F.count("*") * capacity)).alias("fill"))
