"""Exact removal of word windows repeated across documents.

A window is ``window`` consecutive words of one document.  A word goes if a
window covering it also starts in a document with a smaller id; windows are
judged on the input, never on what is left.

1. *Sketch.*  Each partition enters its windows in a count-min sketch of two
   rows, a window under its minimizer: the run of ``anchor`` words within it with
   the least hash, so that neighbouring windows share an entry and equal windows
   always do.  The partition sketches are added up, shard by shard; a window's
   estimate is the lesser of its two cells, never below its true count.  What is
   sent out is whether a cell holds two or more, a bit each, and which few hold
   ``HOT`` or more.  The rows have about one cell for eight bytes of input, within
   fixed bounds (128 MB in all).  A full sketch lets more windows through and
   loses none.
2. *Exact pass.*  One more pass over the texts gives the windows estimated
   repeated, which are shuffled once, by two independent hashes of all their
   words, 96 bits together, and compared with the smallest document of their group.  Windows
   estimated hot are dealt by document too, and their least document is the least
   of the parts.
3. Windows whose document is not the smallest mark their words.

Defined cases: a null or empty text has no words; a text shorter than a window
loses nothing; rows with a null id take no part; repeated rows share their id,
so neither is repeated by the other; an empty table gives an empty result; other
columns pass through, and those named like a result give way.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..store import stage
from . import text as tx

WINDOW = 50
ANCHOR = 26
LEAST_BITS, MOST_BITS = 18, 29  # of a cell's number: the bounds of a row
HOT, SALTS = 128, 256
_SEGMENT_BITS = 12  # of a cell's number; the rest is the place in its segment
_ROWS = (np.uint64(7), np.uint64(0x9E3779B97F4A7C15))


def row_bits(docs: DataFrame) -> int:
    """About one cell for eight bytes that the planner expects of the input."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return min(MOST_BITS, max(LEAST_BITS, (size // 8).bit_length()))


def _cells(p: tx.Piece, window: int, anchor: int, bits: int) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """Of every window of a piece: its first word, the cell of its minimizer in each row; and all word hashes."""
    h = p.word_hashes()
    if len(h) < window:
        return np.zeros(0, np.int64), [np.zeros(0, np.uint32)] * len(_ROWS), h
    least = tx.sliding_min(tx.mix(tx.run_hashes(h, anchor)), window - anchor + 1)
    inside = np.flatnonzero(p.doc[: len(least)] == p.doc[window - 1 :])
    return inside, [(tx.mix(least[inside] + r) >> np.uint64(64 - bits)).astype(np.uint32) for r in _ROWS], h


def _partition_sketch(text: str, window: int, anchor: int, bits: int):
    place_bits = bits - _SEGMENT_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: list[list[np.ndarray]] = [[] for _ in _ROWS]
        for batch in batches:
            for p in tx.pieces(batch.column(text)):
                inside, cells, _ = _cells(p, window, anchor, bits)
                if len(inside):
                    docs = p.doc[inside]
                    new = np.ones(len(docs), bool)  # neighbours with the same minimizer are one entry
                    new[1:] = (cells[0][1:] != cells[0][:-1]) | (cells[1][1:] != cells[1][:-1]) | (docs[1:] != docs[:-1])
                    for some, c in zip(found, cells):
                        some.append(c[new])
        for r, some in enumerate(found):
            if not some:
                continue
            cells, counts = np.unique(np.concatenate(some), return_counts=True)
            segment = (cells >> np.uint32(place_bits)).astype(np.int32) + (r << _SEGMENT_BITS)
            place = cells & np.uint32((1 << place_bits) - 1)
            cuts = np.flatnonzero(np.diff(segment)) + 1
            rows = [(int(s[0]), zlib.compress(np.diff(c, prepend=np.uint32(0)).tobytes(), 1), zlib.compress(np.minimum(k, 255).astype(np.uint8).tobytes(), 1)) for s, c, k in zip(np.split(segment, cuts), np.split(place, cuts), np.split(counts, cuts))]
            for at in range(0, len(rows), 1024):
                part = list(zip(*rows[at : at + 1024]))
                yield pa.RecordBatch.from_arrays([pa.array(part[0], pa.int32()), pa.array(part[1], pa.binary()), pa.array(part[2], pa.binary())], ["segment", "places", "counts"])

    return run


def _merge_sketches(bits: int):
    """Adds the partition sketches of each segment, up to 255 a cell: (segment, cells of two or more as bits, cells of HOT or more)."""
    size = 1 << (bits - _SEGMENT_BITS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, total = None, np.zeros(size, np.uint16)

        def out():
            if (total > 1).any():
                hot = np.flatnonzero(total >= HOT).astype(np.uint32)
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([zlib.compress(np.packbits(total > 1).tobytes(), 1)], pa.binary()), pa.array([hot.tobytes()], pa.binary())], ["segment", "bits", "hot"])

        for batch in batches:
            for segment, places, counts in zip(*(batch.column(k).to_pylist() for k in range(3))):
                if segment != at:
                    if at is not None:
                        yield from out()
                    at, total = segment, np.zeros(size, np.uint16)
                where = np.cumsum(np.frombuffer(zlib.decompress(places), np.uint32))
                total[where] = np.minimum(total[where] + np.frombuffer(zlib.decompress(counts), np.uint8), 255)
        if at is not None:
            yield from out()

    return run


def sketch(docs: DataFrame, text: str, window: int, anchor: int, bits: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Of each row of the merged sketch: the cells of two or more as packed bits, and those of HOT or more in order."""
    part = docs.select(text).mapInArrow(_partition_sketch(text, window, anchor, bits), "segment int, places binary, counts binary")
    merged = part.repartition("segment").sortWithinPartitions("segment").mapInArrow(_merge_sketches(bits), "segment int, bits binary, hot binary")
    packed = [np.zeros((1 << bits) // 8, np.uint8) for _ in _ROWS]
    hot: list[list[np.ndarray]] = [[] for _ in _ROWS]
    width, segments = len(packed[0]) >> _SEGMENT_BITS, 1 << _SEGMENT_BITS
    for row in merged.collect():  # at most 2 * 2 ** _SEGMENT_BITS rows, of 2 ** MOST_BITS bits and their 128th part of numbers a row of the sketch
        r, k = divmod(row.segment, segments)
        packed[r][k * width : (k + 1) * width] = np.frombuffer(zlib.decompress(row.bits), np.uint8)
        hot[r].append((k << (bits - _SEGMENT_BITS)) + np.frombuffer(row.hot, np.uint32))
    return packed, [np.sort(np.concatenate([*x, np.zeros(0, np.uint32)]).astype(np.uint32)) for x in hot]


def _among(cells: np.ndarray, known: np.ndarray) -> np.ndarray:
    at = np.minimum(np.searchsorted(known, cells), max(0, len(known) - 1))
    return known[at] == cells if len(known) else np.zeros(len(cells), bool)


def _fingerprint(data: bytes) -> int:
    """31 bits that tell texts under one id apart."""
    return zlib.crc32(data) & 0x7FFFFFFF


def occurrences(docs: DataFrame, id_col: str, text: str, window: int, anchor: int, bits: int) -> DataFrame:
    """(w, v, salt, doc, spot) of every window estimated repeated; spot: the text's fingerprint and the first word; salt: 0, or from the document of a hot one."""
    filled = docs.sparkSession.sparkContext.broadcast(sketch(docs, text, window, anchor, bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        twice, hot = filled.value
        for batch in batches:
            ids = batch.column(0).cast(pa.int64())
            known = np.asarray(ids.is_valid())
            ids = ids.fill_null(0).to_numpy(zero_copy_only=False)
            for p in tx.pieces(batch.column(1)):
                inside, cells, h = _cells(p, window, anchor, bits)
                if not len(inside):
                    continue
                chosen = known[p.first + p.doc[inside]]
                for row, c in zip(twice, cells):
                    chosen = chosen & ((row[c >> np.uint32(3)] >> (np.uint32(7) - (c & np.uint32(7))).astype(np.uint8)) & 1).astype(bool)
                at = inside[chosen]
                if not len(at):
                    continue
                doc = p.doc[at]
                first_word = np.searchsorted(p.doc, np.arange(p.rows))
                prints, wanted = np.zeros(p.rows, np.int64), np.zeros(p.rows, bool)
                for r in np.unique(doc):
                    prints[r], wanted[r] = _fingerprint(p.data[p.offsets[r] : p.offsets[r + 1]]), True
                spot = (prints[doc] << 32) | (at - first_word[doc])
                w = tx.run_hashes(h, window)[at]
                # The second hash, only of texts that have such windows.
                some = wanted[p.doc]
                v = tx.run_hashes(tx.span_hashes(p.data, p.start[some], p.end[some], second=True), window)[(np.cumsum(some) - 1)[at]]
                own = ids[p.first + doc]
                heated = _among(cells[0][chosen], hot[0]) & _among(cells[1][chosen], hot[1])
                salt = np.where(heated, 1 + (tx.mix(own.view(np.uint64)) % np.uint64(SALTS)).astype(np.int32), 0).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(tx.mix(w).view(np.int64)), pa.array((tx.mix(v) >> np.uint64(32)).astype(np.uint32).view(np.int32)), pa.array(salt), pa.array(own), pa.array(spot)], ["w", "v", "salt", "doc", "spot"])

    return docs.select(F.col(id_col).cast("long"), F.col(text)).mapInArrow(run, "w long, v int, salt int, doc long, spot long")


def repeats(seen: DataFrame) -> DataFrame:
    """(doc, spot) of the windows that a smaller document has too.

    The windows are shuffled once.  What is written holds repeats and the few
    windows that are hot, whose least document takes a second look.
    """
    group = Window.partitionBy("w", "v", "salt")
    local = seen.withColumn("lo", F.min("doc").over(group)).where("salt > 0 or doc > lo")
    hot = F.col("salt") > 0
    marked = stage(local.select(F.when(hot, F.col("w")).alias("w"), F.when(hot, F.col("v")).alias("v"), "salt", "doc", "spot", "lo"), "marked")
    heated = marked.where(hot)
    least = heated.groupBy("w", "v").agg(F.min("lo").alias("lo")).withColumn("salt", F.explode(F.sequence(F.lit(1), F.lit(SALTS))))
    least = least.select("w", "v", "salt", F.lit(None).cast("long").alias("doc"), F.lit(None).cast("long").alias("spot"), "lo")
    late = heated.select(least.columns).unionByName(least).withColumn("least", F.min("lo").over(group)).where("doc > least")
    return marked.where(~hot).select("doc", "spot").unionByName(late.select("doc", "spot"))


def remove_repeated_windows(docs: DataFrame, id_col: str = "doc_id", text: str = "text", window: int = WINDOW, anchor: int = ANCHOR, sketch_bits: int | None = None) -> DataFrame:
    """All columns, with ``n_words``, ``n_removed``, ``kept_text`` (kept words joined by a space) and ``kept_sha256``."""
    if not 0 < anchor <= window:
        raise ValueError("the anchor must fit in the window")
    bits = sketch_bits or row_bits(docs.select(text))
    if not _SEGMENT_BITS + 3 <= bits <= 32:
        raise ValueError("a segment of the sketch needs a byte at least, and cells have 32 bits")
    hits = repeats(occurrences(docs, id_col, text, window, anchor, bits)).groupBy("doc").agg(F.collect_set("spot").alias("__spots"))
    new = {"n_words": T.LongType(), "n_removed": T.LongType(), "kept_text": T.StringType(), "kept_sha256": T.StringType()}
    kept = [f for f in docs.schema.fields if f.name not in new]
    rows = docs.select(*(f.name for f in kept)).join(hits.withColumnRenamed("doc", "__doc"), F.col(id_col).cast("long") == F.col("__doc"), "left").drop("__doc")
    schema = T.StructType([*kept, *(T.StructField(k, v) for k, v in new.items())])

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in tx.pieces(batch.column(text), words=False):  # a piece at a time, so that few texts are held
                some = batch.slice(p.first, p.rows)
                spots = some.column("__spots")
                out: list[list] = [[], [], [], []]
                for r in range(p.rows):
                    raw = p.data[p.offsets[r] : p.offsets[r + 1]].tobytes()
                    words, marked = raw.split(), spots[r]
                    n, gone = len(words), 0
                    if marked.is_valid:
                        values = np.asarray(marked.values)
                        at = (values & 0xFFFFFFFF)[values >> 32 == _fingerprint(raw)]
                        edge = np.zeros(n + window + 1, np.int32)
                        np.add.at(edge, at, 1)
                        np.add.at(edge, at + window, -1)
                        keep = np.cumsum(edge)[:n] == 0
                        gone = n - int(keep.sum())
                        if gone:
                            words = [w for w, k in zip(words, keep) if k]
                    joined = b" ".join(words)
                    for column, value in zip(out, (n, gone, joined.decode("utf-8", "replace"), hashlib.sha256(joined).hexdigest())):
                        column.append(value)
                yield tx.with_columns(some.drop_columns(["__spots"]), n_words=pa.array(out[0], pa.int64()), n_removed=pa.array(out[1], pa.int64()), kept_text=pa.array(out[2], pa.string()), kept_sha256=pa.array(out[3], pa.string()))

    return rows.mapInArrow(finish, schema)
