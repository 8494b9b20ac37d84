"""A deterministic, sharded WARC writer, and a reader.

Writing: records are dealt to shards by ranges of their key and sorted within
each, so one task writes one shard from front to back and needs memory for one
record.  The ranges come from exact running sums of bytes over the sorted keys,
so shards are even however the keys lie; a key that fills several shards is
spread over them by its URL and digest.  A file ends when the next record would
take it over ``roll_bytes`` compressed.  Headers, block digests and payload
digests are made anew.  A file is written under a temporary name and renamed
when whole; the manifest, written last, names the files that count, so a
retried or lost task leaves at most files that nothing names.  The same rows
give the same bytes.

Payloads of at least ``min_bytes`` that are equal are stored once: the record
with the smallest key holds them, the others are revisits of it.

Defined cases: a null payload is an empty one; a null URL becomes
``urn:key:<key>``; spaces and control characters of a URL are percent-encoded, in the
archive and in what is read from it; a row with a null key gets a record without
a key, after all others, and holds a payload only if no row with a key does; rows
with equal keys are ordered by URL and payload digest, and of equal payloads
under one key the first is the response and the others revisit it; an empty
table gives an empty manifest; a folder that holds a committed archive is not
written to, and one without is not read.
"""

from __future__ import annotations

import base64
import hashlib
import json
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..store import delete, exists, fresh_path, qualified, stage, write_bytes

ROLL_BYTES, SHARD_BYTES, LEVEL = 32 << 20, 64 << 20, 4
DATE = "2024-01-01T00:00:00Z"
MOST_SHARDS = 1 << 17  # bounds what the driver sends out, not the rows: shards grow beyond
# Fixed value: the profile name that the WARC 1.1 standard gives to such revisits.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def base32(hex_digest: str) -> str:
    return base64.b32encode(bytes.fromhex(hex_digest)).decode()


_CONTROL = re.compile("[\x00-\x20\x7f-\x9f\u2028\u2029]")


def clean_url(url: str) -> str:
    """The URL without characters that could end a header line."""
    return _CONTROL.sub(lambda m: "".join(f"%{b:02X}" for b in m[0].encode()), url)


def record_id(key: int | None, url: str, digest: str, copy: int = 0) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{key} {url} {digest} {copy}')}>"


def record(key: int | None, url: str, payload: bytes, digest: str, refers: tuple[int | None, str] | None = None, copy: int = 0, date: str = DATE) -> bytes:
    """One record as bytes, not compressed; ``copy`` tells equal rows apart, ``refers`` makes it a revisit."""
    url = clean_url(url)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if refers is None else http
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers is None else 'revisit'}",
        f"WARC-Record-ID: {record_id(key, url, digest, copy)}",
        f"WARC-Date: {date}",
        f"WARC-Target-URI: {url}",
        "Content-Type: application/http;msgtype=response",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"WARC-Block-Digest: sha1:{base64.b32encode(hashlib.sha1(block).digest()).decode()}",
    ]
    if key is not None:
        head.append(f"X-Record-Key: {key}")
    if refers is not None:
        first, first_url = refers[0], clean_url(refers[1])
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(first, first_url, digest)}", f"WARC-Refers-To-Target-URI: {first_url}"]
        if first is not None:
            head.append(f"X-Refers-To-Key: {first}")
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _shards(thin: DataFrame, shard_bytes: int) -> tuple[int, Column, DataFrame | None]:
    """The number of shards, the first shard of a row's key, and (key, over) of keys that fill several.

    Keys are sorted by ranges and their bytes summed up in that order, each range
    apart and then shifted by those before it; the driver gets one row for each
    range and one for each shard.
    """
    spark = thin.sparkSession
    ranges = spark.sparkContext.defaultParallelism
    known = thin.where("key is not null").groupBy("key").agg(F.sum(F.col("size") + 200).alias("w")).repartitionByRange(max(1, ranges), "key")
    known = stage(known.withColumn("p", F.spark_partition_id()), "keys")
    sums = {r.p: r.w for r in known.groupBy("p").agg(F.sum("w").alias("w")).collect()}
    lost = int(thin.where("key is null").agg(F.sum(F.col("size") + 200)).first()[0] or 0)
    total = sum(sums.values())
    n = max(1, min(MOST_SHARDS, max(-(-total // shard_bytes), ranges if total else 0)))
    n_lost = min(MOST_SHARDS, -(-lost // shard_bytes))
    spread = F.pmod(F.xxhash64("url", "hex"), F.lit(max(1, n_lost)))
    without = (F.lit(n) + spread).cast("int")
    if not total:
        return n + n_lost, without, None
    before, at = [], 0
    for p in sorted(sums):
        before += [F.lit(p), F.lit(at)]
        at += sums[p]
    window = Window.partitionBy("p").orderBy("key")
    upto = F.sum("w").over(window) + F.element_at(F.create_map(*before), F.col("p"))
    # Sums in decimals: bytes times shards may pass 63 bits.
    place = lambda x: F.least(F.floor(x.cast("decimal(38,0)") * n / F.lit(total).cast("decimal(20,0)")).cast("int"), F.lit(n - 1))
    placed = known.select("key", place(upto - F.col("w")).alias("shard"), place(upto - 1).alias("last"))
    firsts = sorted((r.shard, r.key) for r in placed.groupBy("shard").agg(F.min("key").alias("key")).collect())  # at most MOST_SHARDS rows
    wide = placed.where(F.col("last") - F.col("shard") >= 2).select("key", (F.col("last") - F.col("shard") + 1).alias("over"))
    # One folded array of keys and one of shards, searched by halving in the JVM.
    listed = lambda values: F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")
    keys, shards = listed(k for _, k in firsts), listed(s for s, _ in firsts)
    steps = [1 << b for b in range(len(firsts).bit_length() - 1, -1, -1)]

    def halve(found: Column, step: Column) -> Column:
        further = found + step
        return F.when((further <= len(firsts)) & (F.get(keys, further - 1) <= F.col("key")), further).otherwise(found)

    index = F.aggregate(F.array(*(F.lit(x) for x in steps)), F.lit(0), halve)
    return n + n_lost, F.when(F.col("key").isNull(), without).otherwise(F.get(shards, index - 1)).cast("int"), wide


def write(pages: DataFrame, path: str, key: str = "page_id", url: str = "url", payload: str = "html", min_bytes: int = 0, roll_bytes: int = ROLL_BYTES, shard_bytes: int = SHARD_BYTES, level: int = LEVEL) -> DataFrame:
    """Writes the archive under the path; gives the manifest (file, records, bytes, sha1, first_key, last_key)."""
    spark = pages.sparkSession
    path = qualified(spark, path)  # executors reach it through pyarrow's file systems
    if exists(spark, f"{path}/_COMMITTED"):
        raise FileExistsError(f"{path} holds a committed archive")
    for left in ("part-*.warc.gz*", "_manifest"):  # by a run that did not end
        delete(spark, f"{path}/{left}")
    body = F.coalesce(F.col(payload), F.lit(""))
    own_key = F.col(key).cast("long")
    rows = pages.select(own_key.alias("key"), F.coalesce(F.col(url), F.concat(F.lit("urn:key:"), own_key.cast("string")), F.lit("urn:key:")).alias("url"), body.alias("body"))
    # Thin rows decide on shards and revisits; the payloads cross the network once, in the range shuffle.
    thin = stage(rows.select("key", "url", F.sha1("body").alias("hex"), F.octet_length("body").cast("long").alias("size")), "thin")
    n, shard, wide = _shards(thin, shard_bytes)
    mine = F.struct(F.col("key").isNull().alias("none"), F.col("key"), F.col("url"))
    sized = thin.where(F.col("size") >= min_bytes)
    heads = sized.groupBy("hex").agg(F.min(mine).alias("head"), F.count("*").alias("copies")).where("copies > 1").select("hex", "head")
    notes = sized.select("key", "url", "hex").distinct().join(heads, "hex")
    notes = notes.select("key", "url", F.lit(0).alias("kind"), F.lit(None).cast("string").alias("body"), "hex", F.col("head.key").alias("ref"), F.col("head.url").alias("ref_url"))
    bodies = rows.select("key", "url", F.lit(1).alias("kind"), "body", F.sha1("body").alias("hex"), F.lit(None).cast("long").alias("ref"), F.lit(None).cast("string").alias("ref_url"))
    dealt = notes.unionByName(bodies).withColumn("shard", shard)
    if wide is not None and (some := wide.collect()):  # at most half as many as shards
        table = F.broadcast(spark.createDataFrame([tuple(r) for r in some], "key long, over int"))
        within = F.pmod(F.xxhash64("url", "hex"), F.col("over")).cast("int")
        dealt = dealt.join(table, "key", "left").withColumn("shard", F.col("shard") + F.coalesce(within, F.lit(0))).drop("over")
    dealt = dealt.withColumn("none", F.col("key").isNull())
    ordered = dealt.repartitionById(n, F.col("shard")).sortWithinPartitions("shard", "none", "key", "url", "hex", "kind")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(path)
        state: dict = {"shard": None, "out": None}

        def close():
            if state["out"] is None:
                return None
            state["out"].close()
            temporary, final = (f"{root}/{state[k]}" for k in ("temporary", "name"))
            there = store.get_file_info(final)
            if there.type == fs.FileType.File and there.size == state["bytes"]:
                store.delete_file(temporary)  # another attempt of this task was here; it wrote the same bytes
            else:
                store.move(temporary, final)
            row = [[state["name"]], [state["records"]], [state["bytes"]], [state["sha1"].hexdigest()], [state["first"]], [state["last"]]]
            state["out"] = None
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(row, (pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()))], ["file", "records", "bytes", "sha1", "first_key", "last_key"])

        def put(shard_no: int, k: int, data: bytes):
            done = None
            if state["shard"] != shard_no:
                done = close()
                state.update(shard=shard_no, part=0)
            elif state["out"] is not None and state["bytes"] + len(data) > roll_bytes:
                done = close()
                state["part"] += 1
            if state["out"] is None:
                name = f"part-{shard_no:06d}-{state['part']:05d}.warc.gz"
                temporary = f"{name}.{uuid.uuid4().hex}.tmp"
                store.create_dir(root, recursive=True)
                state.update(name=name, temporary=temporary, out=store.open_output_stream(f"{root}/{temporary}", compression=None), records=0, bytes=0, sha1=hashlib.sha1(), first=k)
            state["out"].write(data)
            state["sha1"].update(data)
            state["records"] += 1
            state["bytes"] += len(data)
            state["last"] = k
            return done

        note, last, copy = None, None, 0
        for batch in batches:
            columns = [batch.column(c) for c in ("shard", "key", "url", "kind", "body", "hex", "ref", "ref_url")]
            for r in range(batch.num_rows):
                shard_no, k, u, kind, text, digest, ref, ref_url = (c[r].as_py() for c in columns)
                mine = (k, u, digest)
                if kind == 0:
                    note = (mine, (ref, ref_url))
                    continue
                copy = copy + 1 if mine == last else 0
                last, target = mine, None
                if note is not None and note[0] == mine and (copy or note[1] != (k, u)):
                    target = note[1]
                packed = zlib.compressobj(level, zlib.DEFLATED, 31)
                data = record(k, u, text.encode(), base32(digest), target, copy)
                if (done := put(shard_no, k, packed.compress(data) + packed.flush())) is not None:
                    yield done
        if (done := close()) is not None:
            yield done

    files = ordered.mapInArrow(run, "file string, records long, bytes long, sha1 string, first_key long, last_key long")
    files.write.mode("overwrite").json(f"{path}/_manifest")
    write_bytes(spark, f"{path}/_COMMITTED", json.dumps({"manifest": "_manifest", "shards": n}).encode())
    return spark.read.schema("file string, records long, bytes long, sha1 string, first_key long, last_key long").json(f"{path}/_manifest")


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, block) of each record of one archive, a gzip member at a time."""
    view, at, step = memoryview(data), 0, 1 << 14
    while at < len(view):
        unpack, parts = zlib.decompressobj(31), []
        while not unpack.eof:
            if at >= len(view):
                raise ValueError("an archive ends within a record")
            some = view[at : at + step]  # a step at a time, as what follows a member is copied
            parts.append(unpack.decompress(some))
            at += len(some) - len(unpack.unused_data)
        raw = b"".join(parts)
        head, _, rest = raw.partition(b"\r\n\r\n")
        lines = head.decode().split("\r\n")
        headers = dict(x.split(": ", 1) for x in lines[1:])
        block = rest[: int(headers["Content-Length"])]
        if lines[0] != "WARC/1.1" or len(rest) != len(block) + 4:
            raise ValueError("not a WARC record")
        yield headers, block


def read(spark: SparkSession, path: str) -> DataFrame:
    """(key, url, record_type, payload, payload_bytes, payload_digest, refers_to) of the records in the committed files, digests checked."""
    if not exists(spark, f"{path}/_COMMITTED"):
        raise FileNotFoundError(f"{path} holds no committed archive")
    # Only files that the manifest names.
    manifest = spark.read.schema("file string").json(f"{path}/_manifest").select("file")
    content = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.gz").load(path).select(F.element_at(F.split("path", "/"), -1).alias("file"), "content")
    named = content.join(F.broadcast(manifest) if _small(manifest) else manifest, "file", "left_semi").select("content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["key", "url", "record_type", "payload", "payload_bytes", "payload_digest", "refers_to"]
        kinds = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        for batch in batches:
            for r in range(batch.num_rows):
                rows, held = [], 0
                for h, block in parse(batch.column(0)[r].as_buffer()):
                    if h["WARC-Block-Digest"] != "sha1:" + base64.b32encode(hashlib.sha1(block).digest()).decode():
                        raise ValueError(f"block digest of record {h['WARC-Record-ID']}")
                    http, _, payload = block.partition(b"\r\n\r\n")
                    digest = h["WARC-Payload-Digest"].removeprefix("sha1:")
                    size = int(next(x[16:] for x in http.split(b"\r\n") if x.startswith(b"Content-Length: ")))
                    whole = h["WARC-Type"] == "response"
                    if whole and (len(payload) != size or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest):
                        raise ValueError(f"payload digest of record {h['WARC-Record-ID']}")
                    own, ref = h.get("X-Record-Key"), h.get("X-Refers-To-Key")
                    rows.append((int(own) if own else None, h["WARC-Target-URI"], h["WARC-Type"], payload.decode() if whole else None, size, digest, int(ref) if ref else None))
                    held += len(payload)
                    if held > 4 << 20:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)

    return named.mapInArrow(run, "key long, url string, record_type string, payload string, payload_bytes long, payload_digest string, refers_to long")


def _small(manifest: DataFrame, most: int = 10_000) -> bool:
    return len(manifest.limit(most + 1).collect()) <= most


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Writes the pages to a fresh archive in the shared folder and reads it back."""
    path = fresh_path(pages.sparkSession, "warc")
    write(pages, path, **options)
    return read(pages.sparkSession, path)
