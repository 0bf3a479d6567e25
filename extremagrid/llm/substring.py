"""Substring deduplication by content-defined chunks.

A gear rolling hash over a text's bytes sets chunk borders by content alone, so an
insertion shifts no borders beyond its neighbourhood. Chunks with a digest met before
are copies; neighbouring copies make a run, and a run that is long enough is a repeated
passage. Of equal chunks, the one with the least (document, place) stays.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .workspace import numbered, private, written

#: Bytes of a chunk: bits of the hash that must be zero (mean 2^bits beyond the least), least, most.
BITS, LEAST, MOST = 5, 8, 128
#: A run's bytes from which it is a repeated passage.
LEAST_RUN = 96

#: A fixed 32-bit number for each byte, from an integer mix.
GEAR = np.array([((k + 1) * 2654435761 ^ ((k + 1) * 2246822519 >> 7)) * 3266489917 % (1 << 32) for k in range(256)], np.uint32)


def borders(data: bytes, bits: int = BITS, least: int = LEAST, most: int = MOST) -> list[int]:
    """Ends of the chunks of `data` (UTF-8; no character is cut); the hash covers the last 16 bytes."""
    n = len(data)
    if not n:
        return []
    h = GEAR[np.frombuffer(data, np.uint8)]
    for step in (1, 2, 4, 8):
        older = h.copy()
        h[step:] += older[:-step] << np.uint32(step)
    marks = (np.flatnonzero(h >> np.uint32(16 - bits) & np.uint32((1 << bits) - 1) == 0) + 1).tolist()  # bits that 16 bytes reach
    ends, last, at = [], 0, 0
    while n - last > least:
        at = bisect.bisect_left(marks, last + least, at)
        end = marks[at] if at < len(marks) else n
        end = min(end, last + most, n)
        while end < n and data[end] & 0xC0 == 0x80:  # never inside a UTF-8 character
            end += 1
        ends.append(end)
        last = end
    if last < n:
        ends.append(n)
    return ends


def chunked(docs: DataFrame, bits: int, least: int, most: int, uid: str | None = None) -> DataFrame:
    """uid, doc_id, at, start (byte), size, digest and mark (64 and 32 bits of one hash) of every chunk.

    With 96 bits, even 10^12 different chunks hardly ever share a digest.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest

        for batch in batches:
            for low in range(0, batch.num_rows, 1024):
                part = batch.slice(low, 1024)
                texts = [t or b"" for t in part.column("text").to_pylist()]
                ends = [borders(t, bits, least, most) for t in texts]
                counts = np.array([len(e) for e in ends])
                stop = np.array([x for e in ends for x in e], np.int32)
                first = np.concatenate([[0], np.cumsum(counts)])[:-1] if len(counts) else counts
                start = np.concatenate([[0], stop[:-1]]).astype(np.int32) if len(stop) else stop
                start[first[counts > 0]] = 0
                digests = []
                for text, e in zip(texts, ends):
                    view = memoryview(text)
                    digests += [xxh3_128_digest(view[a:b]) for a, b in zip([0, *e[:-1]], e)]
                words = np.frombuffer(b"".join(digests), "<i4").reshape(-1, 4)
                digest, mark = np.ascontiguousarray(words[:, :2]).view("<i8").ravel(), np.ascontiguousarray(words[:, 2])
                at = (np.arange(len(stop)) - np.repeat(first, counts)).astype(np.int32)
                rows = pa.array(np.repeat(np.arange(part.num_rows), counts))
                yield pa.RecordBatch.from_arrays(
                    [part.column("uid").take(rows), part.column("doc_id").take(rows), pa.array(at), pa.array(start), pa.array((stop - start).astype(np.int32)), pa.array(digest), pa.array(mark)],
                    ["uid", "doc_id", "at", "start", "size", "digest", "mark"],
                )

    read = docs.select((F.col(uid) if uid else F.monotonically_increasing_id()).alias("uid"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"))
    return read.mapInArrow(run, "uid long, doc_id long, at int, start int, size int, digest long, mark int")


def repeated(docs: DataFrame, least_run: int = LEAST_RUN, bits: int = BITS, least: int = LEAST, most: int = MOST, uid: str | None = None) -> DataFrame:
    """One row for each repeated passage of `docs` (doc_id, text; further columns are ignored).

    Returns doc_id, uid (that column, or the row's number in this reading), start, stop (bytes of the UTF-8 text,
    whole chunks), chunks, keeper_id (doc_id where the first of its chunks stays), keeper_ids (all
    of them, sorted). The first place of a chunk, by row and offset, is no copy. Rows with equal
    doc_ids are rows of their own. Null and empty texts have no chunks. No rows: no rows.
    """
    chunks = written(chunked(docs, bits, least, most, uid), "chunks")
    same = ["digest", "mark"]
    # a digest's rows are counted before they move; only digests with copies go on
    groups = chunks.groupBy(*same).agg(F.count(F.lit(1)).alias("n"), F.min("uid").alias("first"))
    # both sides of the joins come straight from an exchange, so that adaptive execution can split a chunk that a third of all texts hold
    copied = written(groups.where("n > 1").select(*same, "first"), "copied")
    met = chunks.join(copied, same)
    places = written(met.select("uid", "doc_id", "at", "start", "size", *same, "first"), "copies")
    inner = written(places.where("uid = first").groupBy(*same).agg(F.min("at").alias("first_at"), F.min("doc_id").alias("keeper")), "keepers")
    copies = places.join(inner, same).where("uid <> first or at <> first_at")
    by_row = Window.partitionBy("uid").orderBy("at")
    runs = copies.withColumn("run", F.col("at") - F.row_number().over(by_row)).groupBy("uid", "run").agg(
        F.min("doc_id").alias("doc_id"), F.min("start").alias("start"), F.max(F.col("start") + F.col("size")).alias("stop"), F.count(F.lit(1)).cast("int").alias("chunks"),
        F.min_by("keeper", "at").alias("keeper_id"), F.array_sort(F.collect_set("keeper")).alias("keeper_ids"),
    )
    return runs.where(F.col("stop") - F.col("start") >= least_run).select("doc_id", "uid", "start", "stop", "chunks", "keeper_id", "keeper_ids")


def cut_out(docs: DataFrame, least_run: int = LEAST_RUN, **sizes) -> DataFrame:
    """`docs` with repeated passages cut from `text`; rows and other columns stay as they are, whatever their names."""
    read, uid = numbered(docs)
    cut = private(read, "cut")
    found = repeated(read, least_run, uid=uid, **sizes).groupBy(F.col("uid").alias(uid)).agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias(cut))
    data = F.col("text").cast("string").cast("binary")
    state = F.struct(F.lit(0).alias("at"), F.unhex(F.lit("")).alias("kept"))
    joined = F.aggregate(cut, state, lambda s, c: F.struct(c["stop"].alias("at"), F.concat(s["kept"], F.substring(data, s["at"] + 1, c["start"] - s["at"])).alias("kept")), lambda s: F.concat(s["kept"], F.substring(data, s["at"] + 1, F.octet_length(data))))
    text = F.when(F.col(cut).isNull(), F.col("text")).otherwise(F.decode(joined, "UTF-8"))
    return read.join(found, uid, "left").withColumn("text", text).select(*(F.col(f"`{c}`") for c in docs.columns))
