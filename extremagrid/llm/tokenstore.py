"""Content-addressed store of token ids.

A rolling hash over a document's ids cuts it into chunks whose borders depend on
content alone, so equal passages give equal chunks. The store keeps

  chunks/   digest, n, ids     every distinct chunk once
  recipes/  part, seq, start, doc_id, n_tokens, chunks (digests in order), root
                               documents in ascending doc_id order; root: Merkle root of the digests
  manifest/ part, documents, tokens, root    Merkle root of a part's document roots, and a
                               row with part -1 for the whole store

as Parquet, so that any store that Spark reaches can hold it.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .tokens import encoded

#: Mean, least and greatest number of ids in a chunk.
MEAN, LEAST, MOST = 256, 64, 1024


#: Ids that the rolling hash covers.
SPAN = 32


def mixed(values: np.ndarray) -> np.ndarray:
    h = values.astype(np.uint32) * np.uint32(2654435761)
    h ^= h >> np.uint32(15)
    h *= np.uint32(2246822519)
    h ^= h >> np.uint32(13)
    return h


def rolling(h: np.ndarray) -> np.ndarray:
    """Gear hash over a window of SPAN mixed ids: shifted by one bit a step and added."""
    for step in (1, 2, 4, 8, 16):
        older = h.copy()
        h[step:] += older[:-step] << np.uint32(step)
    return h


def marks_of(rows: list[np.ndarray], mean: int = MEAN) -> list[np.ndarray]:
    """For each row of ids, the places after ids where the rolling hash allows a border.

    All rows are hashed at once, with SPAN zeros between them, so that none sees another's ids.
    """
    lengths = np.array([len(r) for r in rows], np.int64)
    starts = np.cumsum(lengths + SPAN) - lengths
    flat = np.zeros(int((lengths + SPAN).sum()), np.uint32)
    row_of = np.repeat(np.arange(len(rows)), lengths)
    inner = np.arange(len(row_of)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    at = starts[row_of] + inner
    if len(at):
        flat[at] = mixed(np.concatenate(rows))
    found = np.flatnonzero(rolling(flat)[at] >> np.uint32(32 - (mean.bit_length() - 1)) == 0)
    return np.split(inner[found] + 1, np.searchsorted(row_of[found], np.arange(1, len(rows))))


def cuts(n: int, marks: np.ndarray, least: int = LEAST, most: int = MOST) -> list[int]:
    """The ends of the chunks of a non-empty row of n ids with these marks."""
    if n <= least:
        return [n]
    ends, last = [], 0
    for mark in [*marks.tolist(), n]:
        while mark - last > most:
            last += most
            ends.append(last)
        if mark - last >= least and mark < n:
            ends.append(mark)
            last = mark
    return [*ends, n] if last < n else ends


def merkle(digests: list[bytes]) -> bytes:
    """Root of a binary hash tree; leaves and inner nodes are told apart by a first byte."""
    row = [hashlib.sha256(b"\0" + d).digest() for d in digests]
    while len(row) > 1:
        row = [hashlib.sha256(b"\1" + b"".join(row[k : k + 2])).digest() for k in range(0, len(row), 2)]
    return row[0] if row else hashlib.sha256(b"\0").digest()


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of polynomials over two elements, modulo crc32's, bits reversed."""
    product, b = np.zeros(np.broadcast(a, b).shape, np.uint32), b.astype(np.uint32)
    for bit in range(31, -1, -1):
        product ^= np.where(a >> np.uint32(bit) & np.uint32(1), b, np.uint32(0))
        b = b >> np.uint32(1) ^ (b & np.uint32(1)) * np.uint32(0xEDB88320)
    return product


def shifted(crc: np.ndarray, follow: np.ndarray) -> np.ndarray:
    """What each crc32 becomes when so many zero bytes follow."""
    power, left = np.full(1, 1 << 23, np.uint32), follow.copy()  # x^8
    out = crc.astype(np.uint32)
    while left.any():
        odd = np.flatnonzero(left & 1)
        out[odd] = _times(out[odd], power)
        power, left = _times(power, power), left >> 1
    return out


def crc32_joined(crc: np.ndarray, length: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """crc32 of byte strings that are joined in groups, from crc32 and length of each; `starts`: first of each group (none empty)."""
    ends = np.cumsum(length)
    last = ends[np.append(starts[1:], len(length)) - 1]
    follow = np.repeat(last, np.diff(np.append(starts, len(length)))) - ends
    return np.bitwise_xor.reduceat(shifted(crc, follow), starts)


def _cut_documents(vocabulary: str, end_id: int):
    schema = pa.schema([("kind", pa.string()), ("key", pa.binary()), ("doc_id", pa.int64()), ("n", pa.int64()), ("payload", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in encoded(batches, vocabulary, end_id):
            columns: list[list] = [[], [], [], [], []]
            met: set[bytes] = set()
            for doc_id, ids, marks in zip(part.column("doc_id").to_pylist(), rows, marks_of(rows)):
                last, digests, width = 0, [], ids.itemsize
                wide, own = memoryview(ids.astype("<u4").tobytes()), ids.tobytes()
                for end in cuts(len(ids), marks):
                    digest = hashlib.sha256(wide[4 * last : 4 * end]).digest()
                    digests.append(digest)
                    if digest not in met:
                        met.add(digest)
                        for column, value in zip(columns, ("chunks", digest, None, end - last, own[width * last : width * end])):
                            column.append(value)
                    last = end
                for column, value in zip(columns, ("recipes", merkle(digests), doc_id, len(ids), b"".join(digests))):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)

    return run


def write_store(docs: DataFrame, path: str, vocabulary: str, end_id: int = 2, parts: int | None = None) -> None:
    """Encode the whole texts of `docs` (doc_id, text; further columns are ignored) into a store at `path`.

    A null or empty text is a document of the end id alone. Rows with equal doc_ids, and
    equal rows, are documents of their own; those with a null doc_id come first. No rows:
    a store without chunks or recipes, whose manifest has the root of nothing.
    """
    spark = docs.sparkSession
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"))
    cut = read.mapInArrow(_cut_documents(vocabulary, end_id), "kind string, key binary, doc_id long, n long, payload binary")
    # one pass over the texts and one exchange for both tables: equal chunks and equal documents meet, and are counted before they move
    once = cut.groupBy("kind", "key", "doc_id").agg(F.first("n").alias("n"), F.first("payload").alias("payload"), F.count(F.lit(1)).alias("copies"))
    once.write.partitionBy("kind").parquet(f"{path}/cut")
    made = spark.read.schema("key binary, doc_id long, n long, payload binary, copies long, kind string").parquet(f"{path}/cut")

    recipes = made.where("kind = 'recipes'").select("doc_id", "n", "key", "payload", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"))
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = recipes.repartitionByRange(parts, "doc_id", "key", "copy").sortWithinPartitions("doc_id", "key", "copy")
    dealt.select(F.spark_partition_id().alias("part"), "doc_id", "n", "key", "payload", "copy").write.parquet(f"{path}/dealt")
    dealt = spark.read.schema("part int, doc_id long, n long, key binary, payload binary, copy int").parquet(f"{path}/dealt")

    totals = dealt.groupBy("part").agg(F.sum("n").alias("tokens"))  # a row for each part: as many as there are tasks
    before = F.coalesce(F.sum("tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = totals.select("part", before.alias("first"))
    order = Window.partitionBy("part").orderBy("doc_id", "key", "copy")
    rows = dealt.join(F.broadcast(offsets), "part").select(
        "part", F.row_number().over(order).alias("seq"),
        (F.col("first") + F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).alias("start"),
        "doc_id", F.col("n").alias("n_tokens"), F.col("payload").alias("chunks"), F.col("key").alias("root"),
    )
    rows.write.parquet(f"{path}/recipes")
    _write_manifest(spark, path)


RECIPES = "part int, seq int, start long, doc_id long, n_tokens long, chunks binary, root binary"


def chunks(spark: SparkSession, path: str) -> DataFrame:
    """digest, n, ids (in the vocabulary's width) of every distinct chunk."""
    made = spark.read.schema("key binary, doc_id long, n long, payload binary, copies long, kind string").parquet(f"{path}/cut")
    return made.where("kind = 'chunks'").select(F.col("key").alias("digest"), "n", F.col("payload").alias("ids"))


def recipes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(RECIPES).parquet(f"{path}/recipes")


def _part_roots(rows: DataFrame) -> DataFrame:
    """part, documents, tokens, root. Roots are joined piecewise, so that no task holds a part."""
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("seq")
        return pa.table({"part": table.column("part")[:1], "piece": table.column("piece")[:1], "documents": pa.array([table.num_rows], pa.int64()), "tokens": pa.array([sum(table.column("n_tokens").to_pylist())], pa.int64()), "root": pa.array([merkle(table.column("root").to_pylist())], pa.binary())})

    pieces = rows.select("part", (F.col("seq") / F.lit(65536)).cast("int").alias("piece"), "seq", "n_tokens", "root").groupBy("part", "piece").applyInArrow(run, "part int, piece int, documents long, tokens long, root binary")
    joined = F.sha2(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("piece", "root"))), lambda x: F.hex(x["root"])), ""), 256)
    return pieces.groupBy("part").agg(F.sum("documents").alias("documents"), F.sum("tokens").alias("tokens"), F.unhex(joined).alias("root"))


def _write_manifest(spark: SparkSession, path: str) -> None:
    roots = _part_roots(recipes(spark, path))
    roots.write.parquet(f"{path}/parts")
    parts = spark.read.schema("part int, documents long, tokens long, root binary").parquet(f"{path}/parts").orderBy("part").collect()  # one row a part
    whole = (-1, sum(p.documents for p in parts), sum(p.tokens for p in parts), bytearray(merkle([bytes(p.root) for p in parts])))
    rows = [(p.part, p.documents, p.tokens, bytearray(p.root)) for p in parts] + [whole]
    spark.createDataFrame(rows, "part int, documents long, tokens long, root binary").coalesce(1).write.parquet(f"{path}/manifest")


def manifest(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("part int, documents long, tokens long, root binary").parquet(f"{path}/manifest")


def verify_store(spark: SparkSession, path: str) -> DataFrame:
    """Read the files back and check them; one row a document, in the recipes' order of start.

    Every chunk file's ids are hashed anew against their digest. A document's checksum is
    put together from its chunks' checksums by its recipe, so no ids move between tasks.
    A chunk that is missing or altered, a recipe whose root differs, or a part that differs
    from the manifest raises an error.

    Returns doc_id, start, n_tokens, ids_crc32 (of all ids as little-endian unsigned 32-bit), root.
    """
    wrong = _part_roots(recipes(spark, path)).alias("found").join(manifest(spark, path).where("part >= 0").alias("said"), "part", "full").where("not (found.root <=> said.root and found.tokens <=> said.tokens and found.documents <=> said.documents)")
    if wrong.limit(1).count():
        raise ValueError("a part of the store differs from its manifest")
    width = F.octet_length("ids") / F.col("n")

    def checked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums = []
            for digest, n, width, ids in zip(*(batch.column(c).to_pylist() for c in ("digest", "n", "width", "ids"))):
                data = np.frombuffer(ids, f"<u{width}").astype("<u4").tobytes()
                if hashlib.sha256(data).digest() != digest or len(data) != 4 * n:
                    raise ValueError(f"chunk {digest.hex()} is damaged")
                sums.append(zlib.crc32(data))
            yield pa.RecordBatch.from_arrays([batch.column("digest"), pa.array(sums, pa.int64()), batch.column("n")], ["digest", "crc", "n"])

    sums = chunks(spark, path).select("digest", "n", width.cast("int").alias("width"), "ids").mapInArrow(checked, "digest binary, crc long, n long")
    rows = recipes(spark, path)
    links = rows.select("part", "seq", F.posexplode(F.transform(F.sequence(F.lit(0), (F.octet_length("chunks") / 32).cast("int") - 1), lambda k: F.substring(F.col("chunks"), k * 32 + 1, 32))).alias("at", "digest"))
    found = links.join(sums, "digest", "left").groupBy("part", "seq").agg(F.array_sort(F.collect_list(F.struct("at", F.coalesce("crc", F.lit(-1)).alias("crc"), F.coalesce("n", F.lit(0)).alias("n"), "digest"))).alias("pieces"))

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            lists = batch.column("pieces")
            ends, flat = np.cumsum(lists.value_lengths().to_numpy()), lists.flatten()
            starts = np.append(0, ends[:-1])
            crc, n = (flat.field(c).to_numpy() for c in ("crc", "n"))
            digests = flat.field("digest").to_pylist()
            short = (np.add.reduceat(n, starts) != batch.column("n_tokens").to_numpy()) | (np.minimum.reduceat(crc, starts) < 0)
            for a, b, root, bad in zip(starts.tolist(), ends.tolist(), batch.column("root").to_pylist(), short.tolist()):
                if bad or merkle(digests[a:b]) != root:
                    raise ValueError(f"a document with root {root.hex()} can't be put together")
            sums = crc32_joined(crc, 4 * n, starts).astype(np.int64)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "start", "n_tokens")), pa.array(sums), batch.column("root")], ["doc_id", "start", "n_tokens", "ids_crc32", "root"])

    whole = rows.drop("chunks").join(found, ["part", "seq"]).select("doc_id", "start", "n_tokens", "root", "pieces")
    return whole.mapInArrow(joined, "doc_id long, start long, n_tokens long, ids_crc32 long, root binary")


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids: documents put together from their chunks (array of int)."""
    rows = recipes(spark, path)
    links = rows.select("part", "seq", F.posexplode(F.transform(F.sequence(F.lit(0), (F.octet_length("chunks") / 32).cast("int") - 1), lambda k: F.substring(F.col("chunks"), k * 32 + 1, 32))).alias("at", "digest"))
    pieces = links.join(chunks(spark, path), "digest").groupBy("part", "seq").agg(F.array_sort(F.collect_list(F.struct("at", "n", "ids"))).alias("pieces"))

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [np.concatenate([np.frombuffer(p["ids"], f"<u{len(p['ids']) // p['n']}") for p in row]).astype(np.int32) for row in batch.column("pieces").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "start", "n_tokens")), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "start", "n_tokens", "ids"])

    whole = rows.join(pieces, ["part", "seq"]).select("doc_id", "start", "n_tokens", "pieces")
    return whole.mapInArrow(joined, "doc_id long, start long, n_tokens long, ids array<int>")
