"""Packing token ids into fixed-length training sequences.

First-fit decreasing in randomised groups of documents. A tournament tree over the
free room of a group's sequences finds the first sequence that still takes a piece in
logarithmic time. Documents longer than a sequence are first cut at its length. What
first-fit leaves badly filled (about one sequence a group) is cut at powers of two,
which need no padding.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .tokens import encoded

PIECES = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("start", T.LongType()),
        T.StructField("length", T.LongType()),
        T.StructField("doc_tokens", T.LongType()),
        T.StructField("sequence_id", T.LongType()),
        T.StructField("offset", T.LongType()),
        T.StructField("ids", T.BinaryType()),
    ]
)
#: Sequence ids: the group's number above this many bits, then a number in the group.
IN_GROUP_BITS = 24


class RoomTree:
    """Tournament tree of the free room of sequences, all empty at first."""

    def __init__(self, count: int, capacity: int):
        self.width = 1 << max(0, (count - 1).bit_length())
        self.best = [capacity] * (2 * self.width)

    def place(self, size: int) -> int:
        """Take `size` from the leftmost sequence that has it; its number, or -1 if none has."""
        best = self.best
        if best[1] < size:
            return -1
        node = 1
        while node < self.width:
            node *= 2
            if best[node] < size:
                node += 1
        best[node] -= size
        slot = node - self.width
        while node > 1:
            node //= 2
            higher = max(best[2 * node], best[2 * node + 1])
            if best[node] == higher:
                break
            best[node] = higher
        return slot


def first_fit_decreasing(sizes: list[int], capacity: int) -> list[int]:
    """The sequence of each size: first fit, largest first, ties in the given order."""
    tree = RoomTree(len(sizes), capacity)
    slots = [0] * len(sizes)
    for at in sorted(range(len(sizes)), key=lambda k: -sizes[k]):
        slots[at] = tree.place(sizes[at])
    return slots


def plan_group(lengths: list[int], capacity: int, least_fill: float) -> list[tuple[int, int, int, int, int]]:
    """(document number, start, length, sequence, offset) of each piece of a group."""
    pieces = []
    for doc, n in enumerate(lengths):
        pieces += [(doc, at, min(capacity, n - at)) for at in range(0, n, capacity)]
    slots = first_fit_decreasing([p[2] for p in pieces], capacity)
    rows: dict[int, list] = {}
    for piece, slot in zip(pieces, slots):
        rows.setdefault(slot, []).append(piece)
    placed, used = [], 0
    for slot in sorted(rows):
        fill = sum(p[2] for p in rows[slot])
        # one sequence, or the powers of two that make up a fill that is too low
        parts = [fill] if fill >= least_fill * capacity else [1 << b for b in range(fill.bit_length() - 1, -1, -1) if fill >> b & 1]
        offset = 0
        for doc, start, length in rows[slot]:
            while length:
                step = min(length, parts[0] - offset)
                placed.append((doc, start, step, used, offset))
                start, length, offset = start + step, length - step, offset + step
                if offset == parts[0]:
                    parts, used, offset = parts[1:], used + 1, 0
        used += offset > 0
    return placed


def tokenized(docs: DataFrame, vocabulary: str, end_id: int) -> DataFrame:
    """doc_id, uid (unique in the input), ids: little-endian ids in the vocabulary's width."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, ids in encoded(batches, vocabulary, end_id):
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("uid"), pa.array([x.tobytes() for x in ids], pa.binary())], ["doc_id", "uid", "ids"])

    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("uid"), F.col("text").cast("string").cast("binary").alias("text"))
    return read.mapInArrow(run, "doc_id long, uid long, ids binary")


def pack(docs: DataFrame, vocabulary: str, end_id: int = 2, capacity: int = 4096, group_bytes: int = 3 << 20, least_fill: float = 0.99, seed: int = 7) -> DataFrame:
    """Pack the whole texts of `docs` (doc_id, text; further columns are ignored) into sequences.

    Returns PIECES: one row for each piece of a document, its ids as little-endian
    unsigned 32-bit in `ids`. Each id of a document lies in exactly one piece. Sequences
    hold up to `capacity` ids. A group is a random part of the rows with about
    `group_bytes` of text, and is packed by one task, whatever the input's size.

    A null or empty text is a document of the end id alone. Rows with the same or a null
    doc_id are packed each on its own. No rows: no pieces.
    """
    total = docs.agg(F.sum(F.octet_length(F.coalesce(F.col("text"), F.lit(""))) + F.lit(8))).first()[0] or 0
    groups = max(1, -(-int(total) // group_bytes))
    width = 2 if _narrow(vocabulary) else 4

    def run(table: pa.Table) -> pa.Table:
        group = table.column("grp")[0].as_py()
        table = table.sort_by("uid")
        ids = [np.frombuffer(x, f"<u{width}") for x in table.column("ids").to_pylist()]
        doc_ids = table.column("doc_id").to_pylist()
        rows = plan_group([len(x) for x in ids], capacity, least_fill)
        base = group << IN_GROUP_BITS
        columns = [
            [doc_ids[r[0]] for r in rows], [r[1] for r in rows], [r[2] for r in rows], [len(ids[r[0]]) for r in rows],
            [base + r[3] for r in rows], [r[4] for r in rows],
        ]
        payload = pa.array([ids[r[0]][r[1] : r[1] + r[2]].astype("<u4").tobytes() for r in rows], pa.binary())
        return pa.Table.from_arrays([pa.array(c, pa.int64()) for c in columns] + [payload], names=PIECES.fieldNames())

    dealt = tokenized(docs, vocabulary, end_id).withColumn("grp", F.pmod(F.xxhash64(F.lit(seed), F.col("uid")), F.lit(groups)).cast("long"))
    return dealt.groupBy("grp").applyInArrow(run, PIECES)


def padding(pieces: DataFrame, capacity: int = 4096) -> DataFrame:
    """One row: sequences, ids and padding, where only a length that is no power of two is padded."""
    fills = pieces.groupBy("sequence_id").agg(F.sum("length").alias("fill"))
    padded = F.when(F.col("fill").bitwiseAND(F.col("fill") - 1) == 0, F.lit(0)).otherwise(F.lit(capacity) - F.col("fill"))
    return fills.agg(F.count(F.lit(1)).alias("sequences"), F.sum("fill").alias("ids"), F.sum(padded).alias("padding"))


def _narrow(vocabulary: str) -> bool:
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary).get_vocab_size() <= 1 << 16
