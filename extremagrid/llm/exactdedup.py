"""Exact deduplication with heavy hitters split off.

Misra-Gries counters over each partition's digests find every digest that may have
more than a given share of the rows; an exact count verifies them. The winners, at
most `1 / share` rows, are broadcast: their copies are settled where they are read. All
other digests meet in an ordinary shuffle. Only digests and ids move, never texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import numbered, written

#: Stands for a null doc_id, which any other beats.
NO_ID = -(1 << 63)


def misra_gries(digests: list[str], counters: dict[str, int], most: int) -> None:
    """Count into at most `most` counters; each digest's count falls short by n / (most + 1) at most."""
    for digest in digests:
        if digest in counters:
            counters[digest] += 1
        elif len(counters) < most:
            counters[digest] = 1
        else:
            for other in list(counters):
                counters[other] -= 1
                if not counters[other]:
                    del counters[other]


def frequent_digests(signed: DataFrame, most: int) -> DataFrame:
    """digest, counted: every digest with more than 1 / (most + 1) of the rows is among them, of at most 2 * (most + 1).

    With twice the counters in each partition, the summed counter of such a digest falls short of its count by
    less than half of that share, and all counters add up to no more than the rows.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counters: dict[str, int] = {}
        for batch in batches:
            misra_gries(batch.column("digest").to_pylist(), counters, 2 * most + 1)
        yield pa.RecordBatch.from_arrays([pa.array(list(counters), pa.string()), pa.array(list(counters.values()), pa.int64())], ["digest", "counted"])

    least = signed.count() / (2 * (most + 1))
    return signed.select("digest").mapInArrow(run, "digest string, counted long").groupBy("digest").agg(F.sum("counted").alias("counted")).where(F.col("counted") >= least)


def assign(docs: DataFrame, most: int = 512, uid: str | None = None) -> DataFrame:
    """One row for each row of `docs` (doc_id, text; further columns are ignored).

    Returns doc_id, uid, keep_id, group_size, kept, text_sha256. Texts are equal when
    identical; null counts as empty. Of equal texts the row with the largest doc_id stays
    (any id beats null); of rows that share that doc_id too, exactly one stays. uid is the
    column of that name, or the row's number in this reading of `docs`. No rows: no rows.
    """
    digest = F.sha2(F.coalesce(F.col("text").cast("string"), F.lit("")), 256)
    number = F.col(uid) if uid else F.monotonically_increasing_id()
    signed = written(docs.select(F.col("doc_id").cast("long").alias("doc_id"), number.alias("uid"), digest.alias("digest")), "digests")
    order = F.coalesce("doc_id", F.lit(NO_ID))
    settled = [F.count(F.lit(1)).alias("group_size"), F.max("doc_id").alias("keep_id"), F.max(order).alias("top")]
    said = ["doc_id", "uid", "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256")]

    share = signed.count() // (most + 1)
    # what a partition's counters hold is a lower bound, so a candidate's true count decides
    exact = signed.join(F.broadcast(frequent_digests(signed, most).select("digest")), "digest").groupBy("digest").agg(*settled)
    winners = written(exact.where(F.col("group_size") > F.lit(max(share, 1))), "winners")  # at most `most` rows
    # of the rows with the largest doc_id, nearly always one a group, the one with the least uid stays
    heavy = signed.join(F.broadcast(winners), "digest")
    stays = heavy.where(order == F.col("top")).groupBy("digest").agg(F.min("uid").alias("stays"))  # counted before it moves
    sure = heavy.join(F.broadcast(stays), "digest").withColumn("kept", F.col("uid") == F.col("stays")).select(*said)
    light = signed.join(F.broadcast(winners.select("digest")), "digest", "left_anti")
    both = light.join(light.groupBy("digest").agg(*settled, F.max(F.struct(order.alias("order"), (-F.col("uid")).alias("before"))).alias("first")), "digest")
    return sure.unionByName(both.withColumn("kept", F.col("uid") == -F.col("first.before")).select(*said))


def deduplicate(docs: DataFrame, most: int = 512) -> DataFrame:
    """The rows of `docs` that stay, with all their columns, whatever their names."""
    read, uid = numbered(docs)
    keep = assign(read, most, uid).where("kept").select(F.col("uid").alias(uid))
    return read.join(keep, uid, "left_semi").drop(uid)
