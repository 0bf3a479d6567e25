"""Benchmark decontamination: BM25 over test items, searched with block-max WAND.

Test items are cut into parts and indexed; every training passage (a window of words,
half overlapping the next) is a query, and all parts whose score is above a threshold
are retrieved. Scores are BM25 divided by the part's score against itself, so the
threshold is a share of the part's weight, whatever its length. What is retrieved is
verified: the passage must hold the question's and the answer's word n-grams.
"""

from __future__ import annotations

import bisect
import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import written

#: ASCII signs become spaces; A-Z are lower-cased before.
SIGNS = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
#: Words of a passage, step to the next, most words of an item's part.
PASSAGE, STEP, PART = 128, 64, 64
#: BM25's constants; least share of a part's own score; least share of n-grams of question and of answer; words of an n-gram.
K1, B = 1.2, 0.75
LEAST_SCORE, LEAST_OVERLAP, GRAM = 0.7, 0.8, 5
#: Ranges of parts that have a bound of their own for each term; a block of a posting list is what lies in a range.
RANGES = 64
#: Items of one index: what the driver and a task hold has this bound; more items make more indexes, searched in turn, a reading of the texts for each.
ITEMS_AN_INDEX = 5_000


def words(text: str | bytes | None) -> list[bytes]:
    if text is None:
        return []
    text = text.encode() if isinstance(text, str) else text
    lower = text.lower() if text.isascii() else text.decode("utf-8", "replace").lower().encode()
    return lower.translate(SIGNS).split()


def grams(row: list[bytes], n: int = GRAM) -> set[bytes]:
    return {b" ".join(row[k : k + n]) for k in range(max(1, len(row) - n + 1))} if row else set()


def question_and_answer(text: str) -> tuple[str, str]:
    """An item's last sentence is its answer, if that leaves a question; else all is question."""
    body = text.rstrip()
    at = max(body.rfind(c, 0, max(0, len(body) - 1)) for c in ".?!\n") + 1
    return (body[:at], body[at:]) if 0 < at and words(body[at:]) and words(body[:at]) else (body, "")


@dataclass
class Index:
    """terms: word -> term id; bounds: a term's greatest normalised score; maxima: the same for each range of
    parts (terms x ranges); postings: term -> (part ids, scores); width: parts of a range; owner: part -> item
    number; items: (item_id, grams of question, grams of answer)."""

    terms: dict[bytes, int]
    bounds: np.ndarray
    maxima: np.ndarray
    postings: list[tuple[list[int], list[float]]]
    width: int
    owner: list[int]
    items: list[tuple]


def parts_of(text: str | None) -> list[list[bytes]]:
    """An item's words in parts of up to PART; none without words."""
    row = words(text)
    return [row[at : at + PART] for at in range(0, len(row), PART)]


@dataclass
class Statistics:
    """Of all items' parts: how many there are, their mean length, and how many hold a word."""

    parts: int
    mean: float
    df: dict[bytes, int]


def build_index(items: list[tuple], said: Statistics | None = None) -> Index:
    """items: (item_id, text). Items without words have no parts. Statistics are those of all items, of which these
    may be a slice; without them, the given items are all."""
    kept, parts, owner = [], [], []
    for item_id, text in items:
        mine = parts_of(text)
        if not mine:
            continue
        question, answer = question_and_answer(text)
        kept.append((item_id, frozenset(grams(words(question))), frozenset(grams(words(answer)))))
        parts += mine
        owner += [len(kept) - 1] * len(mine)
    counts = [Counter(p) for p in parts]
    if said is None:
        said = Statistics(len(parts), sum(map(len, parts)) / max(1, len(parts)), Counter(w for c in counts for w in c))
    n, mean, df = said.parts, said.mean, said.df
    terms = {w: k for k, w in enumerate(sorted({w for c in counts for w in c}))}
    width = max(1, -(-len(parts) // RANGES))
    lists: list[tuple[list[int], list[float]]] = [([], []) for _ in terms]
    maxima = np.zeros((len(terms) + 1, -(-len(parts) // width) if parts else 1), np.float32)
    for part, c in enumerate(counts):
        length = K1 * (1 - B + B * len(parts[part]) / mean)
        score = {w: math.log(1 + (n - df[w] + 0.5) / (df[w] + 0.5)) * tf * (K1 + 1) / (tf + length) for w, tf in c.items()}
        whole = sum(score.values())
        for w, s in score.items():
            lists[terms[w]][0].append(part)
            lists[terms[w]][1].append(s / whole)
            maxima[terms[w], part // width] = max(maxima[terms[w], part // width], s / whole)
    return Index(terms, maxima.max(1).astype(np.float64), maxima, lists, width, owner, kept)


SLACK = 1e-5  # for sums of 32-bit bounds


def block_max_wand(index: Index, query: list[int], ranges: list[int], least: float) -> list[tuple[int, float]]:
    """All parts in the given ranges whose score for the distinct terms of `query` is at least `least`, with the score.

    In a range, cursors stand in order of their current part; the pivot is the first at which the range's
    maxima of the terms add up to the threshold, so all parts before the pivot's are passed over.
    """
    found = []
    for block in ranges:
        stop = (block + 1) * index.width
        cursors = []
        for term in query:
            parts, scores = index.postings[term]
            at = bisect.bisect_left(parts, block * index.width)
            if at < len(parts) and parts[at] < stop:
                cursors.append([parts[at], at, term, float(index.maxima[term, block])])
        while cursors:
            cursors.sort()
            bound, pivot = 0.0, None
            for cursor in cursors:
                bound += cursor[3]
                if bound >= least - SLACK:
                    pivot = cursor[0]
                    break
            if pivot is None:
                break
            if cursors[0][0] == pivot:
                score = sum(index.postings[c[2]][1][c[1]] for c in cursors if c[0] == pivot)
                if score >= least - SLACK:
                    found.append((pivot, score))
                pivot += 1
            moved = []
            for cursor in cursors:
                parts = index.postings[cursor[2]][0]
                at = cursor[1]
                while at < len(parts) and parts[at] < pivot:
                    at += 1
                if at < len(parts) and parts[at] < stop:
                    moved.append([parts[at], at, *cursor[2:]])
            cursors = moved
    return found


def passages(index: Index, row: list[bytes], least: float) -> list[tuple[int, list[int], list[int]]]:
    """(first word, distinct known terms, ranges of parts) of the windows that can reach `least`, by the terms' bounds."""
    none = len(index.terms)
    ids = np.fromiter(map(index.terms.get, row, [none] * len(row)), np.int64, len(row))
    sums = np.concatenate([[0.0], np.cumsum(index.bounds[ids])])
    starts = np.arange(0, max(1, len(row) - PASSAGE + STEP), STEP)
    stops = np.minimum(starts + PASSAGE, len(row))
    out = []
    for k in np.flatnonzero(sums[stops] - sums[starts] >= least - SLACK).tolist():
        distinct = np.unique(ids[starts[k] : stops[k]])
        distinct = distinct[: np.searchsorted(distinct, none)]
        ranges = np.flatnonzero(index.maxima[distinct].sum(0) >= least - SLACK)
        if len(ranges):
            out.append((int(starts[k]), distinct.tolist(), ranges.tolist()))
    return out


def leaks(index: Index, text: bytes) -> list[tuple]:
    """(item_id, score, question overlap, answer overlap) of the items that a text holds, each once, best passage first."""
    row = words(text)
    if not row:
        return []
    best: dict[int, tuple] = {}
    for start, terms, ranges in passages(index, row, LEAST_SCORE):
        for part, score in block_max_wand(index, terms, ranges, LEAST_SCORE):
            number = index.owner[part]
            item_id, question, answer = index.items[number]
            # an item that starts or ends outside the passage is looked for around it
            reach = max(PASSAGE, 2 * (len(question) + len(answer) + GRAM))
            near = grams(row[max(0, start - reach) : start + PASSAGE + reach])
            near_short = set(row[max(0, start - reach) : start + PASSAGE + reach])
            share = lambda part: sum(g in near or b" " not in g and g in near_short or _inside(g, row, start, reach) for g in part) / len(part) if part else 1.0
            q, a = share(question), share(answer)
            if q >= LEAST_OVERLAP and a >= LEAST_OVERLAP and (number not in best or best[number][1] < score):
                best[number] = (item_id, score, q, a)
    return sorted(best.values(), key=lambda x: (-x[1], str(x[0])))


def _inside(gram: bytes, row: list[bytes], start: int, reach: int) -> bool:
    """A part shorter than an n-gram is looked for as a phrase."""
    n = gram.count(b" ") + 1
    if n >= GRAM:
        return False
    return b" " + gram + b" " in b" " + b" ".join(row[max(0, start - reach) : start + PASSAGE + reach]) + b" "


def word_counts(benchmark: DataFrame) -> DataFrame:
    """word, df (parts of all items that hold it), of one empty word for all parts, and total: their words."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            df, total = Counter(), 0
            for text in batch.column("text").to_pylist():
                for part in parts_of(text):
                    df.update({b"", *part})
                    total += len(part)
            yield pa.RecordBatch.from_arrays([pa.array(list(df), pa.binary()), pa.array(list(df.values()), pa.int64()), pa.array([total if not w else 0 for w in df], pa.int64())], ["word", "df", "total"])

    return benchmark.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "word binary, df long, total long").groupBy("word").agg(F.sum("df").alias("df"), F.sum("total").alias("total"))


def indexes(benchmark: DataFrame, most: int = ITEMS_AN_INDEX) -> Iterator[Index]:
    """An index for each `most` items (item_id, text), in order of item_id; one at a time is held here.

    All share the statistics of the whole of `benchmark`, so a score does not depend on `most`.
    """
    spark = benchmark.sparkSession
    counted = written(word_counts(benchmark), "words")
    whole = counted.where(F.col("word") == F.lit(b"")).first()
    if whole is None:
        return

    def built(held: list[tuple]) -> Index:
        mine = spark.createDataFrame([(bytearray(w),) for w in sorted({w for _, text in held for w in words(text)})], "word binary")
        df = {bytes(r["word"]): r["df"] for r in counted.join(F.broadcast(mine), "word").select("word", "df").toLocalIterator()}  # words of `most` items
        return build_index(held, Statistics(whole["df"], whole["total"] / whole["df"], df))

    held: list[tuple] = []
    for r in benchmark.select("item_id", F.col("text").cast("string").alias("text")).where("text is not null").orderBy("item_id", "text").toLocalIterator():
        held.append((r.item_id, r.text))
        if len(held) == most:
            yield built(held)
            held = []
    if held:
        yield built(held)


def contaminated(docs: DataFrame, benchmark: DataFrame, most: int = ITEMS_AN_INDEX) -> DataFrame:
    """One row for each row of `docs` (doc_id, text) and test item that it holds.

    Returns doc_id, uid (the row's number in this reading), item_id, score, question_overlap,
    answer_overlap. Every passage of every whole text is a query against all of `benchmark`
    (item_id, text; further columns are ignored in both). Null and empty texts hold nothing, and
    items without words are never found. Equal rows are searched each on its own; equal items are
    each found. No rows in either table: no rows.
    """
    spark = docs.sparkSession
    read = docs.select(F.monotonically_increasing_id().alias("uid"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"))
    schema = "doc_id long, uid long, item_id long, score double, question_overlap double, answer_overlap double"
    out = spark.createDataFrame([], schema)
    for index in indexes(benchmark, most):
        held = spark.sparkContext.broadcast(index)  # of at most ITEMS_AN_INDEX items

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            index = held.value
            for batch in batches:
                rows = [(d, u, *leak) for d, u, t in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "uid", "text"))) for leak in leaks(index, t or b"")]
                columns = list(zip(*rows)) if rows else [[]] * 6
                kinds = [pa.int64()] * 3 + [pa.float64()] * 3
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["doc_id", "uid", "item_id", "score", "question_overlap", "answer_overlap"])

        out = out.unionByName(read.mapInArrow(run, schema))
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, most: int = ITEMS_AN_INDEX) -> DataFrame:
    """The rows of `docs` that hold no test item, with all their columns; each text is searched where it lies.

    Null and empty texts hold nothing and stay, as do all rows where `benchmark` has no item with words.
    """
    spark, out = docs.sparkSession, docs
    for index in indexes(benchmark, most):
        held = spark.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                keep = [not leaks(held.value, (t or "").encode()) for t in batch.column("text").to_pylist()]
                yield batch.filter(pa.array(keep, pa.bool_()))

        out = out.mapInArrow(run, docs.schema)
    return out
