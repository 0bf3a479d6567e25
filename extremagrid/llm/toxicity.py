"""Toxicity by cumulative-link ordinal regression over sparse text features.

Grades 0 < 1 < ...: P(grade >= k) is the logistic of a document's score minus the k-th
threshold; all thresholds share one set of weights. There are as many thresholds as the
labels have grades above 0: labels of 0 and 1 identify one. Features are the distinct
words of a text and the beginnings of longer ones, kept where labels tell them apart more
clearly than chance would among so many features.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workspace import written

#: ASCII signs become spaces and A-Z lower case; other bytes stay.
FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
#: Bound of the labelled sample that the model is fitted on; greatest grade that labels can have.
MOST_ROWS, MOST_GRADE = 8_000, 9
#: Texts that must have a feature, and the chance that any feature at all is kept that tells nothing.
LEAST_TEXTS, LEVEL = 3, 0.05
#: Bytes of a word's beginning.
BEGINNING = 5
#: Parts of the sample; each is judged by a model of the others, and the limit is set on these judgements.
FOLDS = 4
#: Inverse variance of a weight before the labels are seen.
RIDGE = 1.0


def words_of(text: bytes) -> set[bytes]:
    return set(text.translate(FOLD).split())


def features_of(text: bytes) -> set[bytes]:
    """Distinct words, and beginnings of longer ones (marked by a star)."""
    words = words_of(text)
    return words | {w[:BEGINNING] + b"*" for w in words if len(w) > BEGINNING}


def labelled(docs: DataFrame, labels: DataFrame, most: int = MOST_ROWS) -> DataFrame:
    """text, grade of the fitting sample: documents of the `most` labelled ids with the least hash.

    grade is the greatest of an id's labels `toxic`, from 0 to MOST_GRADE; null ids and labels are left out.
    """
    grade = F.least(F.greatest(F.col("toxic").cast("int"), F.lit(0)), F.lit(MOST_GRADE))
    told = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(grade).alias("grade"))
    sample = told.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text")).join(F.broadcast(sample), "doc_id").select("text", "grade")


class Model:
    """weights: feature -> weight; thresholds: rising; score = sum of weights of distinct features.

    limit: expected grade from which a document is toxic.
    """

    def __init__(self, weights: dict[bytes, float], thresholds: list[float], limit: float = math.inf):
        self.weights, self.thresholds, self.limit = weights, thresholds, limit

    def severity(self, text: bytes) -> float:
        """Expected grade."""
        get, found = self.weights.get, words_of(text)
        begins = {w[:BEGINNING] for w in found if len(w) > BEGINNING}
        return self.expected(sum(filter(None, map(get, found))) + sum(filter(None, [get(b + b"*") for b in begins])))

    def expected(self, score: float) -> float:
        return sum(1 / (1 + math.exp(min(60.0, max(-60.0, t - score)))) for t in self.thresholds)

    def grade(self, severity: float) -> int:
        return min(len(self.thresholds), int(severity + 0.5))


def evidence(have: float, all_: float, share: float) -> float:
    """Minus the log of a bound (Chernoff's) on the chance that `have` of `all_` texts with a feature are
    above a grade, or further off, where a share of all texts is."""
    lack = all_ - have
    return (have * math.log(have / (all_ * share)) if have else 0.0) + (lack * math.log(lack / (all_ * (1 - share))) if lack else 0.0)


def _evidence(have: Column, all_: Column, share: float) -> Column:
    """evidence() as an expression."""
    lack = all_ - have
    return F.when(have > 0, have * F.log(have / (all_ * share))).otherwise(0.0) + F.when(lack > 0, lack * F.log(lack / (all_ * (1 - share)))).otherwise(0.0)


def subsets() -> list[list[int]]:
    """All parts, then all but each one."""
    return [list(range(FOLDS)), *([f for f in range(FOLDS) if f != k] for k in range(FOLDS))]


def objective(params: np.ndarray, rows: list[list[int]], y: np.ndarray, features: int, ridge: float = RIDGE) -> tuple[float, np.ndarray]:
    """Minus the log-likelihood with the ridge, and its gradient.

    rows: numbers of each text's features; y: grades; params: weights, first threshold, logs of the steps to the next ones.
    """
    return _objective(params, np.repeat(np.arange(len(rows)), [len(r) for r in rows]), np.array([k for r in rows for k in r], np.int64), y, features, ridge)


def _objective(params: np.ndarray, row_of: np.ndarray, col_of: np.ndarray, y: np.ndarray, n: int, ridge: float) -> tuple[float, np.ndarray]:
    w, steps, at = params[:n], np.exp(params[n + 1 :]), np.arange(len(y))
    t = params[n] + np.concatenate([[0], np.cumsum(steps)])
    score = np.bincount(row_of, w[col_of], len(y))
    above = np.concatenate([np.ones((len(y), 1)), 1 / (1 + np.exp(-np.clip(score[:, None] - t, -40, 40))), np.zeros((len(y), 1))], axis=1)
    likely = np.maximum(above[at, y] - above[at, y + 1], 1e-15)
    slope = above * (1 - above)
    by_score = -(slope[at, y] - slope[at, y + 1]) / likely
    by_t = np.zeros(above.shape)
    by_t[at, y] += slope[at, y] / likely
    by_t[at, y + 1] -= slope[at, y + 1] / likely
    by_t = by_t[:, 1:-1].sum(0)
    later = [by_t[k + 1 :].sum() * s for k, s in enumerate(steps)]
    return float(-np.log(likely).sum() + ridge / 2 * w @ w), np.concatenate([np.bincount(col_of, by_score[row_of], n) + ridge * w, [by_t.sum()], later])


def minimised(function, x: np.ndarray, rounds: int = 200, memory: int = 10, close: float = 1e-4) -> np.ndarray:
    """Limited-memory quasi-Newton descent with step halving, until no slope is above `close`."""
    moves: list[tuple[np.ndarray, np.ndarray]] = []
    value, slope = function(x)
    for _ in range(rounds):
        if np.abs(slope).max() < close:
            break
        way, shares = slope.copy(), []
        for s, g in reversed(moves):
            shares.append(s @ way / (g @ s))
            way = way - shares[-1] * g
        way = way * (moves[-1][0] @ moves[-1][1] / (moves[-1][1] @ moves[-1][1])) if moves else way / max(1.0, np.abs(slope).sum())
        for (s, g), share in zip(moves, reversed(shares)):
            way = way + s * (share - g @ way / (g @ s))
        step = 1.0
        while True:
            there, below = x - step * way, None
            below = function(there)
            if below[0] <= value - 1e-4 * step * (slope @ way) or step < 1e-10:
                break
            step /= 2
        s, g = there - x, below[1] - slope
        if s @ g > 1e-12:
            moves = [*moves, (s, g)][-memory:]
        x, (value, slope) = there, below
    return x


def fit(rows: list[tuple[Iterable[bytes], int]], kept: list[bytes], grades: int, ridge: float = RIDGE) -> Model:
    """Maximum likelihood with a ridge. rows: (features, grade below `grades`); features beyond `kept` do not count."""
    index = {f: k for k, f in enumerate(kept)}
    cols = [[index[f] for f in found if f in index] for found, _ in rows]
    row_of, col_of = np.repeat(np.arange(len(rows)), [len(c) for c in cols]), np.array([k for c in cols for k in c], np.int64)
    y, n = np.array([g for _, g in rows], np.int64), len(kept)
    shares = [(np.sum(y >= k) + 0.5) / (len(y) + 1) for k in range(1, grades)]
    first = [math.log(1 / s - 1) for s in shares]
    start = np.concatenate([np.zeros(n), first[:1], [math.log(max(0.1, b - a)) for a, b in zip(first, first[1:])]])
    params = minimised(lambda p: _objective(p, row_of, col_of, y, n, ridge), start)
    t = params[n] + np.concatenate([[0], np.cumsum(np.exp(params[n + 1 :]))])
    return Model({f: float(x) for f, x in zip(kept, params[:n])}, t.tolist())


def best_limit(judged: list[tuple[float, float, bool]]) -> float:
    """The expected grade that best tells toxic texts from others (greatest F1), between two neighbouring values.

    judged: (expected grade, that of a text without features by the same model, toxic). The limit lies above
    the latter, so that a text of which the model knows nothing is never toxic; infinite where nothing is above.
    """
    most = sum(toxic for *_, toxic in judged)
    rows = sorted(((s, toxic) for s, plain, toxic in judged if s > plain), reverse=True)
    floor = max((plain for _, plain, _ in judged), default=0.0)
    best, limit, hits = 0.0, math.inf, 0
    for k, (severity, toxic) in enumerate(rows):
        hits += toxic
        after = rows[k + 1][0] if k + 1 < len(rows) else min(floor, severity)
        if after < severity and 2 * hits / (k + 1 + most) > best:
            best, limit = 2 * hits / (k + 1 + most), math.sqrt(max(severity, 1e-12) * max(after, 1e-12))
    return limit


def trained(rows: list[tuple[Iterable[bytes], int, int]], kept: list[list[bytes]], grades: int) -> Model:
    """rows: (features, grade, part); kept: features for each of subsets(). The limit comes from cross-fitting."""
    model = fit([(f, g) for f, g, _ in rows], kept[0], grades)
    judged = []
    for part in range(FOLDS):
        others = [(f, g) for f, g, p in rows if p != part]
        if len({g > 0 for _, g in others}) == 2:
            judge = fit(others, kept[1 + part], grades)
            plain, get = judge.expected(0.0), judge.weights.get
            judged += [(judge.expected(sum(filter(None, map(get, f)))), plain, g > 0) for f, g, p in rows if p == part]
    limit = best_limit(judged)
    return Model(model.weights, model.thresholds, max(limit, math.nextafter(model.expected(0.0), math.inf)))


def train(docs: DataFrame, labels: DataFrame, most: int = MOST_ROWS) -> Model:
    """Fit on a bounded sample; only kept features, and their numbers in at most `most` texts, reach the driver.

    Texts with equal features count once, with the greatest of their grades. Labels of one kind only,
    or none, give a model that calls nothing toxic.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [b" ".join(sorted(features_of(t.as_py() or b""))) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.binary()), batch.column("grade")], ["features", "grade"])

    once = labelled(docs, labels, most).mapInArrow(run, "features binary, grade int").groupBy("features").agg(F.max("grade").alias("grade"))
    sample = written(once.withColumn("part", F.pmod(F.xxhash64("features"), F.lit(FOLDS)).cast("int")), "features")
    sizes = {(r["part"], r["grade"]): r["n"] for r in sample.groupBy("part", "grade").agg(F.count(F.lit(1)).alias("n")).collect()}  # parts x grades at most
    grades = max((g for _, g in sizes), default=0) + 1
    if grades == 1 or not any(g == 0 for _, g in sizes):
        return Model({}, [60.0])

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: Counter = Counter()
            for found, grade, part in zip(*(batch.column(c).to_pylist() for c in ("features", "grade", "part"))):
                counts.update((f, part * grades + grade) for f in found.split())
            yield pa.RecordBatch.from_arrays([pa.array([f for f, _ in counts], pa.binary()), pa.array([c for _, c in counts], pa.int32()), pa.array(list(counts.values()), pa.int64())], ["feature", "cell", "n"])

    cells = sample.mapInArrow(counted, "feature binary, cell int, n long").groupBy("feature")
    sums = cells.agg(*(F.sum(F.when(F.col("cell") == c, F.col("n")).otherwise(0)).alias(f"c{c}") for c in range(FOLDS * grades)))
    seen = written(sums.where(sum((F.col(f"c{c}") for c in range(FOLDS * grades)), F.lit(0)) >= LEAST_TEXTS), "counts")
    needed = math.log(max(1, seen.count()) / LEVEL)
    clear = []
    for parts in subsets():
        total = sum(sizes.get((p, g), 0) for p in parts for g in range(grades))
        tests = []
        for k in range(1, grades):
            share = sum(sizes.get((p, g), 0) for p in parts for g in range(k, grades)) / max(1, total)
            if 0 < share < 1:
                have, all_ = (sum((F.col(f"c{p * grades + g}") for p in parts for g in range(least, grades)), F.lit(0)) for least in (k, 0))
                tests.append((all_ > 0) & (_evidence(have, all_, share) >= needed))
        clear.append(F.coalesce(F.greatest(*tests, F.lit(False)) if tests else F.lit(False), F.lit(False)))
    told = sorted(seen.select("feature", F.array(*clear).alias("kept")).where(F.exists("kept", lambda k: k)).collect(), key=lambda r: bytes(r["feature"]))  # what a bounded sample tells apart
    kept = [[bytes(r["feature"]) for r in told if r["kept"][k]] for k in range(1 + FOLDS)]
    every = [bytes(r["feature"]) for r in told]
    index = {f: k for k, f in enumerate(every)}

    def reduced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = [[index[f] for f in found.split() if f in index] for found in batch.column("features").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(held, pa.list_(pa.int32())), batch.column("grade"), batch.column("part")], ["held", "grade", "part"])

    rows = sample.mapInArrow(reduced, "held array<int>, grade int, part int").collect()  # at most `most` rows
    rows = sorted((r["part"], r["grade"], r["held"]) for r in rows)
    return trained([([every[k] for k in held], grade, part) for part, grade, held in rows], kept, grades)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, uid (the row's number in this reading), severity, grade, toxic for each row of `docs`.

    Null and empty texts have no features. Equal rows are scored each on its own. No rows: no rows.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            severity = [model.severity(t.as_py() or b"") for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("uid"), pa.array(severity, pa.float64()), pa.array([model.grade(s) for s in severity], pa.int32())], ["doc_id", "uid", "severity", "grade"])

    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("uid"), F.col("text").cast("string").cast("binary").alias("text"))
    scored = read.mapInArrow(run, "doc_id long, uid long, severity double, grade int")
    return scored.withColumn("toxic", F.col("severity") >= F.lit(model.limit))


def without_toxic(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of `docs` that are not toxic, with all their columns; each text is scored where it lies.

    Null and empty texts have no features and stay.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [model.severity((t.as_py() or "").encode()) < model.limit for t in batch.column("text")]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
