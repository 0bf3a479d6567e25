"""corpus_pipeline.run() against a plain version of every stage."""

import numpy as np
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from extremagrid.llm import decontaminate as dc
from extremagrid.llm import simhash, toxicity
from extremagrid.llm.tokens import default_vocabulary

SF = "/root/testdata/sf0.001"


def plain_leak(text, items):
    """Whether a passage's plain BM25 score reaches the threshold for a part of an item whose n-grams stand near."""
    parts = [(k, p) for k, t in enumerate(items) for p in dc.parts_of(t)]
    n, mean = len(parts), sum(len(p) for _, p in parts) / len(parts)
    df = {}
    for _, p in parts:
        for w in set(p):
            df[w] = df.get(w, 0) + 1
    row = dc.words(text)
    starts = range(0, max(1, len(row) - dc.PASSAGE + dc.STEP), dc.STEP) if row else []
    for start in starts:
        passage = set(row[start : start + dc.PASSAGE])
        for k, part in parts:
            length = dc.K1 * (1 - dc.B + dc.B * len(part) / mean)
            score = {w: np.log(1 + (n - df[w] + 0.5) / (df[w] + 0.5)) * part.count(w) * (dc.K1 + 1) / (part.count(w) + length) for w in set(part)}
            if sum(s for w, s in score.items() if w in passage) < dc.LEAST_SCORE * sum(score.values()):
                continue
            question, answer = (dc.grams(dc.words(x)) for x in dc.question_and_answer(items[k]))
            reach = max(dc.PASSAGE, 2 * (len(question) + len(answer) + dc.GRAM))
            near = b" " + b" ".join(row[max(0, start - reach) : start + dc.PASSAGE + reach]) + b" "
            share = lambda grams: sum(b" " + g + b" " in near for g in grams) / len(grams) if grams else 1.0
            if min(share(question), share(answer)) >= dc.LEAST_OVERLAP:
                return True
    return False


@pytest.fixture(scope="module")
def given(spark):
    return spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet"), spark.read.parquet(f"{SF}/benchmark.parquet")


def test_run_matches_a_plain_version(spark, given):
    docs, labels, benchmark = given
    model = toxicity.train(docs, labels)
    rows = [(r.doc_id, r.text or "") for r in docs.collect()]
    left = [(d, t) for d, t in rows if model.severity(t.encode()) < model.limit]
    best = {}
    for d, t in left:
        best[t] = max(d, best.get(t, d))
    left = sorted((d, t) for t, d in best.items())
    prints = {d: simhash.wide_fingerprint(t.encode()) for d, t in left}
    ids = [d for d, _ in left]
    group = {d: d for d in ids}
    for k, a in enumerate(ids):  # groups by all pairs
        for b in ids[:k]:
            if (int.from_bytes(prints[a]) ^ int.from_bytes(prints[b])).bit_count() <= simhash.WIDE_DISTANCE and group[a] != group[b]:
                low, high = sorted((group[a], group[b]))
                group = {d: low if g == high else g for d, g in group.items()}
    left = [(d, t) for d, t in left if group[d] == d]
    items = [r.text for r in benchmark.collect()]
    left = [(d, t) for d, t in left if not plain_leak(t, items)]
    assert 0 < len(left) < len(rows)
    coder = Tokenizer.from_file(default_vocabulary())
    want = {d: coder.encode(t, add_special_tokens=False).ids + [2] for d, t in left}
    got = {}
    for p in corpus_pipeline.run(spark, SF).collect():
        assert 0 <= p.offset and p.offset + p.length <= 4096
        got.setdefault(p.doc_id, []).append((p.start, np.frombuffer(p.ids, "<u4").tolist()))
    assert {d: [x for _, ids in sorted(parts) for x in ids] for d, parts in got.items()} == want


def test_stages_on_hard_tables(spark, given):
    """Empty, null-only and shuffled tables with extra columns; all but the last stage keep the columns."""
    docs = given[0]
    hard = spark.createDataFrame([(None, None, None, None, None, 1, 2), (1, None, "en", "s", 0, 1, 2), (1, None, "en", "s", 0, 1, 2), (2, "", "en", None, 0, 1, 2)], "doc_id long, text string, lang string, source string, n_chars long, uid long, node long")
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        for table in (docs.limit(0), hard.repartition(3)):
            out = stage(spark, table, SF)
            rows = out.collect()
            if k < 4:
                assert out.columns == table.columns and len(rows) <= table.count()
            else:
                assert len(rows) == table.count() and all(r.length == 1 for r in rows)
    assert corpus_pipeline.STAGES[1][1](spark, hard, SF).count() == 1 and corpus_pipeline.STAGES[0][1](spark, hard, SF).count() == 4
