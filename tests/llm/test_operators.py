import hashlib
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from extremagrid.llm import decontaminate, exactdedup, packing, secrets, sharding, simhash, substring, tokenstore, toxicity, urlfilter
from extremagrid.llm.tokens import default_vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, uid string, shard string"
WORDS = " ".join(f"w{k * 7919 % 1009}x" for k in range(400))


@pytest.fixture(scope="module")
def docs(spark):
    """Nulls, empty and long texts, ties, repeated rows and columns whose names clash with the operators' own."""
    rows = [(1, None), (2, ""), (3, WORDS), (4, WORDS), (4, WORDS), (None, "alone"), (7, WORDS + " more"), (8, "É token: 'abcdef1' \n" + "x " * 9000), (9, " \t\n")]
    return spark.createDataFrame([(d, t, "en", None, None, "u", "s") for d, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def ids_of(text):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(default_vocabulary()).encode(text or "", add_special_tokens=False).ids + [2]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_packing(docs, empty):
    pieces = packing.pack(docs, default_vocabulary()).collect()
    texts = Counter((r.doc_id, tuple(ids_of(r.text))) for r in docs.collect())
    total = sum(len(ids) * n for (_, ids), n in texts.items())
    assert sum(p.length for p in pieces) == total
    rows = {}
    for p in pieces:
        assert len(p.ids) == 4 * p.length
        rows.setdefault(p.sequence_id, []).append((p.offset, p.length))
    for parts in rows.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 4096
    assert packing.pack(empty, default_vocabulary()).count() == 0
    assert packing.first_fit_decreasing([3, 5, 4, 2], 7) == [1, 0, 1, 0]


def test_token_store(spark, docs, empty, tmp_path):
    tokenstore.write_store(docs, str(tmp_path / "a"), default_vocabulary())
    got = tokenstore.verify_store(spark, str(tmp_path / "a")).orderBy("start").collect()
    at = 0
    for r in got:
        assert r.start == at
        at += r.n_tokens
    want = Counter((r.doc_id, crc(ids_of(r.text))) for r in docs.collect())
    assert Counter((r.doc_id, r.ids_crc32) for r in got) == want
    back = Counter((r.doc_id, crc(r.ids)) for r in tokenstore.read_documents(spark, str(tmp_path / "a")).collect())
    assert back == want
    tokenstore.write_store(empty, str(tmp_path / "b"), default_vocabulary())
    assert tokenstore.verify_store(spark, str(tmp_path / "b")).count() == 0


def test_joined_checksums_and_damage(spark, docs, tmp_path):
    rng = np.random.default_rng(1)
    parts = [rng.bytes(int(n)) for n in rng.integers(1, 5000, 60)]
    starts = np.array([0, 1, 7, 30, 59])
    got = tokenstore.crc32_joined(np.array([zlib.crc32(p) for p in parts]), np.array([len(p) for p in parts]), starts)
    assert got.tolist() == [zlib.crc32(b"".join(parts[a:b])) for a, b in zip(starts, [*starts[1:], 60])]
    path = str(tmp_path / "c")
    tokenstore.write_store(docs, path, default_vocabulary())
    made = spark.read.parquet(f"{path}/cut").where("kind = 'chunks'")
    for name, wrong in (("altered", made.withColumn("payload", F.overlay("payload", F.lit(b"\x07\x07"), F.lit(1)))), ("lost", made.where("n < 5"))):
        spark.read.parquet(f"{path}/cut").where("kind = 'recipes'").unionByName(wrong).write.partitionBy("kind").parquet(f"{path}-{name}/cut")
        for table in ("dealt", "recipes", "parts", "manifest"):
            spark.read.parquet(f"{path}/{table}").write.parquet(f"{path}-{name}/{table}")
        with pytest.raises(Exception, match="damaged|put together"):
            tokenstore.verify_store(spark, f"{path}-{name}").collect()


def test_urls(spark):
    rows = [(1, "http://A.example.net/en/1"), (2, "https://b.net/x"), (3, "x.org/fr/"), (4, None), (5, "http://c.org/fr/?q#z"), (6, "http://d.example.com/de/1"), (7, "ftp://example.com?x")]
    pages = spark.createDataFrame([(i, u, None) for i, u in rows], "page_id long, url string, html string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlfilter.filter_urls(pages).collect()}
    assert got[1] == ("a.example.net", "/en/1", "example.net/en/", "allow") and got[2] == ("b.net", "/x", "net/", "block")
    assert got[3] == ("", "", None, "allow") == got[4] and got[5][1:] == ("/fr/", "org/fr/", "allow") and got[6][2:] == ("example.com/de/", "block") and got[7][:2] == ("example.com", "")
    assert urlfilter.filter_urls(pages.limit(0)).count() == 0


def test_distrust_flows_back(spark):
    pages = spark.createDataFrame([(1, "http://bad.net/", ""), (2, "http://friend.info/", '<a href="http://bad.net/x">'), (3, "http://other.info/", '<a href="//friend2.info/">')], "page_id long, url string, html string")
    got = {r.page_id: r.verdict for r in urlfilter.filter_urls(pages).collect()}
    assert got == {1: "block", 2: "block", 3: "allow"}


def test_secrets(docs, empty):
    got = {r.doc_id: r for r in secrets.digest(secrets.scan(docs)).collect()}
    assert got[8].n_assign == 1 and got[8].spans.startswith("assign:2:17")
    assert got[1].base_sha256 == hashlib.sha256(b"").hexdigest() and got[1].spans == ""
    assert secrets.scan(empty).count() == 0


def test_exact(docs, empty):
    got = exactdedup.assign(docs).collect()
    assert len(got) == 9
    groups = {}
    for r in got:
        groups.setdefault(r.text_sha256, []).append(r)
    for rows in groups.values():
        assert sum(r.kept for r in rows) == 1 and {r.group_size for r in rows} == {len(rows)}
        ids = [r.doc_id for r in rows if r.doc_id is not None]
        assert {r.keep_id for r in rows} == {max(ids) if ids else None}
    assert exactdedup.deduplicate(docs).count() == len(groups) and exactdedup.assign(empty).count() == 0
    counters = {}
    exactdedup.misra_gries(list("abacabad"), counters, 2)
    assert "a" in counters


def test_sampled_components_join_what_all_links_join(spark):
    """Components against a plain version that keeps every link of every block."""
    distance, samples = 26, 12
    rng = np.random.default_rng(5)
    values = []
    for flips in (2, 6, 10, 14, 18):
        base = rng.integers(0, 2, 128)
        for _ in range(24):
            bits = base.copy()
            bits[rng.choice(128, flips, replace=False)] ^= 1
            values.append(int("".join(map(str, bits)), 2))
    values = sorted(set(values))
    halves = [(k, simhash._signed(v >> 64), simhash._signed(v & (1 << 64) - 1)) for k, v in enumerate(values)]
    prints = spark.createDataFrame(halves, "node long, hi long, lo long")
    width = simhash.block_width(len(values))
    got = simhash.sampled_links(prints.withColumn("root", prints["node"]), range(samples), width)
    assert all((values[r.a] ^ values[r.b]).bit_count() <= distance for r in got.collect())
    root = list(range(len(values)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    every = set()
    for k in range(samples):
        mask = sum(1 << int(b) for b in np.random.default_rng([simhash.SEED, k]).choice(128, width, replace=False))
        blocks = {}
        for k, hi, lo in sorted(halves, key=lambda h: (h[1], h[2], h[0])):
            for other in blocks.setdefault(values[k] & mask, [])[-3:]:
                if (values[k] ^ values[other]).bit_count() <= distance:
                    every.add((min(k, other), max(k, other)))
                    root[max(find(k), find(other))] = min(find(k), find(other))
            blocks[values[k] & mask].append(k)
    assert 0 < got.count() < len(every)
    for first in (0, 1, 4, samples):
        found = simhash.sampled_components(prints, distance, samples, first).collect()
        assert sorted((r.node, r.root) for r in found) == [(k, find(k)) for k in range(len(values))]


def test_simhash(spark, docs, empty):
    got = {r.doc_id: r for r in simhash.near_duplicates(docs).collect()}
    assert got[1].component_id == 1 == got[2].component_id == got[9].component_id and got[3].component_id == 3 == got[4].component_id
    rng = np.random.default_rng(5)
    values = set()
    for _ in range(40):
        x = int(rng.integers(0, 1 << 62))
        values |= {x, x ^ 1 << int(rng.integers(64)), x ^ 1 << int(rng.integers(64)) ^ 1 << int(rng.integers(64))}
    prints = spark.createDataFrame([(simhash._signed(v),) for v in values], "fp long")
    pairs = {(r.a, r.b) for r in simhash.links(prints, 2, 4).collect()}
    signed = sorted(map(simhash._signed, values))
    assert pairs == {(a, b) for a in signed for b in signed if a < b and bin((a ^ b) & (1 << 64) - 1).count("1") <= 2}
    chain = spark.createDataFrame([(k, k + 1) for k in range(50)] + [(100, 101)], "a long, b long")
    assert {(r.node, r.root) for r in simhash.components(chain).collect()} == {(k, 0) for k in range(51)} | {(100, 100), (101, 100)}
    kept = {r.doc_id for r in simhash.deduplicate(docs).collect()}
    assert kept == {1, 3, 8, None} and simhash.deduplicate(empty).count() == 0


def wide_rows(rng, near, alone):
    """Distinct random 128-bit values as (node, hi, lo): `near` pairs that differ in 20 to 26 bits, and others."""
    base = rng.integers(0, 2, (near + alone, 128), dtype=np.uint8)
    other = base[:near].copy()
    for k in range(near):
        other[k, rng.choice(128, 20 + k % 7, replace=False)] ^= 1
    halves = np.packbits(np.concatenate([base, other]), axis=1).view(">i8").tolist()
    return [(k, hi, lo) for k, (hi, lo) in enumerate(halves)]


def brute_roots(rows, distance=26):
    """node -> least node reachable, by all pairs."""
    bits = np.array([r[1:] for r in rows], np.int64).view(np.uint64)
    low = np.arange(len(rows))
    for k in range(len(rows)):
        near = np.bitwise_count(bits[k] ^ bits).sum(axis=1) <= distance
        met = np.isin(low, low[near])
        low[met] = low[met].min()
    return low.tolist()


@pytest.mark.parametrize("alone", [1500, 12000])
def test_near_recall_holds_with_size(spark, alone):
    rows = wide_rows(np.random.default_rng(11), 700, alone)
    want = brute_roots(rows)
    prints = spark.createDataFrame(rows, "node long, hi long, lo long")
    got = [r.root for r in simhash.near_components(prints, block=64).orderBy("node").collect()]
    pairs = [k for k, low in enumerate(want) if low != k]
    missed = sum(got[k] != want[k] for k in pairs) / len(pairs)
    assert len(pairs) >= 700 and missed <= simhash.MISS
    assert all(got[k] in (k, want[k]) for k in range(len(rows)))


def test_near_recall_of_true_pairs():
    """Pairs of a given table whose five-word shingles have a Jaccard similarity of 0.8 or more, found by an exact join:
    how many the fingerprints keep, and how many share a sampled block at widths for 10^6 and 10^9 rows."""
    import pyarrow.parquet as pq

    table = pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["text"]).column("text").to_pylist()
    texts = sorted({" ".join((t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).split()) for t in table} - {""})
    sets = []
    for t in texts:
        w = t.split()
        sets.append({hash(" ".join(w[k : k + 5])) for k in range(max(1, len(w) - 4))})
    df = Counter(g for s in sets for g in s)
    pairs, index = set(), {}
    for k, s in enumerate(sets):  # two sets at 0.8 share one of the rarest fifth of each
        rare = sorted(s, key=lambda g: (df[g], g))[: len(s) - -(-8 * len(s) // 10) + 1]
        for j in {j for g in rare for j in index.get(g, ())}:
            if len(s & sets[j]) >= 0.8 * len(s | sets[j]):
                pairs.add((j, k))
        for g in rare:
            index.setdefault(g, []).append(k)
    prints = {k: int.from_bytes(simhash.wide_fingerprint(texts[k].encode())) for pair in pairs for k in pair}
    differ = [prints[a] ^ prints[b] for a, b in pairs]
    assert len(differ) >= 40
    near = [d for d in differ if d.bit_count() <= simhash.WIDE_DISTANCE]
    for rows in (10**6, 10**9):
        width = simhash.search_width(rows)
        masks = [sum(1 << int(b) for b in np.random.default_rng([simhash.SEED, k]).choice(128, width, replace=False)) for k in range(simhash.samples_needed(width))]
        found = sum(any(not d & m for m in masks) for d in near)
        assert found >= 0.98 * len(near) and found >= 0.9 * len(differ)


def test_near_crowded_blocks_miss_no_pair(spark):
    """Texts of one template, all in one block: groups as by all pairs, though cut into tiles, with chains first and without."""
    rng = np.random.default_rng(12)
    base = rng.integers(0, 2, 128, dtype=np.uint8)
    bits = np.tile(base, (1300, 1))
    for k in range(1000):
        bits[k, rng.choice(128, 22 if k % 20 else 12, replace=False)] ^= 1
    for k in range(1000, 1300):  # one large near group, some way off
        bits[k, :14] ^= 1
        bits[k, rng.choice(np.arange(64, 128), 3 + k % 9, replace=False)] ^= 1
    bits[400:650, 20:60] ^= rng.integers(0, 2, (250, 40), dtype=np.uint8)
    halves = np.unique(np.packbits(bits, axis=1).view(">i8").astype(np.int64), axis=0)
    rows = [(k, hi, lo) for k, (hi, lo) in enumerate(halves.tolist())]
    want = brute_roots(rows)
    assert 10 < len(set(want)) < len(want) / 2
    prints = spark.createDataFrame(rows, "node long, hi long, lo long")
    assert [r.root for r in simhash.near_components(prints, tile=100).orderBy("node").collect()] == want
    alone = simhash.block_links(prints.withColumn("root", prints["node"]), range(1), 0, tile=100)
    found = {r.node: r.root for r in simhash.components(alone).collect()}
    assert [found.get(k, k) for k in range(len(rows))] == want
    assert simhash.tiled(prints.selectExpr("hi", "lo", "0L as root", "7L as key"), 100).count() == 0


def test_near_samples():
    assert simhash.search_width(1000) == 0 and simhash.samples_needed(0) == 1
    for count in (4_000, 200_000, 10_000_000, 1_000_000_000):
        width = simhash.search_width(count)
        assert count / 2**width <= simhash.BLOCK
        missed = 1.0
        for k in range(width):
            missed *= (102 - k) / (128 - k)
        assert (1 - missed) ** simhash.samples_needed(width) <= simhash.MISS


def test_components_tell_of_too_few_rounds(spark):
    chain = spark.createDataFrame([(k, k + 1) for k in range(50)], "a long, b long")
    with pytest.raises(RuntimeError):
        simhash.components(chain, most_rounds=2)


def test_sharding(spark, docs, empty):
    got = sharding.shard(docs, 4).collect()
    assert sorted(r.size for r in got) == sorted(len((r.text or "").encode()) + 1 for r in docs.collect())
    many = spark.range(3000).selectExpr("id % 50 as doc_id", "repeat('a', cast(id % 97 as int)) as text")
    rows = sharding.shard(many, 16).collect()
    sizes, slots = Counter(), {}
    for r in rows:
        sizes[r.shard] += r.size
        slots.setdefault(r.shard, []).append(r.slot)
    assert len(sizes) == 16 and max(sizes.values()) - min(sizes.values()) < 600
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shard(empty, 16).count() == 0


def test_substring(spark, docs, empty):
    rng = np.random.default_rng(6)
    prose = lambda n: " ".join("".join(chr(97 + int(x)) for x in rng.integers(0, 26, 5)) for _ in range(n))
    shared = prose(70)
    rows = spark.createDataFrame([(1, prose(50) + " " + shared + " " + prose(30)), (2, "xy " + shared + " " + prose(40)), (3, prose(90))], "doc_id long, text string")
    got = substring.repeated(rows).collect()
    assert {(r.doc_id, r.keeper_id) for r in got} == {(2, 1)} and sum(r.stop - r.start for r in got) > 200
    cut = {r.doc_id: r.text for r in substring.cut_out(rows).collect()}
    assert cut[1].count(" ") == 149 and len(cut[2]) < 450
    assert substring.repeated(docs).count() > 0 and substring.repeated(empty).count() == 0


def test_decontamination(spark, docs, empty):
    item = "Which river runs through the old town of the northern valley? It is the long Amber river of course."
    bench = spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string")
    rows = spark.createDataFrame([(1, WORDS + " " + item.upper() + " " + WORDS), (2, WORDS), (3, None)], "doc_id long, text string")
    assert [(r.doc_id, r.item_id) for r in decontaminate.contaminated(rows, bench).collect()] == [(1, 1)]
    assert {r.doc_id for r in decontaminate.decontaminate(rows, bench).collect()} == {2, 3}
    assert decontaminate.contaminated(empty, bench).count() == 0 == decontaminate.contaminated(docs, bench.limit(0)).count()
    rng = np.random.default_rng(7)
    index = decontaminate.build_index([(k, " ".join(f"t{x}" for x in rng.integers(0, 60, 12))) for k in range(300)])
    for _ in range(20):
        query = sorted(set(rng.integers(0, len(index.terms), 25).tolist()))
        ranges = list(range(index.maxima.shape[1]))
        found = {p: round(s, 6) for p, s in decontaminate.block_max_wand(index, query, ranges, 0.5)}
        score = Counter()
        for t in query:
            for p, s in zip(*index.postings[t]):
                score[p] += s
        assert found == {p: round(s, 6) for p, s in score.items() if s >= 0.5 - decontaminate.SLACK}


def test_toxicity(spark, docs, empty):
    rows = [([b"calm", b"day"], 0, k % 4) for k in range(60)] + [([b"idiot", b"day"], 1, k % 4) for k in range(20)]
    kept = [b"calm", b"idiot"]
    model = toxicity.trained(rows, [kept] * 5, 2)
    assert len(model.thresholds) == 1 and model.severity(b"what an Idiot!") > model.limit > model.severity(b"a calm day")
    assert model.severity(b"") < model.limit and model.severity(b"day") < model.limit
    one_kind = spark.createDataFrame([(3, 1, 0), (4, 1, 0), (None, 1, 1), (3, 1, None)], "doc_id long, quality int, toxic int")
    for labels in (one_kind, one_kind.limit(0)):
        nothing = toxicity.train(docs, labels)
        assert toxicity.without_toxic(docs, nothing).count() == 9 and toxicity.score(empty, model).count() == 0
    assert toxicity.without_toxic(docs, model).columns == docs.columns and toxicity.train(empty, one_kind).severity(b"x") < 1e-9


def test_toxicity_gradient():
    rng = np.random.default_rng(4)
    rows = [sorted(rng.choice(6, 3, replace=False).tolist()) for _ in range(40)]
    y = rng.integers(0, 4, 40)
    params = rng.normal(0, 0.5, 6 + 3)
    value, slope = toxicity.objective(params, rows, y, 6)
    for k in range(len(params)):
        step = np.zeros(len(params))
        step[k] = 1e-5
        by_hand = (toxicity.objective(params + step, rows, y, 6)[0] - toxicity.objective(params - step, rows, y, 6)[0]) / 2e-5
        assert abs(by_hand - slope[k]) < 1e-3 * max(1, abs(slope[k]))
    # the likelihood by its definition
    t = params[6] + np.concatenate([[0], np.cumsum(np.exp(params[7:]))])
    said = 0.0
    for r, g in zip(rows, y):
        above = [1.0, *(1 / (1 + np.exp(x - sum(params[f] for f in r))) for x in t), 0.0]
        said -= np.log(above[g] - above[g + 1])
    assert abs(said + toxicity.RIDGE / 2 * (params[:6] ** 2).sum() - value) < 1e-9


def test_toxicity_learns_graded_labels(spark):
    """Three grades from words of two strengths; unseen texts get the grade of their strongest words."""
    rng = np.random.default_rng(8)
    filler = [f"w{k}" for k in range(60)]

    def text(grade):
        words = rng.choice(filler, 12).tolist()
        return " ".join(words + [[], ["dull"], ["dull", "vile"]][grade])

    grades = rng.choice(3, 600, p=[0.6, 0.25, 0.15]).tolist()
    docs = spark.createDataFrame([(k, text(g)) for k, g in enumerate(grades)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, g) for k, g in enumerate(grades)] * 2, "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    assert len(model.thresholds) == 2 and model.thresholds == sorted(model.thresholds) and set(model.weights) == {b"dull", b"vile"}
    assert [model.grade(model.severity(x)) for x in (b"w1 w2", b"w1 dull", b"dull vile w3")] == [0, 1, 2]
    assert model.severity(b"w1") < model.limit < model.severity(b"dull")


def test_toxicity_on_held_out_labels(spark):
    """Half of the labels of a given table train; the other half judges."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{n}.parquet") for n in ("documents", "labels"))
    mine = labels.where("xxhash64(doc_id) % 2 = 0")
    model = toxicity.train(docs, mine)
    judged = toxicity.score(docs, model).withColumnRenamed("toxic", "said").join(labels.join(mine.select("doc_id"), "doc_id", "left_anti"), "doc_id").select("said", "toxic").collect()
    hits = sum(r.said for r in judged if r.toxic)
    assert hits >= 0.5 * sum(r.toxic for r in judged)  # recall; few labels show few words
    assert sum(r.said for r in judged) - hits <= 0.02 * len(judged)


def test_packing_keeps_every_id(docs):
    pieces = packing.pack(docs, default_vocabulary(), group_bytes=1 << 20).collect()
    whole = {}
    for p in pieces:
        whole.setdefault((p.doc_id, p.doc_tokens), []).append((p.start, np.frombuffer(p.ids, "<u4").tolist()))
    want = {}
    for r in docs.collect():
        ids = ids_of(r.text)
        want.setdefault((r.doc_id, len(ids)), []).extend([ids])
    assert set(whole) == set(want)
    for key, parts in whole.items():
        copies = want[key]  # equal texts: their pieces may be cut differently, so ids are counted by place
        seen = Counter((start + k, x) for start, ids in parts for k, x in enumerate(ids))
        assert seen == Counter((k, x) for ids in copies for k, x in enumerate(ids))


def test_packing_pads_little(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    row = packing.padding(packing.pack(docs, default_vocabulary())).first()
    assert row.padding <= 0.01 * row.ids


def test_fingerprint_by_definition():
    from xxhash import xxh64

    for text in ("", " \t\n", "One", "a B c", "a b c d a b c d", WORDS, "\u00c9t\u00e9 \u00a0 x y\x0bz", "k " * 70000):
        words = [w for w in "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text).replace("\t", " ").replace("\n", " ").replace("\x0b", " ").replace("\x0c", " ").replace("\r", " ").split(" ") if w]
        shingles = [" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))] if words else []
        counts = Counter()
        hashes = Counter(xxh64(s.encode(), seed=42).intdigest() for s in shingles)
        for h, n in hashes.items():
            for b in range(64):
                counts[b] += n * (h >> b & 1)
        assert simhash.fingerprint(text.encode()) == sum(1 << b for b in range(64) if 2 * counts[b] > len(shingles))


def plain_chunks(data):
    """Borders by a rolling hash that takes byte by byte, by its definition."""
    ends, last = [], 0
    n = len(data)
    while last < n:
        end = last + 1
        while end < n:
            h = sum(int(substring.GEAR[data[end - 1 - k]]) << k for k in range(16) if end - 1 - k >= 0) & 0xFFFFFFFF
            marked = h >> (16 - substring.BITS) & ((1 << substring.BITS) - 1) == 0
            if end - last >= substring.LEAST and marked or end - last >= substring.MOST:
                break
            end += 1
        while end < n and data[end] & 0xC0 == 0x80:
            end += 1
        ends.append(end)
        last = end
    return ends


def test_substring_against_a_plain_version(spark):
    rng = np.random.default_rng(16)
    signs = list("abcdefghij \u00e9\u00fc\u4e2d")
    prose = lambda n: "".join(rng.choice(signs, n))
    shared = [prose(400), prose(150), prose(300)]
    texts = [prose(200) + shared[0] + prose(90), shared[1] + prose(300) + shared[0][40:] + shared[2], prose(500), shared[2], "", "ab" * 400, prose(60) + "ab" * 500]
    rows = spark.createDataFrame([(10 + k, t) for k, t in enumerate(texts)], "doc_id long, text string").coalesce(1)
    where, places = {}, {}
    for k, t in enumerate(texts):
        data, last = t.encode(), 0
        for at, end in enumerate(plain_chunks(data)):
            places[k, at] = (last, end, data[last:end])
            where.setdefault(data[last:end], []).append((k, at))
            last = end
    want, at = set(), {}
    for (k, j), (start, stop, chunk) in sorted(places.items()):
        if where[chunk][0] == (k, j):
            continue
        begun = at.pop((k, j), start)
        if (k, j + 1) in places and where[places[k, j + 1][2]][0] != (k, j + 1):
            at[k, j + 1] = begun
        elif stop - begun >= substring.LEAST_RUN:
            want.add((10 + k, begun, stop))
    assert {(r.doc_id, r.start, r.stop) for r in substring.repeated(rows).collect()} == want and len(want) >= 4
    cut = {r.doc_id: r.text for r in substring.cut_out(rows).collect()}
    for k, t in enumerate(texts):
        left, last = b"", 0
        for _, start, stop in sorted(w for w in want if w[0] == 10 + k):
            left, last = left + t.encode()[last:start], stop
        assert cut[10 + k] == (left + t.encode()[last:]).decode()


def test_one_reading_of_shuffled_documents(spark, tmp_path):
    """After an exchange, with a wide column and names like the operators' own, no row is lost."""
    rng = np.random.default_rng(9)
    rows = [(k, f"text {int(rng.integers(0, 300))} " + " ".join(f"q{x}" for x in range(int(rng.integers(6, 9)))), "w" * 3000, -k, "c", k % 3, "n") for k in range(1200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, wide string, _uid long, _cut string, shard int, __uid string").repartition(16, "wide", "doc_id")
    old = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.advisoryPartitionSizeInBytes", "spark.sql.shuffle.partitions")}
    spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "100k")
    spark.conf.set("spark.sql.shuffle.partitions", "16")
    try:
        best = {}
        for r in rows:
            best[r[1]] = max(best.get(r[1], -1), r[0])
        kept = exactdedup.deduplicate(docs).collect()
        assert sorted(r.doc_id for r in kept) == sorted(best.values()) and kept[0].asDict().keys() == {"doc_id", "text", "wide", "_uid", "_cut", "shard", "__uid"}
        assert all(r._uid == -r.doc_id and len(r.wide) == 3000 for r in kept)
        prints = {}
        for r in rows:
            prints.setdefault(simhash.wide_fingerprint(r[1].encode()), []).append(r[0])
        near = simhash.deduplicate(docs)
        names = sorted(prints)
        bits = [(k, *np.frombuffer(p, "<i8").tolist()) for k, p in enumerate(names)]
        groups = {}
        for k, low in enumerate(brute_roots(bits)):
            groups.setdefault(low, []).extend(prints[names[k]])
        assert sorted(r.doc_id for r in near.collect()) == sorted(min(g) for g in groups.values())
        assert substring.cut_out(docs).count() == 1200 and substring.cut_out(docs).columns == docs.columns
        sharding.write_shards(docs, str(tmp_path / "s"), 4)
        back = spark.read.parquet(str(tmp_path / "s"))
        assert sorted(r.doc_id for r in back.select("doc_id").collect()) == list(range(1200)) and back.select("_shard").distinct().count() == 4
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_sharding_cuts_at_weighted_medians(spark):
    """Each split against the plain weighted quantile of the same dimension, and trees in the leaves of a tree."""
    rng = np.random.default_rng(3)
    many = spark.createDataFrame([(int(k), "x" * int(n)) for k, n in zip(rng.integers(0, 10**6, 4000), rng.integers(1, 400, 4000))], "doc_id long, text string")
    rows = sharding.shard(many, 2, dimensions={"doc_id": many["doc_id"]}).collect()
    total, run = sum(r.size for r in rows), 0
    for r in sorted(rows, key=lambda r: (r.doc_id, r.shard)):
        if run + r.size / 2 < total / 2 - 400:
            assert r.shard == 0
        elif run > total / 2 + 400:
            assert r.shard == 1
        run += r.size
    for most in (256, 4):
        got = sharding.shard(many, 16, most_leaves=most).collect()
        sizes, slots = Counter(), {}
        for r in got:
            sizes[r.shard] += r.size
            slots.setdefault(r.shard, []).append(r.slot)
        assert len(got) == 4000 and set(sizes) == set(range(16)) and max(sizes.values()) - min(sizes.values()) < 2500
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shard(many, target_bytes=total // 5, most_leaves=2).select("shard").distinct().count() == 6


def test_distrust_does_not_thin_out(spark):
    """Many hosts that link to one blocked host are all blocked; one link among ten blocks nobody."""
    rows = [(0, "http://bad.net/", "")] + [(k, f"http://h{k}.info/", '<a href="http://bad.net/">') for k in range(1, 13)]
    rows += [(20, "http://big.info/", " ".join(f'<a href="http://n{k}.info/">' for k in range(9)) + '<a href="http://bad.net/">'), (21, "http://far.info/", '<a href="http://h1.info/">')]
    pages = spark.createDataFrame(rows + [(None, "http://h1.info/" + "p" * 50000, None), (None, None, None)], "page_id long, url string, html string")
    got = {r.host: r.verdict for r in urlfilter.filter_urls(pages).collect()}
    assert all(got[f"h{k}.info"] == "block" for k in range(1, 13)) and got["big.info"] == "allow" and got["far.info"] == "block" and got[""] == "allow"


def test_trust_matches_linear_equations_and_sql(spark):
    import duckdb

    from extremagrid.llm.sql import URLS_SQL

    rng = np.random.default_rng(2)
    hosts = [f"h{k}.info" for k in range(30)] + [f"b{k}.net" for k in range(4)] + ["example.net", "c.org"]
    rows = []
    for k in range(160):
        html = " ".join(f'<a href="https://{hosts[int(j)]}/x">' for j in rng.integers(0, len(hosts), rng.integers(0, 5)))
        rows.append((k, f"http://{hosts[int(rng.integers(0, len(hosts)))]}/{'en/' if k % 3 else 'fr/'}{k}", html))
    pages = spark.createDataFrame(rows * 2, "page_id long, url string, html string").selectExpr("*", "1 as host", "'x' as trust", "2.0 as rank")
    shares = urlfilter.shares_of(urlfilter.host_edges(pages.selectExpr("regexp_extract(url, '//([^/]+)', 1) as host", "html")))
    matrix = np.zeros((len(hosts), len(hosts)))
    for r in shares.collect():
        matrix[hosts.index(r.source), hosts.index(r.target)] = r.share
    seeds = np.array([h.startswith("h1") for h in hosts], float)
    told = spark.createDataFrame([(h, 1.0) for h, s in zip(hosts, seeds) if s], "host string, mass double")
    want = np.linalg.solve(np.eye(len(hosts)) - urlfilter.DAMPING * matrix.T, seeds) * (1 - urlfilter.DAMPING)
    rank = {r.host: r.rank for r in urlfilter.propagate(shares, told).collect()}
    assert np.allclose([rank.get(h, 0) for h in hosts], want, atol=1e-4)
    free = matrix * (1 - seeds)[:, None]
    want = np.linalg.solve(np.eye(len(hosts)) - urlfilter.DAMPING * free, seeds)
    rank = {r.host: r.rank for r in urlfilter.suspicion(shares, told.select("host")).collect()}
    assert np.allclose([rank.get(h, 0) for h in hosts], want, atol=1e-4)
    table = pages.select("page_id", "url", "html").toPandas()  # noqa: F841  (read by DuckDB)
    db = duckdb.connect()
    db.register("pages", table)
    want = Counter(db.execute(f"SELECT page_id, host, path, rule, verdict FROM ({URLS_SQL})").fetchall())
    got = Counter(tuple(r) for r in urlfilter.filter_urls(pages).collect())
    assert got == want and len({v[4] for v in got}) == 2


def test_any_vocabulary(spark):
    """A vocabulary that keeps white space gets whole texts."""
    from extremagrid import _tokenizer_assets
    from tokenizers import Tokenizer

    from extremagrid.llm.tokens import WordEncoder

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = ["A  b c\n d", "", " x", WORDS]
    plain = Tokenizer.from_file(path)
    coder = WordEncoder(path)
    assert not coder.by_word and WordEncoder(default_vocabulary()).by_word
    assert [x.tolist() for x in coder.encode(pa.array([t.encode() for t in texts]), 5)] == [plain.encode(t, add_special_tokens=False).ids + [5] for t in texts]


def test_words_by_forms():
    """Ids of odd words in many forms, in slices of every size, against the library on whole texts."""
    from extremagrid.llm import tokens

    rng = np.random.default_rng(14)
    cores = ["abc", "\u00e9t\u00e9", "\u00c9COLE", "Stra\u00dfe", "don't", "x1", "\u00d7", "\u4e2d\u6587", "\u0130stanbul", "na\u00efve", "ABC", "a\u0301", "\u00a0", "1,000", "<|endoftext|>", "aaaa" * 12, "\u00ff\u00df"]
    forms = [c + s for c in cores for s in ("", ",", ".\"", "!?", "'s", "-", "_", "'", "...", "\u2026")] + [s + c for c in cores for s in ("(", "'", "#")] + ["--", "'", "&&&"]
    texts = ["".join(w + str(rng.choice([" ", "\n", "\t", "  ", "\x0b", "\r\n"])) for w in rng.choice(forms, rng.integers(0, 60))) for _ in range(80)]
    texts = ["", " ", "\n\n", *texts, " lead", *forms]
    want = [ids_of(t) for t in texts]
    batch = pa.RecordBatch.from_arrays([pa.array([t.encode() for t in texts] + [None])], ["text"])
    for size in (1, 300, 1 << 20):
        got = [x.tolist() for _, ids in tokens.encoded(iter([batch.slice(0, 7), batch.slice(7)]), default_vocabulary(), 2, size) for x in ids]
        assert got == want + [[2]]


def test_leaks_do_not_depend_on_slices(spark):
    docs, bench = (spark.read.parquet(f"/root/testdata/sf0.001/{n}.parquet") for n in ("documents", "benchmark"))
    found = [sorted((r.doc_id, r.item_id, round(r.score, 6)) for r in decontaminate.contaminated(docs, bench, most).collect()) for most in (5000, 7)]
    assert found[0] == found[1] and found[0]
