"""SimHash near-duplicates by pigeonhole blocks.

A fingerprint is cut into blocks. Two fingerprints that differ in at most
`distance` bits agree in at least `blocks - distance` whole blocks, so they meet under
one of the keys made of so many blocks; the Hamming distance of those that meet is
then verified inside the join. A pair is reported under its first common key only.
Links are joined into components by stars that grow and shrink until they are stable.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .workspace import numbered, written

#: A-Z, lower-cased; all else stays.
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
SEED = 42


def fingerprint(text: bytes, words: int = 3, seed: int = SEED) -> int:
    """64-bit SimHash of word shingles, repeats included; a bit is 1 if set in over half the hashes."""
    from xxhash import xxh64_intdigest

    parts = text.translate(LOWER).split()  # splits at 0x20 and 0x09 to 0x0D
    if not parts:
        return 0
    joined = b" ".join(parts)
    lengths = np.fromiter(map(len, parts), np.int64, len(parts))
    ends = np.cumsum(lengths + 1) - 1
    starts = ends - lengths
    n = max(1, len(parts) - words + 1)
    spans = zip(starts[:n].tolist(), ends[min(words, len(parts)) - 1 :].tolist())
    hashes = np.array([xxh64_intdigest(joined[a:b], seed) for a, b in spans], np.uint64)
    counts = np.zeros(64, np.int64)
    for at in range(0, n, 1 << 16):
        counts += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """doc_id, uid (the row's number in this reading), fp (signed 64-bit) for each row of `docs`."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint(t.as_py() or b"", words) for t in batch.column("text")], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("uid"), pa.array(found.view(np.int64))], ["doc_id", "uid", "fp"])

    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("uid"), F.col("text").cast("string").cast("binary").alias("text"))
    return read.mapInArrow(run, "doc_id long, uid long, fp long")


def block_masks(blocks: int) -> list[int]:
    """64 bits in so many runs of nearly equal width."""
    edges = [64 * k // blocks for k in range(blocks + 1)]
    return [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in itertools.pairwise(edges)]


def _signed(value: int) -> int:
    return value - (1 << 64) if value >> 63 else value


def links(prints: DataFrame, distance: int, blocks: int) -> DataFrame:
    """a, b (a < b): all pairs of the distinct fingerprints `fp` that differ in 1 to `distance` bits.

    `blocks` must be greater than `distance`. More blocks make longer keys, which keep
    blocks small on larger inputs, and more of them: binomial(blocks, distance) a fingerprint.
    """
    if not 0 < distance < blocks:
        raise ValueError("blocks must be greater than distance, and distance positive")
    masks = block_masks(blocks)
    shared = list(itertools.combinations(range(blocks), blocks - distance))
    keys = F.array(*(F.struct(F.lit(k).alias("combo"), F.col("fp").bitwiseAND(F.lit(_signed(sum(masks[i] for i in combo)))).alias("part")) for k, combo in enumerate(shared)))
    keyed = prints.select("fp", F.explode(keys).alias("key")).select("fp", "key.combo", "key.part")
    a, b = keyed.toDF("a", "combo", "part"), keyed.toDF("b", "combo", "part")
    differ = F.col("a").bitwiseXOR(F.col("b"))
    # the first common key: its blocks are equal, and no earlier combination's are
    first = F.lit(None).cast("int")
    for k, combo in reversed(list(enumerate(shared))):
        first = F.when(differ.bitwiseAND(F.lit(_signed(sum(masks[i] for i in combo)))) == 0, F.lit(k)).otherwise(first)
    met = a.join(b, (a["combo"] == b["combo"]) & (a["part"] == b["part"]) & (F.col("a") < F.col("b")) & (F.bit_count(differ) <= distance))
    pairs = met.where(first == a["combo"]) if len(shared) <= 12 else met
    pairs = pairs.select("a", "b")
    return pairs if len(shared) <= 12 else pairs.distinct()


def components(edges: DataFrame, most_rounds: int = 40) -> DataFrame:
    """node, root (the least node reachable) for every node of `edges` (a, b).

    Large-star and small-star steps in turn; each step's edges are written to the shared
    folder, so lineage stays short. The rounds grow with the logarithm of the longest path.
    An error is raised where `most_rounds` are too few.
    """
    edges = written(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct(), "edges")
    state = None
    for _ in range(most_rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
        edges = both.join(low, "a").where("b > a").select(F.col("low").alias("a"), "b").where("a < b").distinct()
        # now every edge goes from a smaller to a larger node; link a node's smaller neighbours to the least of them
        low = edges.groupBy("b").agg(F.min("a").alias("low"))
        down = edges.join(low, "b")
        edges = written(down.select(F.col("low").alias("a"), F.col("a").alias("b")).where("a < b").unionByName(down.select(F.col("low").alias("a"), "b")).distinct(), "edges")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"edges still change after {most_rounds} rounds")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())


def near_duplicates(docs: DataFrame, words: int = 3, distance: int = 2, blocks: int = 4) -> DataFrame:
    """One row for each row of `docs` (doc_id, text; further columns are ignored).

    Returns doc_id, uid, fp (signed 64-bit), component_id (smallest doc_id reachable
    through fingerprints that differ in at most `distance` bits). Null and empty texts, and
    texts of white space, have fingerprint zero and are linked like any other. Texts of
    fewer than `words` words count as one shingle. Equal fingerprints are always linked; a
    component whose doc_ids are all null has component_id null. No rows: no rows.
    """
    signed = written(fingerprints(docs, words), "fingerprints")
    # equal fingerprints meet first, counted before they move; only distinct ones go on
    distinct = written(signed.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    found = components(links(distinct.select("fp"), distance, blocks))
    joined = distinct.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    # most fingerprints are alone; only linked ones need their component's least id
    ids = joined.groupBy("root").agg(F.min("least").alias("component_id"))
    labelled = joined.join(ids, "root").select("fp", "component_id")
    return signed.join(labelled, "fp").select("doc_id", "uid", "fp", "component_id")


#: For similarity 0.8: bits of a wide fingerprint, and those of them that may differ.
WIDE, WIDE_DISTANCE = 128, 26
#: Samples whose links are joined into groups first; the search of all pairs only links different groups.
FIRST_SAMPLES = 6
#: Share of pairs at the very limit of distance that may share no block, at any number of rows; nearer pairs are missed less.
MISS = 0.01
#: Unrelated members of a block, at most, on average: all pairs of a block are compared.
BLOCK = 1024
#: Members of a block from which its pairs are dealt to several tasks.
TILE = 4096
#: Pairs compared at once.
CELLS = 1 << 16
#: A block with more members is dealt to several tasks at random, anew for each sample.
LARGE_BLOCK = 8192


def wide_fingerprint(text: bytes, words: int = 5) -> bytes:
    """128-bit SimHash of word shingles, as fingerprint()."""
    from xxhash import xxh3_128_digest

    parts = text.translate(LOWER).split()
    if not parts:
        return bytes(WIDE // 8)
    joined = b" ".join(parts)
    lengths = np.fromiter(map(len, parts), np.int64, len(parts))
    ends = np.cumsum(lengths + 1) - 1
    n = max(1, len(parts) - words + 1)
    spans = zip((ends - lengths)[:n].tolist(), ends[min(words, len(parts)) - 1 :].tolist())
    hashes = np.frombuffer(b"".join([xxh3_128_digest(joined[a:b]) for a, b in spans]), np.uint8).reshape(-1, WIDE // 8)
    counts = np.zeros(WIDE, np.int64)
    for at in range(0, n, 1 << 15):
        counts += np.unpackbits(hashes[at : at + (1 << 15)], axis=1).sum(0, dtype=np.int64)
    return np.packbits(counts * 2 > n).tobytes()


def wide_fingerprints(docs: DataFrame, words: int = 5, uid: str | None = None) -> DataFrame:
    """doc_id, uid (that column, or the row's number in this reading), hi, lo (signed 64-bit halves) for each row of `docs`."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.frombuffer(b"".join([wide_fingerprint(t.as_py() or b"", words) for t in batch.column("text")]), "<i8").reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("uid"), pa.array(found[:, 0].copy()), pa.array(found[:, 1].copy())], ["doc_id", "uid", "hi", "lo"])

    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.col(uid) if uid else F.monotonically_increasing_id()).alias("uid"), F.col("text").cast("string").cast("binary").alias("text"))
    return read.mapInArrow(run, "doc_id long, uid long, hi long, lo long")


def block_width(count: int) -> int:
    """Sampled bits of a block for chains: as many as give about one unrelated fingerprint a block."""
    return min(40, max(12, count.bit_length()))


def sampled_links(prints: DataFrame, samples: range, width: int, distance: int = WIDE_DISTANCE) -> DataFrame:
    """a, b: links between groups of `prints` (node, hi, lo, root; distinct fingerprints) at up to `distance` of 128 bits.

    At so many bits a pair need not share a whole block of a fixed cut, so blocks are random samples of
    `width` bits, one for each number in `samples`. In a block, sorted by fingerprint, each member is
    held against the three before it: the work is linear in the rows, and a group of thousands is
    joined by chains, without all its pairs. A link counts between the members' roots; rows of
    one root are joined already, so their links are not returned. Nor are links that others
    of the block imply. Components stay the same.
    """
    keys = []
    for k in samples:
        mask = sum(1 << int(b) for b in np.random.default_rng([SEED, k]).choice(WIDE, width, replace=False))
        keys.append(F.xxhash64(F.lit(k), F.col("hi").bitwiseAND(F.lit(_signed(mask >> 64))), F.col("lo").bitwiseAND(F.lit(_signed(mask & (1 << 64) - 1)))))
    keyed = prints.select("node", "hi", "lo", "root", F.explode(F.array(*keys)).alias("key"))
    large = written(keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > LARGE_BLOCK), "large")
    if many := large.count():
        large = F.broadcast(large) if many <= 100_000 else large
        salt = F.pmod(F.xxhash64("node", "key"), F.ceil(F.coalesce("n", F.lit(1)) / LARGE_BLOCK))
        keyed = keyed.join(large, "key", "left").select("node", "hi", "lo", "root", "key", salt.alias("salt"))
    else:
        keyed = keyed.withColumn("salt", F.lit(0).cast("long"))
    order = Window.partitionBy("key", "salt").orderBy("hi", "lo", "node")
    found = keyed.select("hi", "lo", "root", *(F.lag(F.struct("hi", "lo", "root"), k).over(order).alias(f"p{k}") for k in (1, 2, 3)))
    # rows of one root count as near at any distance
    near = lambda p, q: F.coalesce((p["root"] == q["root"]) | (F.bit_count(p["hi"].bitwiseXOR(q["hi"])) + F.bit_count(p["lo"].bitwiseXOR(q["lo"])) <= distance), F.lit(False))
    own, p1, p2, p3 = F.struct("hi", "lo", "root"), F.col("p1"), F.col("p2"), F.col("p3")
    # a link is left out where a nearer one and that member's own link to the same row imply it
    n1, n2, n3 = (near(own, p) for p in (p1, p2, p3))
    kept = [n1, n2 & ~(n1 & near(p1, p2)), n3 & ~(n1 & near(p1, p3)) & ~(n2 & near(p2, p3))]
    met = F.filter(F.array(*(F.when(k & (p["root"] != F.col("root")), p["root"]) for k, p in zip(kept, (p1, p2, p3)))), lambda p: p.isNotNull())
    links = found.select("root", met.alias("met")).where(F.size("met") > 0)
    return links.select("root", F.explode("met").alias("other")).select(F.least("root", "other").alias("a"), F.greatest("root", "other").alias("b")).distinct()


def sampled_components(prints: DataFrame, distance: int = WIDE_DISTANCE, samples: int = FIRST_SAMPLES, first: int = FIRST_SAMPLES) -> DataFrame:
    """node, root for every row of `prints` (node, hi, lo): the components of all samples' links.

    The first samples' groups are contracted, so the others' links, most of which lie within
    such groups, need not be gathered; a dense group costs a few links a member.
    """
    width = block_width(prints.count())
    state = prints.withColumn("root", F.col("node"))
    for part in (range(min(first, samples)), range(min(first, samples), samples)):
        if len(part):
            roots = components(sampled_links(state, part, width, distance)).select(F.col("node").alias("root"), F.col("root").alias("next"))
            state = written(state.join(roots, "root", "left").select("node", "hi", "lo", F.coalesce("next", "root").alias("root")), "roots")
    return state.select("node", "root")


def search_width(count: int, block: int = BLOCK) -> int:
    """Sampled bits that leave up to `block` of `count` unrelated fingerprints in a block; 0 where all fit into one."""
    return min(40, max(0, math.ceil(math.log2(max(1, count) / block))))


def samples_needed(width: int, distance: int = WIDE_DISTANCE, miss: float = MISS) -> int:
    """Samples of `width` bits of which a pair that differs in `distance` bits shares none with a chance of up to `miss`."""
    share = math.comb(WIDE - distance, width) / math.comb(WIDE, width)
    return 1 if share == 1 else math.ceil(math.log(miss) / math.log1p(-share))


def joined(hi: np.ndarray, lo: np.ndarray, root: np.ndarray, distance: int = WIDE_DISTANCE) -> tuple[np.ndarray, np.ndarray]:
    """(roots, least root of each one's group) where they differ: groups of a block by all its pairs at up to `distance` bits."""
    names, own = np.unique(root, return_inverse=True)
    low = np.arange(len(names))
    step = max(1, CELLS // len(hi))
    for at in range(0, len(hi) if len(names) > 1 else 0, step):
        apart = np.bitwise_count(hi[at : at + step, None] ^ hi[at:])
        apart += np.bitwise_count(lo[at : at + step, None] ^ lo[at:])
        x, y = np.divmod(np.flatnonzero(apart <= distance), len(hi) - at)
        x, y = own[at + x], own[at + y]
        while (met := low[x] != low[y]).any():
            x, y = x[met], y[met]
            np.minimum.at(low, np.maximum(low[x], low[y]), np.minimum(low[x], low[y]))
            while (low[low] != low).any():
                low = low[low]
    moved = low != np.arange(len(names))
    return names[moved], names[low[moved]]


def tiled(keyed: DataFrame, tile: int = TILE) -> DataFrame:
    """hi, lo, root, key: crowded blocks of `keyed` (the same columns) are cut into parts, so that each pair of two roots meets in a part.

    Members of a block's largest root are joined already and need no comparison with each other: each lies in
    a tile with each tile of the others, and the others' tiles meet in pairs. A block of one root is left out.
    """
    crowded = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > tile).select("key")
    crowded = written(crowded, "crowded")
    if not (many := crowded.count()):
        return keyed
    near = F.broadcast if many <= 100_000 else lambda frame: frame
    sizes = keyed.join(near(crowded), "key").groupBy("key", "root").agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.groupBy("key").agg(F.max(F.struct("n", "root")).alias("top"), F.sum("n").alias("n"))
    sizes = written(sizes.select("key", F.col("top.root").alias("main"), F.ceil(F.col("top.n") / tile).alias("mains"), F.ceil((F.col("n") - F.col("top.n")) / tile).alias("others")), "sizes")
    rows = keyed.join(near(sizes), "key", "left")
    of_main = F.col("root") == F.col("main")
    own = F.pmod(F.xxhash64("hi", "lo", "key"), F.when(of_main, F.col("mains")).otherwise(F.col("others")))
    upto = lambda n: F.when(n > 0, F.sequence(F.lit(0).cast("long"), n - 1)).otherwise(F.array().cast("array<bigint>"))
    with_main = F.transform(upto(F.when(of_main, F.col("others")).otherwise(F.col("mains"))), lambda k: F.xxhash64("key", F.lit(1), F.when(of_main, own).otherwise(k), F.when(of_main, k).otherwise(own)))
    with_others = F.transform(upto(F.when(of_main, F.lit(0).cast("long")).otherwise(F.when(F.col("others") > 1, F.col("others")).otherwise(F.lit(0).cast("long")))), lambda k: F.xxhash64("key", F.lit(2), F.least(own, k), F.greatest(own, k)))
    keys = F.when(F.col("main").isNull(), F.array("key")).otherwise(F.concat(with_main, with_others))
    return rows.select("hi", "lo", "root", F.explode(keys).alias("key"))


def block_links(prints: DataFrame, samples: range, width: int, distance: int = WIDE_DISTANCE, tile: int = TILE) -> DataFrame:
    """a, b: links between roots of `prints` (node, hi, lo, root) that join what all pairs of each sampled block join.

    A block's members are those that agree in the `width` sampled bits. A task's part of a block yields fewer links than it has roots.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for batch in itertools.chain(batches, [None]):
            rows = np.stack([batch.column(c).to_numpy() for c in ("key", "hi", "lo", "root")]) if batch else np.empty((4, 0), np.int64)
            held.append(rows)
            if batch and rows.shape[1] and rows[0, -1] == held[0][0, 0]:
                continue  # one block so far
            rows = np.concatenate(held, axis=1)
            edges = np.flatnonzero(np.diff(rows[0])) + 1
            ends = [*edges.tolist(), *([] if batch else [rows.shape[1]])]
            held = [rows[:, ends[-1] if ends else 0 :]]
            bits = rows[1:3].view(np.uint64)
            found = [joined(bits[0, a:b], bits[1, a:b], rows[3, a:b], distance) for a, b in itertools.pairwise([0, *ends]) if b - a > 1]
            if found:
                b, a = (np.concatenate(x) for x in zip(*found))
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    keys = []
    for k in samples:
        mask = sum(1 << int(b) for b in np.random.default_rng([SEED, k]).choice(WIDE, width, replace=False))
        keys.append(F.xxhash64(F.lit(k), F.col("hi").bitwiseAND(F.lit(_signed(mask >> 64))), F.col("lo").bitwiseAND(F.lit(_signed(mask & (1 << 64) - 1)))))
    keyed = prints.select("hi", "lo", "root", F.explode(F.array(*keys)).alias("key"))
    return tiled(keyed, tile).repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long").distinct()


def near_components(prints: DataFrame, distance: int = WIDE_DISTANCE, miss: float = MISS, block: int = BLOCK, tile: int = TILE) -> DataFrame:
    """node, root for every row of `prints` (node, hi, lo; distinct fingerprints): groups of what differs in up to `distance` bits.

    Blocks widen with the number of rows and the samples with the blocks, so the share of pairs that no
    block holds stays below `miss` at any size. Chains of a few samples contract dense groups first.
    """
    width = search_width(prints.count(), block)
    state = written(prints.join(sampled_components(prints, distance), "node"), "contracted")
    roots = components(block_links(state, range(samples_needed(width, distance, miss)), width, distance, tile))
    return state.join(roots.toDF("root", "next"), "root", "left").select("node", F.coalesce("next", "root").alias("root"))


def deduplicate(docs: DataFrame, words: int = 5, distance: int = WIDE_DISTANCE, miss: float = MISS) -> DataFrame:
    """The rows of `docs` that stay, with all their columns: one for each group of near copies.

    Texts are near copies when the SimHash of their five-word shingles shows a cosine similarity
    of 0.8 or more (26 of 128 bits); groups are what links join, and up to `miss`
    of the pairs at 26 bits are not seen. The row with the least doc_id
    stays (null ids last), then the one read first. Empty texts are one group.
    """
    read, uid = numbered(docs)
    signed = written(wide_fingerprints(read, words, uid), "wide")
    rank = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "uid")
    # one row for each fingerprint stands for its texts
    nodes = written(signed.groupBy("hi", "lo").agg(F.min(rank).alias("first")).select("hi", "lo", "first", F.col("first.uid").alias("node")), "nodes")
    roots = near_components(nodes.select("node", "hi", "lo"), distance, miss)
    grouped = nodes.select("node", "first").join(roots, "node").groupBy("root").agg(F.min("first").alias("first"))
    return read.join(grouped.select(F.col("first.uid").alias(uid)), uid, "left_semi").drop(uid)
