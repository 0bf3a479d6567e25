"""Sharding by a k-d tree over metadata (DataFrame functions only).

A node that must yield n shards is split along its widest dimension at the weighted
quantile n_left / n of bytes; leaves are shards of nearly equal bytes. The quantile is found
for all nodes of a level at once, by histograms that are refined where the cut falls;
only histograms (nodes x buckets rows) reach the driver. A tie at the cut is split by a
row hash, so one value that many rows share is no obstacle.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .workspace import numbered, private, written

BUCKETS = 1024
#: A cut is good when it misses the wanted quantile by less than this share of the node's bytes.
TOLERANCE = 0.0002
#: Rows that one task numbers.
ROWS_A_TASK = 8192
#: Leaves of one tree that the driver holds; more shards are cut by trees inside each leaf of the first.
MOST_LEAVES = 256


@dataclass
class Node:
    shards: int
    first: int
    number: int
    dimension: str = ""
    value: int = 0
    tie: int = 0
    left: "Node | None" = None
    right: "Node | None" = None
    stats: dict = field(default_factory=dict)

    def leaves(self) -> list["Node"]:
        return self.left.leaves() + self.right.leaves() if self.left else [self]

    def route(self, what: str) -> Column:
        """The leaf's number, or the first shard of the leaf, that a row belongs to."""
        if not self.left:
            return F.lit(getattr(self, what))
        d = F.col(self.dimension)
        return F.when((d < self.value) | (d == self.value) & (F.col("tie") < self.tie), self.left.route(what)).otherwise(self.right.route(what))


def by_number(nodes: list[Node], value) -> Column:
    """What `value` gives for the row's `node`: a constant map, so that the plan stays small."""
    return F.element_at(F.create_map(*(x for n in nodes for x in (F.lit(n.number), value(n)))), F.col("node"))


def metadata(docs: DataFrame, dimensions: dict[str, Column], uid: str | None = None) -> DataFrame:
    """uid (that column, or the row's number in this reading), size, text_crc32, tie and one long a dimension (nulls first); values are halved, so that differences fit."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    number = F.col(uid) if uid else F.monotonically_increasing_id()
    named = [F.coalesce(F.shiftright(value.cast("long"), 1), F.lit(-(1 << 62))).alias(f"d_{name}") for name, value in dimensions.items()]
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), number.alias("uid"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), *named)
    return read.withColumn("tie", F.shiftright(F.xxhash64("doc_id", "uid"), 2))


def default_dimensions(docs: DataFrame) -> dict[str, Column]:
    """doc_id, and a hash of language and source where `docs` has them, and the text's length."""
    have = {"doc_id": F.col("doc_id")}
    for name in ("lang", "source"):
        if name in docs.columns:
            have[name] = F.shiftright(F.xxhash64(F.col(name).cast("string")), 3)
    return have | {"length": F.octet_length(F.coalesce(F.col("text").cast("string"), F.lit("")))}


def grow(rows: DataFrame, names: list[str], shards: int, stop: int = 1) -> Node:
    """The tree over `rows` (columns of metadata()), with leaves of up to `stop` shards.

    A node's widest dimension is the one of the largest standard deviation in units of the whole range, among those that vary.
    """
    root = Node(shards, 0, 1)
    whole: dict[str, int] = {}
    while pending := [n for n in root.leaves() if n.shards > stop]:
        placed = rows.withColumn("node", root.route("number"))
        spread = [f(name).alias(f"{kind}_{name}") for name in names for kind, f in (("lo", F.min), ("hi", F.max), ("sd", F.stddev_pop))]
        seen = {r["node"]: r.asDict() for r in placed.groupBy("node").agg(F.sum("size").alias("bytes"), F.min("tie").alias("lo_tie"), F.max("tie").alias("hi_tie"), *spread).collect()}  # a row a node
        whole = whole or {n: seen[1][f"hi_{n}"] - seen[1][f"lo_{n}"] for n in names if seen}
        for node in pending:
            node.stats = s = seen.get(node.number, {})
            wide = {n: (s[f"sd_{n}"] or 0.0) / whole[n] for n in names if s and s[f"hi_{n}"] > s[f"lo_{n}"]}
            node.dimension = max(wide, key=wide.get, default="tie")
            node.stats["range"] = (s[f"lo_{node.dimension}"], s[f"hi_{node.dimension}"]) if s else (0, 0)
        _cut(placed, [n for n in pending if n.stats.get("bytes")])
        for node in pending:
            half = node.shards // 2
            node.left = Node(half, node.first, 2 * node.number)
            node.right = Node(node.shards - half, node.first + half, 2 * node.number + 1)
    return root


def allotted(rows: DataFrame, names: list[str], shards: int, most: int = MOST_LEAVES) -> DataFrame:
    """`rows` with the shard (from 0) that each belongs to.

    The driver holds a tree of at most `most` leaves with its histograms. With more shards, the rows of each
    leaf are written and cut in turn by a tree of their own.
    """
    if shards <= most:
        return rows.withColumn("shard", grow(rows, names, shards).route("first").cast("int"))
    root = grow(rows, names, shards, -(-shards // most))
    parted = written(rows.withColumn("leaf", root.route("first").cast("int")).repartition("leaf"), "leaves", "leaf")
    out = None
    for leaf in root.leaves():
        inner = written(allotted(parted.where(F.col("leaf") == leaf.first).drop("leaf"), names, leaf.shards, most).withColumn("shard", (F.col("shard") + leaf.first).cast("int")), "leaf")
        out = inner if out is None else out.unionByName(inner)
    return out


def _long(value: int) -> Column:
    return F.lit(value).cast("long")


def _cut(placed: DataFrame, nodes: list[Node]) -> None:
    """Set each node's value and tie, by rounds of histograms over all open nodes."""
    for node in nodes:
        lo, hi = node.stats["range"]
        node.stats |= {"lo": lo, "hi": hi, "below": 0, "want": node.stats["bytes"] * (node.shards // 2) / node.shards, "at": node.dimension, "fixed": None}
    open_nodes = list(nodes)
    while open_nodes:
        for n in open_nodes:
            n.stats["step"] = (n.stats["hi"] - n.stats["lo"]) // BUCKETS + 1
        names = sorted({n.stats["at"] for n in open_nodes})
        value = F.element_at(F.array(*names), by_number(open_nodes, lambda n: F.lit(names.index(n.stats["at"]) + 1)))
        low, high, step = (by_number(open_nodes, lambda n, k=k: _long(n.stats[k])) for k in ("lo", "hi", "step"))
        fixed = [n for n in open_nodes if n.stats["fixed"] is not None]
        inside = F.lit(True)
        for n in fixed:
            inside = inside & ((F.col("node") != n.number) | (F.col(n.dimension) == n.stats["fixed"]))
        held = placed.where(F.col("node").isin([n.number for n in open_nodes]) & inside).select("node", "size", value.alias("v"), low.alias("lo"), high.alias("hi"), step.alias("step")).where("v >= lo and v <= hi")
        sums: dict[int, list] = {}
        for r in held.groupBy("node", F.expr("(v - lo) div step").alias("bucket")).agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n")).collect():  # nodes x BUCKETS at most
            sums.setdefault(r["node"], []).append((r["bucket"], r["bytes"], r["n"]))
        still = []
        for n in open_nodes:
            s, run = n.stats, n.stats["below"]
            for bucket, weight, count in sorted(sums[n.number]):
                if run + weight >= s["want"]:
                    break
                run += weight
            left = s["lo"] + bucket * s["step"]  # all below here is below the cut
            near = min((abs(run - s["want"]), left), (abs(run + weight - s["want"]), left + s["step"]))
            if near[0] <= TOLERANCE * s["bytes"] or count == 1 or s["step"] == 1 and s["at"] == "tie":
                if s["fixed"] is None:
                    n.value, n.tie = near[1], -(1 << 62)
                else:
                    n.value, n.tie = s["fixed"], near[1]
                if n.dimension == "tie":
                    n.tie = n.value
                continue
            if s["step"] == 1:  # one value holds too much: its rows are split by their hash
                s |= {"fixed": left, "at": "tie", "lo": s.get("lo_tie"), "hi": s.get("hi_tie"), "below": run}
            else:
                s |= {"lo": left, "hi": left + s["step"] - 1, "below": run}
            still.append(n)
        open_nodes = still


def shard(docs: DataFrame, shards: int | None = None, target_bytes: int | None = None, dimensions: dict[str, Column] | None = None, uid: str | None = None, most_leaves: int = MOST_LEAVES) -> DataFrame:
    """One row for each row of `docs` (doc_id, text, and what the dimensions name).

    Returns doc_id, uid (that column, or the row's number in this reading), size (UTF-8 bytes of the text
    plus 1; null text: 1), text_crc32, shard, slot. `shards` leaves, or as many as give `target_bytes`
    each. Bytes of shards are equal but for a row and TOLERANCE of each split. slot counts from 0
    without gaps in each shard. Null metadata come first in their dimension. Rows with equal or null
    doc_ids are rows of their own. No rows: no rows.
    """
    dimensions = dimensions or default_dimensions(docs)
    rows = written(metadata(docs, dimensions, uid), "metadata")
    total = rows.agg(F.sum("size"), F.count(F.lit(1))).first()
    shards = shards or max(1, -(-int(total[0] or 0) // (target_bytes or 1 << 28)))
    per = max(1, -(-total[1] // (shards * ROWS_A_TASK)))
    cut = allotted(rows, [f"d_{n}" for n in dimensions], shards, most_leaves) if total[1] else rows.withColumn("shard", F.lit(0))
    placed = cut.select("doc_id", "uid", "size", "text_crc32", "shard", F.pmod(F.xxhash64("uid"), F.lit(per)).cast("int").alias("sub"))
    counts = placed.groupBy("shard", "sub").agg(F.count(F.lit(1)).alias("n"))
    first = F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("sub").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("shard", "sub", first.alias("base"))
    within = F.row_number().over(Window.partitionBy("shard", "sub").orderBy("doc_id", "uid")) - 1
    return placed.withColumn("within", within).join(offsets, ["shard", "sub"]).select("doc_id", "uid", "size", "text_crc32", "shard", (F.col("base") + F.col("within")).alias("slot"))


def write_shards(docs: DataFrame, path: str, shards: int | None = None, target_bytes: int | None = None) -> None:
    """The rows of `docs` with all their columns, whatever their names, in a folder for each shard, in slot order.

    The folders are named after a column `shard` that readers get back (`_shard` where `docs` has one already).
    """
    read, uid = numbered(docs)
    taken = {c.lower() for c in docs.columns}
    name, slot = "shard" if "shard" not in taken else private(read, "shard"), private(read, "slot")
    places = shard(read, shards, target_bytes, default_dimensions(docs), uid).select(F.col("uid").alias(uid), F.col("shard").alias(name), F.col("slot").alias(slot))
    joined = read.join(places, uid).drop(uid)
    spread = F.pmod(F.xxhash64(slot), F.lit(8))  # several tasks write a shard
    joined.repartition(F.col(name), spread).sortWithinPartitions(name, slot).drop(slot).write.partitionBy(name).parquet(path)
