"""Secret scans: fixed patterns, and character Markov models (DataFrame functions only).

Two bigram models, of random strings and of ordinary identifiers, are trained from
labelled samples; a long token whose log-likelihood ratio is high enough is a finding.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Kinds of the base scan, in order, with their pattern and least length.
ASSIGN = r"""((?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+))"""
ACCESS = r"(AKIA[A-Z0-9]{16,})"  # a maximal run, so the least length can be in the pattern
HEX = r"([0-9a-f]{24,})"
LEAST_ASSIGNED = 6
# What a candidate of the Markov models is made of.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-"
CANDIDATE = r"([A-Za-z0-9+/_-]{20,})"
# Identifiers as they stand in code and settings, beside the words of labelled documents.
ORDINARY = [
    "user_name", "password_reset", "get_element_by_id", "maximumRetryCount", "application/json", "text-align-center",
    "https_proxy_host", "content_type", "createNewConnection", "background-color", "src/main/resources/config",
    "database_connection_pool", "requestTimeoutSeconds", "internationalization", "access_control_allow_origin",
    "build/output/release", "version_2024_01", "utf-8", "page_12_of_40", "image/png", "node_modules", "README_FIRST",
    "the_quick_brown_fox", "file-name-with-dashes", "org/apache/spark/sql", "HTTP_STATUS_NOT_FOUND", "api_version_v1",
]
#: Random sample: so many strings of each of two kinds (base64 and hexadecimal).
RANDOM_STRINGS = 1500
#: Ordinary sample: words of so many labelled documents of good quality at most.
MOST_DOCUMENTS = 1000
#: A finding's log-likelihood ratio, in thousandths, summed over its bigrams and at least for each.
LEAST_SUM, LEAST_MEAN = 12_000, 450


# Kind, pattern and whether its second group counts, in the order of the kinds.
KINDS = [("assign", ASSIGN, True), ("access", ACCESS, False), ("hex", HEX, False), ("markov", CANDIDATE, False)]


def with_spans(rows: DataFrame) -> DataFrame:
    """A column for each kind: array of (start, ord, end, kind, token, inner) of the leftmost non-overlapping
    matches in `text`, in code points.

    The pieces between matches and the matches themselves add up to the text, so positions are sums
    of lengths. Each pattern runs once over a text, and once more over a text with matches; the selects
    stay apart as each is used more than once.
    """
    regex = {kind: F.lit(pattern) for kind, pattern, _ in KINDS}
    found = rows.select("doc_id", "text", *(F.regexp_extract_all("text", regex[kind], F.lit(1)).alias(f"{kind}_m") for kind, _, _ in KINDS))
    cut = found.select("doc_id", *(c for kind, pattern, second in KINDS for c in (
        F.col(f"{kind}_m"),
        F.when(F.size(f"{kind}_m") > 0, F.split("text", pattern, -1)).alias(f"{kind}_b"),
        (F.when(F.size(f"{kind}_m") > 0, F.regexp_extract_all("text", regex[kind], F.lit(2))) if second else F.col(f"{kind}_m")).alias(f"{kind}_i"),
    )))
    empty = F.expr("cast(array() as array<struct<start:int,ord:int,end:int,kind:string,token:string,inner:string>>)")

    def rows_of(kind: str, order: int) -> Column:
        m, b, i = F.col(f"{kind}_m"), F.col(f"{kind}_b"), F.col(f"{kind}_i")

        def add(state: Column, k: Column) -> Column:
            start = state["at"] + F.length(F.get(b, k))
            end = start + F.length(F.get(m, k))
            row = F.struct(start.alias("start"), F.lit(order).alias("ord"), end.alias("end"), F.lit(kind).alias("kind"), F.get(m, k).alias("token"), F.get(i, k).alias("inner"))
            return F.struct(end.alias("at"), F.concat(state["rows"], F.array(row)).alias("rows"))

        state = F.struct(F.lit(0).alias("at"), empty.alias("rows"))
        summed = F.aggregate(F.sequence(F.lit(0), F.size(m) - 1), state, add, lambda s: s["rows"])
        return F.when(F.size(m) > 0, summed).otherwise(empty).alias(kind)

    return cut.select("doc_id", *(rows_of(kind, k) for k, (kind, _, _) in enumerate(KINDS)))


def ordinary_words(docs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """token, n: words of labelled documents of good quality (those with the least doc_ids), and ORDINARY."""
    spark = docs.sparkSession
    fixed = spark.range(1).select(F.explode(F.array(*map(F.lit, ORDINARY))).alias("token"), F.lit(20).cast("long").alias("n"))
    if labels is None:
        return fixed
    good = labels.where("quality = 1 and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct().orderBy("doc_id").limit(MOST_DOCUMENTS)
    words = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(good), "doc_id", "left_semi").select(F.explode(F.regexp_extract_all("text", F.lit("([A-Za-z]{4,})"), F.lit(1))).alias("token"))
    return words.groupBy("token").agg(F.count(F.lit(1)).alias("n")).unionByName(fixed)


def random_strings(spark) -> DataFrame:
    """token, n: base64 and hexadecimal forms of digests of a counter."""
    digest = F.sha2(F.concat(F.lit("sample "), F.col("id").cast("string")).cast("binary"), 256)
    forms = F.array(F.substring(F.base64(F.unhex(digest)), 1, 42), digest)
    return spark.range(RANDOM_STRINGS).select(F.explode(forms).alias("token"), F.lit(1).cast("long").alias("n"))


def bigrams(samples: DataFrame) -> DataFrame:
    """a, b, n: counts of pairs of neighbours in ALPHABET (positions from 0)."""
    t = F.col("token")
    pairs = F.transform(F.sequence(F.lit(1), F.length(t) - 1), lambda i: F.struct(t.substr(i, F.lit(1)).alias("x"), t.substr(i + 1, F.lit(1)).alias("y")))
    long_enough = samples.where(F.length("token") >= 2)
    place = lambda c: F.expr(f"locate({c}, '{ALPHABET}') - 1")
    split = long_enough.select(F.explode(pairs).alias("p"), "n").select("p.x", "p.y", "n")
    return split.select(place("x").alias("a"), place("y").alias("b"), "n").where("a >= 0 and b >= 0").groupBy("a", "b").agg(F.sum("n").alias("n"))


def train(docs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """a, b, weight for all pairs of ALPHABET: the log-likelihood ratio, random to ordinary, in thousandths."""
    spark, size = docs.sparkSession, len(ALPHABET)
    pairs = spark.range(size * size).select((F.col("id") / size).cast("int").alias("a"), (F.col("id") % size).cast("int").alias("b"))
    out = pairs
    for name, samples in (("random", random_strings(spark)), ("ordinary", ordinary_words(docs, labels))):
        counted = bigrams(samples)
        totals = counted.groupBy("a").agg(F.sum("n").alias(f"{name}_all"))
        out = out.join(F.broadcast(counted.withColumnRenamed("n", name)), ["a", "b"], "left").join(F.broadcast(totals), "a", "left")  # at most size * size rows
    chance = lambda name: F.log((F.coalesce(F.col(name), F.lit(0)) + 1) / (F.coalesce(F.col(f"{name}_all"), F.lit(0)) + size))
    return out.select("a", "b", F.floor((chance("random") - chance("ordinary")) * 1000 + 0.5).cast("int").alias("weight"))


def scan(docs: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """One row for each row of `docs` (doc_id, text; further columns are ignored).

    Returns doc_id, found: array of (start, ord, end, kind, token), sorted; kinds assign, access and
    hex of the base scan, and markov for what the models add. Offsets are code points, end exclusive.
    A markov finding has a letter and a digit and overlaps no base finding. A null text counts as
    empty; equal rows are scanned each on its own. Without labels, ORDINARY alone trains the ordinary
    model. No rows: no rows.
    """
    model = {(r.a, r.b): r.weight for r in train(docs, labels).collect()}  # size * size rows, whatever the input
    size = len(ALPHABET)
    weights = F.array(*(F.lit(model[a, b]) for a in range(size) for b in range(size)))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    scanned = with_spans(rows)
    base = F.concat(F.filter("assign", lambda s: F.length(s["inner"]) >= LEAST_ASSIGNED), "access", "hex")
    with_base = scanned.select("doc_id", base.alias("base"), F.col("markov").alias("candidates"))
    mixed = F.filter("candidates", lambda s: s["token"].rlike("[0-9]") & s["token"].rlike("[A-Za-z]") & ~F.exists("base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))
    positions = lambda s: F.transform(F.slice(F.split(s["token"], ""), F.lit(1), F.length(s["token"])), lambda c: F.position(c, F.lit(ALPHABET)))
    pairs = lambda p: F.zip_with(F.slice(p, F.lit(1), F.size(p) - 1), F.slice(p, F.lit(2), F.size(p) - 1), lambda x, y: (x - 1) * size + y)
    total = lambda s: F.aggregate(pairs(positions(s)), F.lit(0), lambda acc, k: acc + F.element_at(weights, k))
    added = F.filter(mixed, lambda s: (total(s) >= LEAST_SUM) & (total(s) >= LEAST_MEAN * (F.length(s["token"]) - 1)))
    return with_base.select("doc_id", F.array_sort(F.concat("base", added)).alias("found"))


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, from the rows of scan()."""
    said = lambda rows: F.array_join(F.transform(rows, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter("found", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = F.filter("found", lambda s: s["kind"] != "markov")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(said(base).cast("binary"), 256).alias("base_sha256"), said(F.col("found")).alias("spans"))
