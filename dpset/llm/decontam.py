"""Find benchmark items in documents: SimHash of item-sized windows, multi-index Hamming blocks, exact verification.

DataFrame functions only. A document's words (ASCII lower case) give 5-word shingle hashes. Windows are as long as items. A window
that holds no shingle of any item is similar to none, so windows are laid where a shingle of the benchmark stands, at the
place where the item would begin (clamped to the document; a shorter document is one window); which items they resemble
isn't asked there. Windows and items get 64-bit SimHash fingerprints of their shingles, weighted by how often they occur.

The index cuts a fingerprint into BLOCKS blocks of 16 bits. Two fingerprints within RADIUS bits differ by at most NEAR bits
in one block at least (pigeonhole: RADIUS < BLOCKS * (NEAR + 1)), so every item is entered under all values within NEAR
bits of each of its blocks, and an equality join on (window length, block, value) finds all items within the radius of a
window: about 4 in 100 unrelated items of its length, which the distance then drops. What is left is verified by the weighted Jaccard similarity of the
shingles: sum of smaller over sum of larger weights.

A fingerprint is a random projection: of windows at the very threshold a few lie beyond any radius (README has the measured recall).

Defined results: null texts and ids take no part; an item of fewer than five words is one shingle of all its words and
matches equal runs of words; empty texts match nothing; equal items are matched one by one; repeated document rows count
once, and rows of one id are searched one by one; ties of windows go to the first; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm.common import stored

N, SIMILARITY, BITS = 5, 0.75, 64
BLOCKS, NEAR = 4, 3
WIDTH = BITS // BLOCKS
RADIUS = BLOCKS * (NEAR + 1) - 1
#: The shingles of the items, and the index, are broadcast up to this many rows (about 40 MB); beyond it the join is shuffled.
MOST_BROADCAST = 1_000_000
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def bound(value: Column, body) -> Column:
    """body(value) with the value computed once, however often body uses it."""
    return F.get(F.transform(F.array(value), body), 0)


def words(text: Column) -> Column:
    """Words of a text in ASCII lower case."""
    return F.filter(F.split(F.translate(text, _UPPER, _LOWER), r"[\x20\x09-\x0D]+", -1), lambda w: w != "")


def shingle_hashes(tokens: Column, n: int = N) -> Column:
    """64-bit hashes of the n-word shingles in order; of all the words if there are fewer; none of no words."""

    def hashes(w: Column) -> Column:
        whole = F.transform(F.sequence(F.lit(0), F.size(w) - n), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(n)]))
        return F.when(F.size(w) >= n, whole).when(F.size(w) > 0, F.array(F.xxhash64(w))).otherwise(F.array().cast("array<bigint>"))

    return bound(tokens, hashes)


def _whole(tokens: Column) -> Column:
    """The one shingle of up to n - 1 words, hashed as shingle_hashes does for that many words."""
    out = shingle_hashes(tokens, N - 1)
    for k in range(N - 2, 0, -1):
        out = F.when(F.size(tokens) == k, shingle_hashes(tokens, k)).otherwise(out)
    return out


def simhash(hashes: Column) -> Column:
    """64 bits: bit b is set if more than half of the (repeated) hashes have it. One pass for each bit, over longs."""

    def vote(hs: Column) -> Column:
        def bit(b: Column) -> Column:
            votes = F.aggregate(hs, F.lit(0), lambda acc, h: acc + F.getbit(h, b).cast("int"))
            return F.when(votes * 2 > F.size(hs), F.call_function("shiftleft", F.lit(1).cast("long"), b)).otherwise(F.lit(0).cast("long"))

        return F.aggregate(F.transform(F.sequence(F.lit(0), F.lit(BITS - 1)), bit), F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(x))

    return bound(hashes, vote)


def index_blocks(fingerprint: str) -> Column:
    """(block, value) of each block."""
    return F.array(*[F.struct(F.lit(i).alias("block"), F.shiftrightunsigned(fingerprint, WIDTH * i).bitwiseAND(F.lit(2**WIDTH - 1)).alias("value")) for i in range(BLOCKS)])


def flips(width: int = WIDTH, near: int = NEAR) -> list[int]:
    """All numbers of ``width`` bits with at most ``near`` bits set."""
    return [sum(1 << b for b in bits) for k in range(near + 1) for bits in combinations(range(width), k)]


def index_entries(items: DataFrame) -> DataFrame:
    """items with block, value: each item under every value within NEAR bits of each of its blocks (697 values for 3 of 16 bits)."""
    rows = items.select("item_id", "n_words", "item_print", F.explode(index_blocks("item_print")).alias("b"))
    rows = rows.withColumn("flip", F.explode(F.array(*[F.lit(x).cast("long") for x in flips()])))
    return rows.select("item_id", "n_words", "item_print", "b.block", F.col("b.value").bitwiseXOR(F.col("flip")).alias("value"))


def similarity(a: str, b: str) -> Column:
    """Weighted Jaccard similarity of two arrays of shingle hashes, each shingle weighing as often as it occurs."""
    count = lambda hashes, h: F.size(F.filter(F.col(hashes), lambda x: x == h))
    shared = F.array_intersect(a, b)
    # Where no shingle occurs twice on one side, each shared one weighs 1; counting is for the others.
    once = (F.size(F.array_distinct(a)) == F.size(a)) | (F.size(F.array_distinct(b)) == F.size(b))
    common = F.when(once, F.size(shared)).otherwise(F.aggregate(shared, F.lit(0), lambda acc, h: acc + F.least(count(a, h), count(b, h))))
    return bound(common, lambda c: c / (F.size(a) + F.size(b) - c))


def items_table(benchmark: DataFrame) -> DataFrame:
    """item_id, n_words, item_hashes, item_print of every item that has words."""
    rows = benchmark.where(F.col("text").isNotNull() & F.col("item_id").isNotNull()).select("item_id", words(F.col("text")).alias("w")).where(F.size("w") > 0)
    rows = rows.select("item_id", F.size("w").alias("n_words"), F.when(F.size("w") >= N, shingle_hashes(F.col("w"))).otherwise(_whole(F.col("w"))).alias("item_hashes"))
    return rows.withColumn("item_print", simhash(F.col("item_hashes")))


def hashed(rows: DataFrame, *more: str) -> DataFrame:
    """doc_id, doc, doc_words and shingle hashes of each text."""
    return rows.select("doc_id", "doc", *more, words(F.col("text")).alias("w")).select("doc_id", "doc", *more, F.size("w").alias("doc_words"), shingle_hashes(F.col("w")).alias("hashes"))


def windows_of(rows: DataFrame, places: DataFrame) -> DataFrame:
    """doc_id, n_words, start, width, hashes of the windows at every place where a shingle of the benchmark stands.

    places: h, n_words, item_at: which shingle stands where in items of which length.
    """
    each = hashed(rows).select("doc_id", "doc", "doc_words", F.posexplode("hashes").alias("at", "h"))
    start = F.greatest(F.lit(0), F.least(F.col("at") - F.col("item_at"), F.col("doc_words") - F.col("n_words")))
    laid = each.join(places, "h").select("doc_id", "doc", "n_words", start.alias("start"))
    # Few documents hold any; their windows are at most as many as their shared shingles and the places of these in items.
    laid = laid.groupBy("doc_id", "doc").agg(F.collect_set(F.struct("n_words", "start")).alias("laid"))
    by_doc = hashed(rows.join(laid, ["doc_id", "doc"]), "laid").withColumn("one", F.explode("laid")).select("doc_id", "doc_words", "hashes", "one.*")
    # The shingles that lie in a window; a window of fewer than N words is one shingle of its own.
    n_shingles = F.greatest(F.lit(1), F.least(F.col("n_words"), F.col("doc_words")) - (N - 1))
    return by_doc.select("doc_id", "n_words", "start", F.least("n_words", "doc_words").alias("width"), F.slice("hashes", F.col("start") + 1, n_shingles).alias("hashes"))


def near_windows(spark: SparkSession, prints: DataFrame, items: DataFrame) -> DataFrame:
    """prints (any columns, n_words, print) with item_id and distance of every item of that length within RADIUS bits, once."""
    index = stored(index_entries(items), spark)
    if index.count() <= MOST_BROADCAST:
        index = F.broadcast(index)
    left = prints.withColumn("b", F.explode(index_blocks("print"))).select("*", "b.block", "b.value").drop("b")
    distance = F.bit_count(F.col("print").bitwiseXOR(F.col("item_print"))).cast("int")
    near = left.join(index, ["n_words", "block", "value"]).withColumn("distance", distance).where(F.col("distance") <= RADIUS)
    # A pair that agrees in several blocks is verified once: in the first block within NEAR bits.
    apart = lambda i: F.bit_count(F.shiftrightunsigned(F.col("print").bitwiseXOR(F.col("item_print")), WIDTH * i).bitwiseAND(F.lit(2**WIDTH - 1)))
    first = F.coalesce(*[F.when(apart(i) <= NEAR, F.lit(i)) for i in range(BLOCKS)])
    return near.where(F.col("block") == first).drop("block", "value")


def contaminated(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, threshold: float = SIMILARITY) -> DataFrame:
    """doc_id, item_id, start, end (words), distance (bits), similarity: the best window of each document for each item, ties to the first."""
    all_items = stored(items_table(benchmark), spark)
    items = all_items.where(F.col("n_words") >= N)
    places = stored(items.select("n_words", F.posexplode("item_hashes").alias("item_at", "h")).distinct(), spark)
    if places.count() <= MOST_BROADCAST:
        places = F.broadcast(places)
    # Rows of one id are told apart by a hash of their text.
    rows = docs.where(F.col("text").isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", "text").withColumn("doc", F.xxhash64("text"))
    # Written once: the expressions below use a fingerprint many times, and the optimizer would inline its computation.
    prints = stored(windows_of(rows, places).withColumn("print", simhash(F.col("hashes"))), spark)
    near = near_windows(spark, prints, items)
    near = near.join(items.select("item_id", "item_print", "item_hashes").distinct(), ["item_id", "item_print"])
    scored = near.select("doc_id", "item_id", "start", (F.col("start") + F.col("width")).alias("end"), "distance", similarity("hashes", "item_hashes").alias("similarity")).where(F.col("similarity") >= threshold)
    best = scored.groupBy("doc_id", "item_id").agg(F.max_by(F.struct("start", "end", "distance", "similarity"), F.struct("similarity", (-F.col("start")).alias("first"))).alias("x"))
    out = best.select("doc_id", "item_id", "x.*")
    # An item of fewer than n words is one shingle: its windows are the documents' runs of as many words (at most n - 1 lengths).
    for k in sorted(r["n_words"] for r in all_items.where(F.col("n_words") < N).select("n_words").distinct().collect()):
        short = all_items.where(F.col("n_words") == k).select("item_id", F.col("item_hashes")[0].alias("h"))
        runs = rows.select("doc_id", words(F.col("text")).alias("w")).where(F.size("w") >= k).select("doc_id", F.posexplode(shingle_hashes(F.col("w"), k)).alias("at", "h"))
        found = runs.join(F.broadcast(short) if short.count() <= MOST_BROADCAST else short, "h").groupBy("doc_id", "item_id").agg(F.min("at").alias("start"))
        out = out.unionByName(found.select("doc_id", "item_id", "start", (F.col("start") + k).alias("end"), F.lit(0).alias("distance"), F.lit(1.0).alias("similarity")))
    return out
