"""Benchmark decontamination in DataFrame expressions only.

A document leaks an item if some window of it with as many words as the item has a weighted Jaccard similarity of
0.8 or more to it, over 5-word shingles with their counts. Words are runs of letters and digits, lower-cased.

1. Every 5-word shingle of every document meets the benchmark's shingles; only hits go on (a checked broadcast).
2. Per document and item size, item-sized windows with so many hits that the similarity can be reached are listed
   from the sorted hit positions; no other window can qualify.
3. Windows of equal content count once. Their 64-bit SimHash is a sum of hash bits in packed counters.
4. Windows and items of one size meet in a multi-index of radius + 1 blocks of bits: any two fingerprints within
   the radius agree on a block. What is within the radius is a candidate.
5. Candidates are verified by their exact shingle counts.

At similarity 0.8 two windows share at least 8/9 of their shingles, so about 15 % of the bits differ (9.7 of 64,
standard deviation 2.9): the radius of 20 lies 3.6 deviations above. A document shorter than an item is one window.
Items under five words have one shingle, the whole item, and their windows are as short.

Defined results: null texts have no words; documents and items without words match nothing; repeated items give one
row for each item id; repeated documents give the same result once per id; null ids are kept; empty tables give an
empty result; only doc_id, text, item_id are read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

SHINGLE = 5
SIMILARITY = 0.8
RADIUS = 20
BROADCAST_ROWS = 500_000
_NOT_WORD = r"[^\p{L}\p{N}]+"


def _word_hashes(text: str) -> Column:
    words = F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), _NOT_WORD), lambda w: w != "")
    return F.transform(words, lambda w: F.xxhash64(w))


def _let(value: Column, use) -> Column:
    """use(value) with value computed once: plain nesting would compute it anew for every element of a lambda."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def _shingles(words: Column, k: int) -> Column:
    """Hashes of the k-word shingles of an array of word hashes; none for fewer words."""

    def of(wh):
        each = F.transform(F.sequence(F.lit(0), F.size(wh) - k), lambda i: F.xxhash64(*[F.get(wh, i + F.lit(d)) for d in range(k)]))
        return F.when(F.size(wh) >= k, each).otherwise(F.array().cast("array<bigint>"))

    return _let(words, of)


def _small(df: DataFrame, rows: int) -> DataFrame:
    """df marked for broadcast if its counted rows (of a few longs each) are within the bound."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def _simhash(df: DataFrame, key: list[str], most: int) -> DataFrame:
    """fp and n per key over rows (key, sh); most: the largest number of shingles of a key."""
    lane = 16 if most < 1 << 15 else 32
    mask = sum(1 << lane * q for q in range(64 // lane))
    sums = [F.sum(F.shiftrightunsigned("sh", j).bitwiseAND(F.lit(mask))).alias(f"s{j}") for j in range(lane)]
    bits = [
        F.when(F.shiftrightunsigned(f"s{b % lane}", lane * (b // lane)).bitwiseAND(F.lit((1 << lane) - 1)) * 2 > F.col("n"), F.lit((1 << b) - (1 << 64 if b == 63 else 0))).otherwise(F.lit(0)).cast("long")
        for b in range(64)
    ]
    parts = [reduce(lambda x, y: x.bitwiseOR(y), bits[i : i + 16]).alias(f"p{i}") for i in range(0, 64, 16)]
    got = df.groupBy(*key).agg(F.count("*").alias("n"), *sums).select(*key, "n", *parts)
    return got.select(*key, "n", reduce(lambda x, y: x.bitwiseOR(y), [F.col(f"p{i}") for i in range(0, 64, 16)]).alias("fp"))


def _blocks(radius: int) -> Column:
    """(block number, bits) of fp, radius + 1 of them."""
    n = radius + 1
    cuts = [64 * i // n for i in range(n + 1)]
    return F.array(*[F.struct(F.lit(i).alias("i"), F.shiftrightunsigned("fp", a).bitwiseAND(F.lit((1 << (b - a)) - 1 if b - a < 64 else -1)).alias("v")) for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False))])


def leaks(docs: DataFrame, items: DataFrame, similarity: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """doc_id, item_id, similarity (the best window's), n_windows: windows that reach the similarity."""
    items = stored(items.select("item_id", _word_hashes("text").alias("wh")).where(F.size("wh") > 0), "leak_items")
    sizes = sorted(r["m"] for r in items.select(F.size("wh").alias("m")).distinct().collect())  # distinct lengths of items
    empty = docs.sparkSession.createDataFrame([], f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, item_id {items.schema['item_id'].dataType.simpleString()}, similarity double, n_windows long")
    if not sizes:
        return empty
    parts = [_leaks_of(docs, items, k, m, similarity, radius) for k in range(1, SHINGLE + 1) if (m := [x for x in sizes if min(x, SHINGLE) == k])]
    return reduce(DataFrame.unionByName, parts)


def _leaks_of(docs: DataFrame, items: DataFrame, k: int, sizes: list[int], similarity: float, radius: int) -> DataFrame:
    """Leaks of the items whose shingles have k words."""
    wanted = items.where(F.size("wh").isin(sizes) if len(sizes) <= 200 else F.size("wh") >= k).select("item_id", F.size("wh").alias("m"), _shingles(F.col("wh"), k).alias("s"))
    item_sh = stored(wanted.select("item_id", "m", F.explode("s").alias("sh")), "leak_item_shingles")
    by_size = item_sh.select("sh", "m").distinct()
    rows = by_size.count()

    base = docs.select("doc_id", F.col("text"), F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce("text", F.lit(""))).alias("key"))
    hashed = base.select("key", _shingles(_word_hashes("text"), k).alias("s"))
    spread = hashed.select("key", F.size("s").alias("n_sh"), "s").select("key", "n_sh", F.posexplode("s").alias("p", "sh"))
    hits = spread.join(_small(by_size, rows), "sh").groupBy("key", "m").agg(F.max("n_sh").alias("n_sh"), F.array_sort(F.collect_set("p")).alias("hit"))
    # similarity j of windows with a and b shingles needs j * (a + b) / (1 + j) of them in common
    own = F.least(F.col("n_sh"), F.col("m") - (k - 1))
    need = F.ceil(F.lit(similarity / (1 + similarity)) * (own + F.col("m") - (k - 1)) - 1e-9).cast("int")
    hits = stored(hits.select("key", "m", "hit", "n_sh", own.alias("own"), need.alias("need")).where(F.size("hit") >= F.col("need")), "leak_hits")

    found = hits.select("key").distinct()
    again = base.join(_small(found, found.count()), "key", "left_semi").select("doc_id", "key", _shingles(_word_hashes("text"), k).alias("s")).dropDuplicates(["key"])
    span = hits.select("key", "m", "own", "need", "n_sh", "hit", F.posexplode("hit").alias("a", "p")).where(F.expr("get(hit, a + need - 1) <= p + own - 1"))
    span = span.select(
        "key", "m", "own", F.greatest(F.lit(0), F.expr("coalesce(get(hit, a - 1) + 1, 0)"), F.expr("get(hit, a + need - 1) - own + 1")).alias("lo"), F.least(F.col("p"), F.col("n_sh") - F.col("own")).alias("hi")
    ).where("lo <= hi")
    starts = span.select("key", "m", "own", F.explode(F.sequence("lo", "hi")).alias("at"))
    cut = again.join(starts, "key").select("doc_id", "m", F.slice("s", F.col("at") + 1, F.col("own")).alias("w"))
    windows = stored(cut.select("doc_id", "m", "w", F.xxhash64("m", "w").alias("c1"), F.xxhash64(F.lit(7), "w", F.size("w")).alias("c2")), "leak_windows")

    content = windows.groupBy("m", "c1", "c2").agg(F.first("w").alias("w"))
    win_sh = stored(content.select("m", "c1", "c2", F.explode("w").alias("sh")), "leak_window_shingles")
    wkey = ["m", "c1", "c2"]
    most = max(sizes)
    wfp = _simhash(win_sh, wkey, most).select(*wkey, F.col("n").alias("wn"), F.col("fp").alias("wfp"), F.explode(_blocks(radius)).alias("b"))
    ifp = _simhash(item_sh, ["item_id", "m"], most).select("item_id", "m", F.col("n").alias("inn"), F.col("fp").alias("ifp"), F.explode(_blocks(radius)).alias("b"))
    near = wfp.join(ifp, ["m", "b"]).where(F.bit_count(F.col("wfp").bitwiseXOR(F.col("ifp"))) <= radius)
    near = near.select(*wkey, "item_id", "wn", "inn").distinct()

    wc = win_sh.groupBy(*wkey, "sh").agg(F.count("*").alias("wc"))
    ic = item_sh.groupBy("item_id", "sh").agg(F.count("*").alias("ic"))
    both = near.join(wc, wkey).join(ic, ["item_id", "sh"]).groupBy(*wkey, "item_id", "wn", "inn").agg(F.sum(F.least("wc", "ic")).alias("common"))
    sim = F.col("common") / (F.col("wn") + F.col("inn") - F.col("common"))
    sure = both.select(*wkey, "item_id", sim.alias("similarity")).where(F.col("similarity") >= similarity - 1e-12)
    return windows.drop("w").join(sure, wkey).groupBy("doc_id", "item_id").agg(F.round(F.max("similarity"), 6).alias("similarity"), F.count("*").alias("n_windows"))


def clean(docs: DataFrame, items: DataFrame, similarity: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """docs without those that leak an item; all columns stay."""
    bad = leaks(docs, items, similarity, radius).select(F.col("doc_id").alias("__leak")).distinct()
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("__leak")), "left_anti")


def op3_simhash_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op3_simhash_windows": op3_simhash_windows}
