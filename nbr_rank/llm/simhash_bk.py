"""Near-duplicate documents: SimHash fingerprints, linked through forests of BK-trees.

A fingerprint has 64 bits from the 3-word shingles of the lower-cased text. Distinct fingerprints are dealt into
shards by blocks of bits: two fingerprints within radius r agree on at least one of r + 1 blocks, so each pair to
be linked meets in a shard. A task holds a BK-tree for every shard it owns (children keyed by their Hamming distance
to the parent) and a query follows only those edges whose key lies within the radius of its own distance.

All fingerprints together may not pass through the driver, so a shard's tree reaches its queries by the shuffle
that groups the shard and is built there, rather than as one broadcast. Shards over `slice_rows` fingerprints are
dealt again by blocks of their remaining bits, and what is still over that bound is cut into slices that meet
pairwise, so that no task holds an unbounded group. Only a spanning forest of the links leaves a task.

Components then come from rounds of star contraction on the distributed edges.

Defined results: null text is empty text (fingerprint zero, linked like any other); repeated ids keep one row each;
null ids keep their row, and get the id of their component if that has one; an empty table gives an empty result;
only id and text columns are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shuffle_partitions, stored, table

SEED = 42
SHINGLE = 3
RADIUS = 3
SLICE_ROWS = 20_000
_PART = 1 << 18


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """SimHash of a UTF-8 text: a bit is set if it is set in over half of the shingles' hashes."""
    words = text.lower().split()
    n = max(1, len(words) - shingle + 1)
    if not words:
        return 0
    votes = np.zeros(64, np.int64)
    for at in range(0, n, _PART):
        own = words[at : at + _PART + shingle - 1]
        pieces = map(b" ".join, zip(*(own[i:] for i in range(shingle)))) if len(words) >= shingle else [b" ".join(words)]
        h = np.fromiter(map(xxhash.xxh64_intdigest, pieces, repeat(SEED)), np.uint64)
        votes += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(votes * 2 > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (the 64 bits as a signed long)."""

    def run(batches):
        for b in batches:
            fps = [fingerprint(t or b"") for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("binary")).mapInArrow(run, "doc_id long, fp long")


class Forest:
    """BK-trees of many shards side by side in arrays. Fingerprints of a shard must differ."""

    def __init__(self, fps: np.ndarray, shard: np.ndarray):
        n = len(fps)
        self.fps = fps
        self.root = np.zeros(n, np.int64)
        first = np.flatnonzero(np.r_[True, shard[1:] != shard[:-1]]) if n else np.zeros(0, np.int64)
        self.root = first[np.cumsum(np.r_[True, shard[1:] != shard[:-1]]) - 1] if n else first
        waiting = np.setdiff1d(np.arange(n), first, assume_unique=True)
        at = self.root[waiting]
        edges = []  # (parent * 65 + distance, child)
        while len(waiting):
            key = at * 65 + np.bitwise_count(fps[waiting] ^ fps[at]).astype(np.int64)
            order = np.argsort(key, kind="stable")
            key, waiting = key[order], waiting[order]
            lead = np.r_[True, key[1:] != key[:-1]]
            child = waiting[lead]
            edges.append((key[lead], child))
            at = child[np.cumsum(lead) - 1][~lead]
            waiting = waiting[~lead]
        keys = np.concatenate([k for k, _ in edges]) if edges else np.zeros(0, np.int64)
        order = np.argsort(keys)
        self.keys = keys[order]
        self.child = (np.concatenate([c for _, c in edges]) if edges else np.zeros(0, np.int64))[order]

    def near(self, fps: np.ndarray, root: np.ndarray, radius: int, width: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(query, node) index pairs within the radius; each query walks the tree of its root."""
        stack = [(np.arange(len(fps)), root)]
        while stack:
            q, v = stack.pop()
            if len(q) > width:
                stack += [(q[width:], v[width:]), (q[:width], v[:width])]
                continue
            d = np.bitwise_count(fps[q] ^ self.fps[v]).astype(np.int64)
            hit = d <= radius
            if hit.any():
                yield q[hit], v[hit]
            lo = np.searchsorted(self.keys, v * 65 + np.maximum(d - radius, 0))
            n = np.searchsorted(self.keys, v * 65 + np.minimum(d + radius, 64), "right") - lo
            total = int(n.sum())
            if total:
                start = np.repeat(lo - np.r_[0, np.cumsum(n)[:-1]], n)
                stack.append((np.repeat(q, n), self.child[start + np.arange(total)]))


def _shrink(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Unions the pairs (a, b) into parent, an array that points to the least index of each set."""
    while True:
        a, b = parent[a], parent[b]
        open_ = a != b
        if not open_.any():
            return parent
        a, b = a[open_], b[open_]
        np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = parent[parent]
            if (up == parent).all():
                break
            parent = up


def _flush(shard, side, fps, ids, radius: int):
    """Spanning links of whole shards. side: 0 tree only, 1 query only, 2 both."""
    shard, side, fps, ids = map(np.concatenate, (shard, side, fps, ids))
    fps = fps.view(np.uint64)
    in_tree = np.flatnonzero(side != 1)
    forest = Forest(fps[in_tree], shard[in_tree])
    starts = np.flatnonzero(np.r_[True, shard[in_tree][1:] != shard[in_tree][:-1]]) if len(in_tree) else in_tree
    names = shard[in_tree][starts]
    ask = np.flatnonzero(side != 0)
    at = np.searchsorted(names, shard[ask])
    ok = at < len(names)
    ask, at = ask[ok], at[ok]
    ok = names[at] == shard[ask]
    ask, at = ask[ok], at[ok]
    parent = np.arange(len(fps))
    for q, v in forest.near(fps[ask], starts[at], radius):
        q, v = ask[q], in_tree[v]
        other = q != v
        parent = _shrink(parent, q[other], v[other])
    moved = np.flatnonzero(ids != ids[parent])
    return ids[moved], ids[parent[moved]]


def links(nodes: DataFrame, radius: int = RADIUS, slice_rows: int = SLICE_ROWS, flush_rows: int = 200_000) -> DataFrame:
    """Spanning links (a, b) between nodes (node, fp): fp distinct, node the id a link carries."""
    blocks = radius + 1
    width = 64 // blocks
    cut = lambda i, w, lo: F.expr(f"shiftrightunsigned(fp, {lo + i * w}) & {(1 << (w if i < blocks - 1 else 64 - lo - i * w)) - 1 if lo + i * w + w < 64 or i < blocks - 1 else -1}L")
    dealt = nodes.select(
        "node", "fp", F.explode(F.array(*[F.struct(F.lit(i).alias("i"), cut(i, width, 0).alias("v")) for i in range(blocks)])).alias("s")
    ).select("node", "fp", F.col("s.i").alias("i"), F.col("s.v").alias("v"))
    crowd = dealt.groupBy("i", "v").count().where(F.col("count") > slice_rows).select("i", "v", F.lit(True).alias("crowded"))
    dealt = dealt.join(crowd, ["i", "v"], "left")
    # a crowded shard is dealt again by blocks of the other bits: rotate its own block away first
    own = 64 - width
    sub = own // blocks
    rest = F.expr(f"case when i = {blocks - 1} then fp else shiftleft(shiftrightunsigned(fp, (i + 1) * {width}), i * {width}) | (fp & (shiftleft(1L, i * {width}) - 1)) end")
    again = F.array(
        *[F.struct(F.lit(j + 1).alias("j"), F.expr(f"shiftrightunsigned(rest, {j * sub}) & {(1 << (sub if j < blocks - 1 else own - j * sub)) - 1}L").alias("w")) for j in range(blocks)]
    )
    once = F.array(F.struct(F.lit(0).alias("j"), F.lit(0).cast("long").alias("w")))
    dealt = dealt.withColumn("rest", rest).withColumn("t", F.explode(F.when(F.col("crowded"), again).otherwise(once)))
    dealt = dealt.select("node", "fp", F.xxhash64("i", "v", "t.j", "t.w").alias("shard"), "crowded")
    sizes = dealt.where("crowded").groupBy("shard").count().where(F.col("count") > slice_rows)
    sizes = sizes.select("shard", F.ceil(F.col("count") / slice_rows).cast("int").alias("slices"))
    dealt = dealt.drop("crowded").join(sizes, "shard", "left")
    mine = F.expr("pmod(xxhash64(fp), slices)")
    pairs = F.expr("transform(sequence(0, slices - 1), k -> struct(xxhash64(shard, least(k, m), greatest(k, m)) as shard, cast(case when k = m then 2 when m < k then 0 else 1 end as int) as side))")
    dealt = dealt.withColumn("m", mine.cast("int")).withColumn(
        "p", F.explode(F.when(F.col("slices").isNull(), F.array(F.struct(F.col("shard"), F.lit(2).alias("side")))).otherwise(pairs))
    )
    dealt = dealt.select("node", "fp", F.col("p.shard").alias("shard"), F.col("p.side").alias("side"))

    def run(batches):
        held: list[tuple[np.ndarray, ...]] = []
        rows = 0

        def out(parts):
            a, b = _flush(*zip(*parts, strict=True), radius)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            own = tuple(batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("shard", "side", "fp", "node"))
            held.append(own)
            rows += len(own[0])
            if rows >= flush_rows:  # keep the last shard: its rest may follow
                whole = tuple(map(np.concatenate, zip(*held, strict=True)))
                keep = int(np.searchsorted(whole[0], whole[0][-1]))
                if keep:
                    yield out([tuple(x[:keep] for x in whole)])
                held = [tuple(x[keep:] for x in whole)]
                rows = len(held[0][0])
        if rows:
            yield out(held)

    n = shuffle_partitions(nodes.sparkSession)
    return dealt.repartition(n, "shard").sortWithinPartitions("shard", "fp").mapInArrow(run, "a long, b long")


def components(edges: DataFrame, name: str = "stars") -> DataFrame:
    """(node, component): the least node reachable over undirected edges (a, b), for every node of an edge.

    Rounds of large-star and small-star contraction; sums and joins only, so a hub is never gathered in one task.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), name)
    seen = None
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").unionByName(low.withColumnRenamed("m", "b")).distinct()
        small = stored(small, name)
        mark = small.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1_000_000_007), F.sum("b")).first()
        if tuple(mark) == seen:
            break
        now, seen = small, tuple(mark)
    up = small.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return up.unionByName(small.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())


def near_duplicates(docs: DataFrame, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (hex), component_id for every document."""
    marks = stored(fingerprints(docs, id_col, text_col), "simhash")
    nodes = stored(marks.groupBy("fp").agg(F.min("doc_id").alias("node")), "simhash_nodes")
    groups = components(links(nodes.where(F.col("node").isNotNull()), radius))
    label = nodes.join(groups, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return marks.join(label, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def representatives(docs: DataFrame, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one document of each component: that with the least id. Rows with a null id stay."""
    keep = near_duplicates(docs, radius, id_col, text_col).where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("__kept")).distinct()
    known = docs.join(keep, F.col(id_col) == F.col("__kept"), "left_semi")
    return known.unionByName(docs.where(F.col(id_col).isNull()))


def op4_simhash_bk_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


QUERIES = {"op4_simhash_bk_tree": op4_simhash_bk_tree}
