"""Language-model scores by context-tree weighting over binary-decomposed bytes.

Texts are coded as their lower-cased words, each followed by a space, and a line end at the end. A byte is eight
binary decisions; the context of a decision is the bits of its byte so far and up to `depth` bytes before it, across
word boundaries, back to the start of the text (older places hold a padding value). In every node of the context
tree, Krichevsky-Trofimov estimates from the counts of the training texts are mixed with what the longer contexts say:

    P(node) = 1/2 KT(node) + 1/2 product of P(child) over the children (leaf: KT alone)

The counts fix all block probabilities, so they are computed bottom-up in one go, and with them the mixed chance of
each next bit: w KT + (1 - w) deeper, w = KT / (KT + product of the children).

(context, byte) events are counted at every position: first within a chunk of the texts, where each is kept once, then
by bucket (a hash of the last four context bytes) for all chunks. Their scores go back to the chunks the same way (in
units of 2 ** -18; sums are double). Words are counted the same way.
The tree is cut by the last two context bytes: a task works through whole subtrees of the distinct events one lot
after another, and only the sums for the contexts of one byte and of none (at most 256 * 255 bit nodes, whatever the
corpus) pass through the driver.

A word model (add-0.1 unigram over words and document ends) gives the base score from the same counts.

Documents whose crc32 (id as text) is 0 modulo 10 are held out of the training counts. Defined results: null and
empty texts have the end token only; a null id belongs to training; repeated ids give one row each; without training
documents counts are 0 and every bit has chance 1/2; an empty table gives an empty result; only id and text columns
are read.
"""

from __future__ import annotations

import math
from collections import Counter
from zlib import crc32

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401 - pa.compute
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod10, give_back, shuffle_partitions, stored, table

DEPTH = 6
TOP = 2  # contexts of so many bytes and more stay within a task
SMOOTH = 0.1
CHUNK_BYTES = 16 << 20
BLOCK_BYTES = 4 << 20
BUCKETS = 256  # at least; four for each shuffle partition
UNIT = 1 << 18
MERGE_EVENTS = 4_000_000
LOT_EVENTS = 300_000
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def lgamma(x: np.ndarray) -> np.ndarray:
    """Log of the gamma function for x > 0 (Stirling's series behind a shift by 8)."""
    shift = np.zeros_like(x)
    small = x < 8
    y = x[small]
    prod = np.ones_like(y)
    for i in range(8):
        prod *= y + i
    shift[small] = np.log(prod)
    z = np.where(small, x + 8, x)
    r = 1 / (z * z)
    return (z - 0.5) * np.log(z) - z + 0.9189385332046727 + (1 / 12 - r * (1 / 360 - r * (1 / 1260 - r / 1680))) / z - shift


def log_kt(n0: np.ndarray, n1: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of a sequence with these counts."""
    return lgamma(n0 + 0.5) + lgamma(n1 + 0.5) - lgamma(n0 + n1 + 1.0) - math.log(math.pi)


def coded(text: bytes) -> bytes:
    """The bytes that are scored: lower-cased words, a space after each, a line end."""
    return b" ".join([*text.lower().split(), b"\n"])


def text_events(texts: list[bytes], depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """(event key of every byte, number of bytes per text) of coded texts.

    A key holds the context, last byte first, and the byte itself; contexts run from the text's start over word ends.
    """
    if depth > 6:
        raise ValueError("a key has room for six context bytes")
    pad = bytes(depth - 1) + b" "
    n = np.array([len(t) for t in texts], np.int64)
    data = np.frombuffer(b"".join([*(x for t in texts for x in (pad, t)), bytes(8)]), np.uint8)
    # eight bytes from each place on as one little-endian number: context bytes, oldest lowest, then the coded byte
    own = np.ndarray((len(data) - 8,), "<u8", data, 0, (1,))
    starts = np.ones(len(own), bool)  # but the last places of a text, whose coded byte is of the next one's padding
    starts[(np.cumsum(n + depth)[:, None] - np.arange(1, depth + 1)).ravel()] = False
    key = own[starts]
    key &= np.uint64((1 << 8 * depth) - 1)
    key <<= np.uint64(8)
    key |= data[depth : depth + len(own)][starts]
    return key.view(np.int64), n


def tree(key: np.ndarray, n: np.ndarray, depth: int = DEPTH, top: int = 1) -> tuple[np.ndarray, tuple[np.ndarray, ...]]:
    """Works through whole subtrees of contexts of `top` bytes. key: distinct, ascending; n: their counts.

    Returns each event's 8 mixed bit chances by contexts of `top` bytes and more, and for the bit nodes of the contexts
    that are one byte shorter (numbered context * 256 + bit node) the counts of zeros, of ones and the sum of the
    children's log probabilities.
    """
    p = np.zeros((len(key), 8))
    above: list[tuple[np.ndarray, ...]] = []
    below: list | None = None  # per bit: (an entry of each child node, log P of the child)
    entries, counts = key, n.astype(float)
    of_event = np.arange(len(key))
    for d in range(depth, top - 1, -1) if len(key) else ():
        if d < depth:
            up = (entries >> 16) << 8 | entries & 255
            entries, parent = np.unique(up, return_inverse=True)
            counts = np.bincount(parent, counts, len(entries))
            of_event = parent[of_event]
        own = []
        for j in range(8):
            node = entries >> (8 - j)
            lead = np.r_[True, node[1:] != node[:-1]]
            run = np.cumsum(lead) - 1
            bit = entries >> (7 - j) & 1
            n1 = np.bincount(run, counts * bit)
            n0 = np.bincount(run, counts * (1 - bit))
            kt = log_kt(n0, n1)
            chance = (np.where(bit, n1[run], n0[run]) + 0.5) / (n0 + n1 + 1.0)[run]
            if below is None:
                logp = kt
                p[:, j] = chance[of_event]
            else:
                child, child_logp = below[j]
                deeper = np.bincount(run[parent[child]], child_logp, len(kt))
                both = np.logaddexp(kt, deeper)
                logp = both - math.log(2)
                w = np.exp(kt - both)[run][of_event]
                p[:, j] = w * chance[of_event] + (1 - w) * p[:, j]
            own.append((np.flatnonzero(lead), logp))
            if d == top:
                above.append(((entries[lead] >> 16) << 8 | (1 << j) | (entries[lead] & 255) >> (8 - j), n0, n1, logp))
        below = own
    at, *rest = (np.concatenate(x) for x in zip(*above, strict=True)) if above else (np.zeros(0, np.int64), *[np.zeros(0)] * 3)
    names, inverse = np.unique(at, return_inverse=True)
    return p, (names, *(np.bincount(inverse, x, len(names)) for x in rest))


def top_mix(names: np.ndarray, n0: np.ndarray, n1: np.ndarray, deeper: np.ndarray, top: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """From the sums for the contexts of top - 1 bytes: per shorter context, longest first, (weight of its own
    estimate, its estimates of zero and one) for all 256 ** bytes * 256 bit nodes."""
    out = []
    for d in range(top - 1, -1, -1):
        size = 256 ** (d + 1)
        w, est = np.ones(size), np.full((size, 2), 0.5)
        kt = log_kt(n0, n1)
        both = np.logaddexp(kt, deeper)
        w[names] = np.exp(kt - both)
        est[names] = np.stack([(n0 + 0.5) / (n0 + n1 + 1), (n1 + 0.5) / (n0 + n1 + 1)], 1)
        out.append((w, est))
        if d:
            up = (names >> 16) << 8 | names & 255
            names, inverse = np.unique(up, return_inverse=True)
            n0, n1, deeper = (np.bincount(inverse, x, len(names)) for x in (n0, n1, both - math.log(2)))
    return out


def event_scores(key: np.ndarray, p: np.ndarray, mixes: list[tuple[np.ndarray, np.ndarray]], depth: int = DEPTH) -> np.ndarray:
    """log10 of each event's chance, all depths mixed."""
    sym = key & 255
    out = np.zeros(len(key))
    for j in range(8):
        node, bit = (1 << j) | sym >> (8 - j), sym >> (7 - j) & 1
        q = p[:, j]
        for d, (w, est) in zip(range(len(mixes) - 1, -1, -1), mixes, strict=True):
            at = (key >> 8 * (depth - d + 1)) << 8 | node
            q = w[at] * est[at, bit] + (1 - w[at]) * q
        out += np.log10(q)
    return out


def blocks(texts: list[bytes]):
    """Runs of texts of about BLOCK_BYTES: (first, after the last)."""
    at, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= BLOCK_BYTES:
            yield at, i + 1
            at, size = i + 1, 0
    if at < len(texts):
        yield at, len(texts)


def merged(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, and the sums of their counts."""
    if not keys:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    key, n = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(key, kind="stable")
    key, n = key[order], n[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
    return key[first], np.add.reduceat(n, first) if len(key) else n


def joined(key: np.ndarray, n: np.ndarray, more: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """merged() of two lots of distinct, ascending keys without sorting, which takes less memory; n is changed."""
    if not len(key):
        return more, m
    at = np.searchsorted(key, more)
    known = key[np.minimum(at, len(key) - 1)] == more
    n[at[known]] += m[known]
    at, more, m = at[~known], more[~known], m[~known]
    at += np.arange(len(at))
    old = np.ones(len(key) + len(at), bool)
    old[at] = False

    def woven(x, y):
        out = np.empty(len(old), x.dtype)
        out[old], out[at] = x, y
        return out

    return woven(key, more), woven(n, m)


def tallied(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, and how often each occurs."""
    key = np.sort(key)
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
    return key[first], np.diff(np.r_[first, len(key)])


class Lookup:
    """Values of distinct keys, found through a table of hash heads: all keys asked for must be there."""

    def __init__(self, key: np.ndarray, value: np.ndarray):
        self.shift = np.uint64(63 - max(1, len(key)).bit_length())
        h = self._hash(key).astype(np.uint32 if self.shift >= 32 else np.int64)
        order = np.argsort(h)
        self.key, self.value, h = key[order], value[order], h[order]
        del order
        # places of the first key of each hash, in steps that take little memory
        self.head = np.zeros((1 << int(64 - self.shift)) + 1, np.int32 if len(key) < 1 << 31 else np.int64)
        first = np.flatnonzero(np.r_[True, h[1:] != h[:-1]]) if len(h) else np.zeros(0, np.int64)
        self.head[h[first].astype(np.int64) + 1] = np.diff(np.r_[first, len(h)])
        np.cumsum(self.head, dtype=self.head.dtype, out=self.head)

    def _hash(self, key: np.ndarray) -> np.ndarray:
        return (key.view(np.uint64) * _MULTIPLIER >> self.shift).view(np.int64)

    def __getitem__(self, asked: np.ndarray) -> np.ndarray:
        at = self.head[self._hash(asked)]
        off = np.flatnonzero(self.key[at] != asked)
        while len(off):
            at[off] += 1
            off = off[self.key[at[off]] != asked[off]]
        return self.value[at]


def bucket_of(key: np.ndarray, buckets: int, depth: int = DEPTH) -> np.ndarray:
    """A bucket by the last four context bytes: common contexts spread, and keys of a bucket share their beginnings."""
    return ((key >> 8 * max(1, depth - 3)).view(np.uint64) * _MULTIPLIER >> np.uint64(33)).view(np.int64) % buckets


def packed(x: np.ndarray) -> bytes:
    """An int64 array by byte planes, compressed: neighbours of a sorted array share their upper bytes."""
    return len(x).to_bytes(8, "little") + pa.compress(np.ascontiguousarray(x.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes(), "zstd", asbytes=True)


def unpacked(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    planes = np.frombuffer(pa.decompress(b[8:], 8 * n, "zstd", asbytes=True), np.uint8).reshape(8, n)
    return np.ascontiguousarray(planes.T).view("<i8").ravel()


def packed_words(words: list[bytes]) -> bytes:
    """Words (without white space) as lines, compressed."""
    lines = b"\n".join(words)
    return len(lines).to_bytes(8, "little") + pa.compress(lines, "zstd", asbytes=True)


def unpacked_words(b: bytes) -> list[bytes]:
    return pa.decompress(b[8:], int.from_bytes(b[:8], "little"), "zstd", asbytes=True).split(b"\n")


def word_bucket(word: bytes, buckets: int) -> int:
    return crc32(word) % buckets


def fit_events(found: DataFrame, buckets: int, depth: int = DEPTH, top: int = TOP) -> DataFrame:
    """b, key, logp: every event of found (key, n) with its bucket, scored (in units) by the tree of the counts."""
    spark = found.sparkSession
    dealt = found.repartition(shuffle_partitions(spark), F.shiftright("key", 8 * (depth - top + 1))).sortWithinPartitions("key")

    def lots(batches):
        """(key, n) of whole subtrees, LOT_EVENTS or more at a time (one subtree may be more)."""
        keys, counts, size = [], [], 0
        for b in batches:
            keys.append(b.column(0).to_numpy())
            counts.append(b.column(1).to_numpy())
            size += b.num_rows
            if size >= LOT_EVENTS:
                key, n = np.concatenate(keys), np.concatenate(counts)
                own = key >> 8 * (depth - top + 1)
                cut = int(np.searchsorted(own, own[-1]))
                if cut:
                    yield key[:cut], n[:cut]
                keys, counts, size = [key[cut:]], [n[cut:]], len(key) - cut
        if size:
            yield np.concatenate(keys), np.concatenate(counts)

    def tops(batches):
        for key, n in lots(batches):
            rows = tree(key, n, depth, top)[1]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in rows], names=["node", "n0", "n1", "deeper"])

    total = dealt.mapInArrow(tops, "node long, n0 double, n1 double, deeper double").groupBy("node").agg(*[F.sum(c).alias(c) for c in ("n0", "n1", "deeper")]).toArrow()
    order = np.argsort(total.column("node").to_numpy())  # at most 256 ** (top - 1) * 255 rows
    mixes = spark.sparkContext.broadcast(top_mix(*[total.column(c).to_numpy()[order] for c in ("node", "n0", "n1", "deeper")], top))

    def scores(batches):
        for key, n in lots(batches):
            p, _ = tree(key, n, depth, top)
            logp = np.rint(event_scores(key, p, mixes.value, depth) * UNIT).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(bucket_of(key, buckets, depth)), pa.array(key), pa.array(logp)], names=["b", "key", "logp"])

    return stored(dealt.mapInArrow(scores, "b long, key long, logp int"), "ctw_scores")


_PIECES = pa.schema([("chunk", pa.int64()), ("kind", pa.string()), ("b", pa.int64()), ("items", pa.binary()), ("counts", pa.binary())])


def _rows(chunk: int, kind: str, b: list[int], items: list[bytes], counts: list[bytes]) -> pa.RecordBatch:
    cols = [[chunk] * len(b), [kind] * len(b), b, items, counts]
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _PIECES, strict=True)], schema=_PIECES)


def chunk_events(chunk: int, keys: list[np.ndarray], counts: list[np.ndarray], buckets: int, depth: int = DEPTH) -> pa.RecordBatch:
    """The distinct events of a chunk by bucket."""
    key, n = (keys[0], counts[0]) if len(keys) == 1 else merged(keys, counts)
    bucket = np.concatenate([np.zeros(0, np.min_scalar_type(buckets)), *(bucket_of(key[i : i + (1 << 20)], buckets, depth).astype(np.min_scalar_type(buckets)) for i in range(0, len(key), 1 << 20))])
    order = np.argsort(bucket, kind="stable")
    at = np.r_[0, np.cumsum(np.bincount(bucket, minlength=buckets))]
    own = [(i, order[at[i] : at[i + 1]]) for i in range(buckets) if at[i] < at[i + 1]]
    return _rows(chunk, "event", [i for i, _ in own], [packed(key[x]) for _, x in own], [packed(n[x]) for _, x in own])


def chunk_words(chunk: int, train: dict[bytes, int], buckets: int) -> pa.RecordBatch:
    """The distinct words of a chunk with their counts in its training texts, by bucket."""
    dealt: dict[int, list[bytes]] = {}
    for w in sorted(train):
        dealt.setdefault(word_bucket(w, buckets), []).append(w)
    return _rows(chunk, "word", list(dealt), [packed_words(x) for x in dealt.values()], [packed(np.array([train[w] for w in x])) for x in dealt.values()])


def gathered(rows: DataFrame, buckets: int, depth: int = DEPTH) -> DataFrame:
    """chunk, kind (event or word), b, items, counts of each chunk of rows (chunk, bytes, held_out), which come
    together and in order."""

    def run(batches):
        now, keys, counts, held_out, size, train = None, [], [], {False: [], True: []}, 0, Counter()

        def take():
            for held, texts in held_out.items():
                if texts:
                    key, n = tallied(text_events(texts, depth)[0])
                    texts.clear()
                    n *= not held
                    keys[:], counts[:] = ([x] for x in (joined(keys[0], counts[0], key, n) if keys else (key, n)))

        def out():
            take()
            if keys:
                yield chunk_events(now, keys, counts, buckets, depth)
                yield chunk_words(now, train, buckets)

        for b in few_rows(batches):
            for chunk, text, held in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if chunk != now:
                    yield from out()
                    now, keys[:], counts[:], size, train = chunk, [], [], 0, Counter()
                words = text.lower().split()
                if held:
                    for w in words:
                        train.setdefault(w, 0)
                else:
                    train.update(words)
                words.append(b"\n")
                held_out[held].append(b" ".join(words))
                size += len(text)
                if size >= BLOCK_BYTES:
                    take()
                    size = 0
        yield from out()
        keys.clear(), counts.clear(), train.clear()
        give_back()

    return rows.mapInArrow(run, "chunk long, kind string, b long, items binary, counts binary")


def word_counts(pieces: DataFrame) -> DataFrame:
    """chunk, b, c (packed counts over all chunks, in the order of the chunk's words); and for each bucket a row
    without chunk: n, the sum of its counts, and v, how many aren't 0."""

    def add(got: pa.Table) -> pa.Table:
        total: Counter = Counter()
        words = [unpacked_words(w.as_py()) for w in got.column("items")]
        for w, n in zip(words, got.column("counts"), strict=True):
            for x, k in zip(w, unpacked(n.as_py()).tolist(), strict=True):
                total[x] += k
        c = [packed(np.fromiter(map(total.__getitem__, w), np.int64, len(w))) for w in words]
        k = len(c)
        b = got.column("b")[0].as_py()
        cols = [[*got.column("chunk").to_pylist(), None], [b] * (k + 1), [*c, None], [None] * k + [sum(total.values())], [None] * k + [sum(x > 0 for x in total.values())]]
        return pa.table([pa.array(x, t) for x, t in zip(cols, (pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64()), strict=True)], names=["chunk", "b", "c", "n", "v"])

    return pieces.groupBy("b").applyInArrow(add, "chunk long, b long, c binary, n long, v long")


def all_counts(pieces: DataFrame) -> DataFrame:
    """key, n: events of all chunks (b, items, counts) with their counts in the training texts."""

    def add(got: pa.Table) -> pa.Table:
        keys, counts, size = [], [], 0
        for k, c in zip(got.column("items"), got.column("counts"), strict=True):
            keys.append(unpacked(k.as_py()))
            counts.append(unpacked(c.as_py()))
            size += len(keys[-1])
            if size > MERGE_EVENTS and size > 2 * len(keys[0]):
                key, n = merged(keys, counts)
                keys, counts, size = [key], [n], len(key)
        key, n = merged(keys, counts)
        return pa.table([pa.array(key), pa.array(n)], names=["key", "n"])

    return pieces.select("b", "items", "counts").groupBy("b").applyInArrow(add, "key long, n long")


def sent_back(pieces: DataFrame, events: DataFrame) -> DataFrame:
    """chunk, b, items, logp: each chunk's events with their scores in the same order."""

    def look(left: pa.Table, right: pa.Table) -> pa.Table:
        key, logp = right.column("key").to_numpy(), right.column("logp").to_numpy()
        order = np.argsort(key)
        key, logp = key[order], logp[order]
        found = [packed(-logp[np.searchsorted(key, unpacked(k.as_py()))]) for k in left.column("items")]
        return pa.table([left.column("chunk"), left.column("b"), left.column("items"), pa.array(found, pa.binary())], names=["chunk", "b", "items", "logp"])

    return pieces.select("chunk", "b", "items").groupBy("b").cogroup(events.groupBy("b")).applyInArrow(look, "chunk long, b long, items binary, logp binary")


def few_rows(batches):
    """The batches in parts, so that not all texts of a batch are held twice."""
    for b in batches:
        for i in range(0, b.num_rows, 500):
            yield b.slice(i, 500)


def text_scores(texts: list[bytes], found: Lookup, depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """(log10 chance, number of bytes) of each coded text."""
    total, size = [np.zeros(0)], [np.zeros(0, np.int64)]
    for i, j in blocks(texts):
        own, n = text_events(texts[i:j], depth)
        logp = np.concatenate([found[own[k : k + (1 << 18)]] for k in range(0, len(own), 1 << 18)])  # parts that stay in the cache
        total.append(np.add.reduceat(logp, np.cumsum(n) - n, dtype=np.int64) / -UNIT)
        size.append(n)
    return np.concatenate(total), np.concatenate(size)


def chunked(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """chunk, doc_id, bytes, held_out. Chunks follow the blocks of the files read, so counting needs no shuffle of
    texts; rows that don't come from files are dealt by hash."""
    spark = docs.sparkSession
    held = F.coalesce(crc_mod10(F.col(id_col).cast("long")) == 0, F.lit(False))
    cols = [F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).cast("binary").alias("bytes"), held.alias("held_out")]
    size = spark.conf.get("spark.sql.files.maxPartitionBytes", "128m").strip().lower()
    unit = {"b": 0, "k": 10, "m": 20, "g": 30}.get(size.rstrip("b")[-1:], 0)
    limit = int("".join(c for c in size if c.isdigit())) << unit
    own = F.pmod(F.xxhash64("doc_id"), F.lit(max(1, -(-limit // CHUNK_BYTES))))
    try:
        got = docs.select(*cols, F.xxhash64("_metadata.file_path", "_metadata.file_block_start").alias("block"))
        return got.select(F.xxhash64("block", own).alias("chunk"), "doc_id", "bytes", "held_out").sortWithinPartitions("chunk")
    except AnalysisException:  # no files below: there is no metadata column
        got = docs.select(*cols)
    n = max(1, -(-(got.agg(F.sum(F.octet_length("bytes"))).first()[0] or 0) // (2 * CHUNK_BYTES)))
    dealt = got.select(F.pmod(F.xxhash64("doc_id", "bytes"), F.lit(n)).alias("chunk"), "doc_id", "bytes", "held_out")
    return dealt.repartition(shuffle_partitions(spark), "chunk").sortWithinPartitions("chunk")


SCHEMA = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def scored(docs: DataFrame, depth: int = DEPTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Word-model and context-tree scores (log10) of every document."""
    rows = chunked(docs, id_col, text_col)
    buckets = max(BUCKETS, 4 * shuffle_partitions(docs.sparkSession))
    pieces = stored(gathered(rows.select("chunk", "bytes", "held_out"), buckets, depth), "ctw_chunks")
    kept = pieces.where("kind = 'event'")
    words = stored(word_counts(pieces.where("kind = 'word'").drop("kind")), "ctw_words")
    known = words.where("chunk is null").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("v"), F.lit(0)).alias("v")).first()
    ends = rows.where("not held_out").count()
    total, kinds = known["n"] + ends, known["v"] + (1 if ends else 0)
    back = sent_back(kept, fit_events(stored(all_counts(kept), "ctw_events"), buckets, depth))
    sent = words.where("chunk is not null").select("chunk", "b", "c").unionByName(back, allowMissingColumns=True)
    below = total + SMOOTH * (kinds + 1)

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        texts = left.column("bytes").to_pylist()
        seen: set[bytes] = set()
        for t in texts:  # split twice: the words of all texts at once are many times the texts
            seen.update(t.lower().split())
        dealt: dict[int, list[bytes]] = {}
        for w in sorted(seen):
            dealt.setdefault(word_bucket(w, buckets), []).append(w)
        of_words = right.filter(pa.compute.is_valid(right.column("c")))
        of_events = right.filter(pa.compute.is_valid(right.column("logp")))
        index: dict[bytes, int] = {}
        parts = [np.zeros(0, np.int64)]
        for b, c in zip(of_words.column("b").to_pylist(), of_words.column("c"), strict=True):
            index.update(zip(dealt.pop(b), range(len(index), len(seen))))
            parts.append(unpacked(c.as_py()))
        c = np.concatenate(parts)
        if dealt or len(c) != len(index):
            raise RuntimeError(f"a chunk has {len(seen)} words, {len(c)} counted")
        lb = np.log10((c + SMOOTH) / below)
        base_end = math.log10((ends + SMOOTH) / below)
        found = Lookup(np.concatenate([unpacked(k.as_py()) for k in of_events.column("items")]), np.concatenate([unpacked(x.as_py()).astype(np.int32) for x in of_events.column("logp")]))
        give_back()
        n, known_, base, total_logp, size = [], [], [], [], []
        for lo, hi in blocks(texts):
            split = [t.lower().split() for t in texts[lo:hi]]
            for t in split:
                at = np.fromiter(map(index.__getitem__, t), np.int64, len(t))
                n.append(len(t) + 1)
                known_.append(int((c[at] > 0).sum()) + (1 if ends else 0))
                base.append(float(lb[at].sum()) + base_end)
            logp, coded_bytes = text_scores([b" ".join([*t, b"\n"]) for t in split], found, depth)
            total_logp.append(logp)
            size.append(coded_bytes)
        score = np.concatenate(total_logp)
        bits = -score * math.log2(10) / np.concatenate(size)
        k = len(texts)
        del found, texts
        give_back()
        return pa.table(
            [left.column("doc_id"), left.column("held_out"), pa.array(n, pa.int64()), pa.array(known_, pa.int64()), pa.array([total] * k, pa.int64()), pa.array(base, pa.float64()), pa.array(score), pa.array(bits)],
            names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "bits_per_byte"],
        )

    return rows.groupBy("chunk").cogroup(sent.groupBy("chunk")).applyInArrow(score, SCHEMA)


def op5_context_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(table(spark, sf_dir, "documents"))


QUERIES = {"op5_context_tree": op5_context_tree}
