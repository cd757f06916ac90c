"""Repeated windows, removed wherever they stand, by a depth-limited radix sort of suffixes.

Tokens are bytes (a window is 400 of them) or words, then known by 64-bit hashes (a window is 50 of them; shorter
passages than the byte windows are found this way). Every token that lies in a `depth`-token string which also starts
anywhere else goes. Sorting all suffixes is not needed for that, only telling apart those that agree on `depth` tokens:

1. First digit. Of the k-token grams in a window the one with the least hash is the window's anchor, so equal windows
   have equal anchors at equal offsets. Neighbouring windows with the same anchor form one run; runs are dealt by the
   anchor's hash, and runs whose anchor occurs once are done (about 0.7 % of the positions are anchors).
2. A run whose whole text occurs again (hash of its text) is repeated as a whole; each such text is kept once.
3. Different runs of one anchor go on: their suffixes start in groups by offset and are refined by further digits,
   most significant first; groups of one drop out after each pass, and what is left after `depth` tokens is compared
   token by token. The groups that remain are exactly the repeated windows.

Anchors with over `crowd` different runs are split by the full window instead, with counts added up before the
shuffle, so that no group is gathered in one task.

A row is known by a 64-bit hash of its id and text, so equal rows share one key (and repeat each other). Hashes only
choose what to compare: whole runs are matched on 128 bits (text and anchor), windows of step 3 on their tokens.

Defined results: null text is no bytes; texts under `depth` bytes have no window and stay whole; repeated rows
remove each other; null ids keep their rows; an empty table gives an empty result; only id and text columns are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shuffle_partitions, stored, table

DEPTH = 400
GRAM = 96
WORD_DEPTH = 50
WORD_GRAM = 12
CROWD = 10_000
BROADCAST_BYTES = 32 << 20
CHUNK = 1 << 18
_POS = np.uint64((1 << 24) - 1)
_BASE = 0x9E3779B97F4A7C15 | 1


def word_hashes(text: bytes) -> bytes:
    """The 64-bit hashes of a text's words (between ASCII white space), 8 bytes each."""
    words = text.split()
    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words)).astype("<u8").tobytes()


@dataclass(frozen=True)
class Tokens:
    """How a text is seen: view gives its tokens one after another, `size` bytes each."""

    depth: int
    gram: int
    size: int = 1
    view: Callable[[bytes], bytes] = bytes

    def array(self, data: bytes) -> np.ndarray:
        return np.frombuffer(data, np.uint8 if self.size == 1 else "<u8")


BYTES = Tokens(DEPTH, GRAM)
WORDS = Tokens(WORD_DEPTH, WORD_GRAM, 8, word_hashes)

_TABLES: list[np.ndarray] = []


def _powers(n: int) -> list[np.ndarray]:
    """At least n powers of the odd base and of its inverse modulo 2**64, and a random value for each byte."""
    if not _TABLES or len(_TABLES[0]) < n:
        n = max(n, 3 * CHUNK)
        up, down = np.full(n, _BASE, np.uint64), np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        _TABLES[:] = [np.cumprod(up), np.cumprod(down), np.random.default_rng(20240101).integers(1, 1 << 63, 256, dtype=np.uint64)]
    return _TABLES


def _sums(data: np.ndarray) -> np.ndarray:
    """Prefix sums from which the hash of any stretch follows."""
    _, down, values = _powers(len(data))
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((values[data] if data.dtype == np.uint8 else _mix(data)) * down[: len(data)], out=out[1:])
    return out


def _stretch(sums: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    return (sums[hi] - sums[lo]) * _powers(len(sums))[0][lo]


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(29))


def runs(data: np.ndarray, valid: np.ndarray, depth: int, gram: int) -> tuple[np.ndarray, ...]:
    """Runs of windows with one anchor: (anchor hash, text hash, first start, last start, anchor position)."""
    n, w = len(data), depth - gram + 1
    sums = _sums(data)
    at = np.arange(n - gram + 1)
    h = _mix(_stretch(sums, at, at + gram))
    key = (h & ~_POS) | at.astype(np.uint64)
    pad = -len(key) % w + w
    key = np.concatenate([key, np.full(pad, 2**64 - 1, np.uint64)]).reshape(-1, w)
    fore = np.minimum.accumulate(key, axis=1).ravel()
    back = np.minimum.accumulate(key[:, ::-1], axis=1)[:, ::-1].ravel()
    m = len(valid)
    anchor = (np.minimum(back[:m], fore[w - 1 : m + w - 1]) & _POS).astype(np.int64)
    new = valid.copy()
    new[1:] &= ~valid[:-1] | (anchor[1:] != anchor[:-1])
    end = valid.copy()
    end[:-1] &= ~valid[1:] | (anchor[1:] != anchor[:-1])
    s, e = np.flatnonzero(new), np.flatnonzero(end)
    a = anchor[s]
    text = _mix(_stretch(sums, s, e + depth) + _mix((a - s).astype(np.uint64) << np.uint64(32) | (e - s).astype(np.uint64)))
    return h[a], text, s, e, a


def _pieces(texts: list[bytes], kind: Tokens):
    """(document, offset, tokens) so that each window start is in one piece; texts without a window are left out."""
    step = CHUNK // kind.size
    for i, t in enumerate(texts):
        for lo in range(0, len(t) // kind.size - kind.depth + 1, step):
            yield i, lo, t[lo * kind.size : (lo + step + kind.depth - 1) * kind.size]


def _packed(texts: list[bytes], kind: Tokens):
    """Pieces put together, about CHUNK bytes at a time."""
    held: list = []
    size = 0
    for p in _pieces(texts, kind):
        if held and size + len(p[2]) > 2 * CHUNK:
            yield held
            held, size = [], 0
        held.append(p)
        size += len(p[2])
    if held:
        yield held


def find_runs(docs: DataFrame, kind: Tokens) -> DataFrame:
    """core, wide, rid, s0, span, off for every run of every document (rid, bytes)."""
    depth = kind.depth

    def parts(b):
        """Slices of a batch of about a CHUNK of text, so that no more than that is viewed as tokens at once."""
        size = np.cumsum([x.as_buffer().size if x.is_valid else 0 for x in b.column(1)])
        cuts = np.flatnonzero(np.diff(size // CHUNK)) + 1
        return zip(np.r_[0, cuts].tolist(), np.r_[cuts, b.num_rows].tolist(), strict=True)

    def run(batches):
        for whole in batches:
            for first, last in parts(whole):
                b = whole.slice(first, last - first)
                texts, rids = [kind.view(t or b"") for t in b.column(1).to_pylist()], b.column(0).to_numpy()
                for held in _packed(texts, kind):
                    sizes = np.array([len(p[2]) for p in held]) // kind.size
                    starts = np.r_[0, np.cumsum(sizes)[:-1]]
                    data = kind.array(b"".join(p[2] for p in held))
                    valid = np.zeros(len(data) - depth + 1, bool)
                    for lo, n in zip(starts, sizes, strict=True):
                        valid[lo : lo + n - depth + 1] = True
                    core, text, s, e, a = runs(data, valid, depth, kind.gram)
                    own = np.searchsorted(starts, s, "right") - 1
                    shift = np.array([p[1] for p in held])[own] - starts[own]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(core.view(np.int64)),
                            pa.array(text.view(np.int64)),
                            pa.array(rids[np.array([p[0] for p in held])[own]]),
                            pa.array((s + shift).astype(np.int64)),
                            pa.array((e - s).astype(np.int16)),
                            pa.array((a - s).astype(np.int16)),
                        ],
                        names=["core", "wide", "rid", "s0", "span", "off"],
                    )

    return docs.select("rid", "bytes").mapInArrow(run, "core long, wide long, rid long, s0 long, span short, off short")


def radix_repeated(texts: list[bytes], group: np.ndarray, off: np.ndarray, span: np.ndarray, kind: Tokens) -> list[np.ndarray]:
    """For each run (its text, group of equal anchors, anchor offset, last start): the starts whose window occurs in
    another run of the group too."""
    depth = kind.depth
    digits = -(-depth // 4)
    sizes = np.array([len(t) for t in texts]) // kind.size
    base = np.r_[0, np.cumsum(sizes)[:-1]]
    data = kind.array(b"".join(texts))
    n = span.astype(np.int64) + 1
    owner = np.repeat(np.arange(len(texts)), n)
    start = np.arange(int(n.sum())) - np.repeat(np.r_[0, np.cumsum(n)[:-1]], n)
    at = base[owner] + start
    bucket = group[owner].astype(np.int64) * (1 << 16) + (off[owner].astype(np.int64) - start + (1 << 15))
    live = np.arange(len(owner))
    sums = _sums(data)
    passes = [None, *[(lo, min(lo + digits, depth)) for lo in range(0, depth, digits)]]
    for digit in passes:  # the first pass deals by group and offset, each other one by the next digit
        if digit is None:
            key = bucket
        else:
            h = _stretch(sums, at[live] + digit[0], at[live] + digit[1])
            key = _mix(h ^ _mix(bucket.astype(np.uint64))).view(np.int64)
        order = np.argsort(key, kind="stable")
        k = key[order]
        lead = np.r_[True, k[1:] != k[:-1]] if len(k) else np.zeros(0, bool)
        ids = np.cumsum(lead) - 1
        keep = np.bincount(ids)[ids] > 1 if len(ids) else lead
        live, bucket = live[order[keep]], ids[keep]
    if len(live):  # token by token against the first of each group
        first = np.r_[True, bucket[1:] != bucket[:-1]]
        head = np.flatnonzero(first)[np.cumsum(first) - 1]
        same = np.ones(len(live), bool)
        window = np.lib.stride_tricks.sliding_window_view(data, depth)
        for lo in range(0, len(live), 20_000):
            same[lo : lo + 20_000] = (window[at[live[lo : lo + 20_000]]] == window[at[live[head[lo : lo + 20_000]]]]).all(1)
        for g in np.unique(bucket[~same]):  # equal hashes, different tokens
            own = np.flatnonzero(bucket == g)
            _, inv, cnt = np.unique([window[at[live[i]]].tobytes() for i in own], return_inverse=True, return_counts=True)
            same[own] = cnt[inv] > 1
        live = np.sort(live[same])
    cut = np.searchsorted(owner[live], np.arange(1, len(texts)))
    return [start[x] for x in np.split(live, cut)]


def _intervals(starts: np.ndarray, depth: int) -> list[tuple[int, int]]:
    if not len(starts):
        return []
    brk = np.flatnonzero(np.diff(starts) > 1)
    lo, hi = starts[np.r_[0, brk + 1]], starts[np.r_[brk, len(starts) - 1]] + depth
    return list(zip(lo.tolist(), hi.tolist(), strict=True))


def merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Disjoint spans, in order, that cover what the given ones cover."""
    out: list[list[int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _fits(df: DataFrame, array: str, element: int) -> DataFrame:
    """A stored df for a join: broadcast if its rows and the elements of its array column are counted to be within the
    bound, else left to a shuffle."""
    rows, elements = df.agg(F.count("*"), F.coalesce(F.sum(F.size(array)), F.lit(0))).first()
    return F.broadcast(df) if 64 * rows + element * elements <= BROADCAST_BYTES else df


def sorted_out(docs: DataFrame, kind: Tokens, crowd: int) -> tuple[DataFrame, DataFrame]:
    """(rid, s, e) of the runs that occur again as a whole; rid, asked: the places of the runs to be compared further."""
    spark = docs.sparkSession
    marks = stored(find_runs(docs, kind), "runs")
    twice = marks.groupBy("core").agg(F.count("*").alias("n"), (F.min("wide") != F.max("wide")).alias("mixed")).where("n > 1").drop("n")
    # stored, so that the join is between plain exchanges, whose skewed partitions Spark splits; then dealt by place, so
    # that the copies of a hot run don't stay in the few tasks where they met
    again = marks.join(stored(twice, "runs_twice"), "core").repartition(shuffle_partitions(spark), "rid", "s0")
    again = stored(again, "runs_again")
    texts = stored(again.groupBy("core", "wide", "mixed").agg(F.count("*").alias("n"), F.min(F.struct("rid", "s0", "span", "off")).alias("one")), "run_texts")
    whole = again.join(texts.where("n > 1").select("core", "wide"), ["core", "wide"]).select("rid", F.col("s0").alias("s"), (F.col("s0") + F.col("span") + kind.depth).alias("e"))

    mixed = texts.where("mixed").select("core", "n", "one.*")
    crowds = mixed.groupBy("core").count().where(F.col("count") > crowd).select("core", F.lit(True).alias("crowded"))
    asked = mixed.join(crowds, "core", "left").groupBy("rid").agg(F.collect_list(F.struct("core", "n", "s0", "span", "off", F.coalesce("crowded", F.lit(False)).alias("crowded"))).alias("asked"))
    return whole, asked  # of one document each


def repeated_spans(docs: DataFrame, kinds: tuple[Tokens, ...] = (BYTES,), crowd: int = CROWD) -> list[DataFrame]:
    """For each kind of token: rid, spans (disjoint arrays of start and end, in tokens) of the rows (rid, bytes) that have
    repeated windows. The texts meet the places asked for, of all kinds, in one shuffle."""
    found = [sorted_out(docs, kind, crowd) for kind in kinds]
    asked = reduce(DataFrame.unionByName, [a.withColumn("kind", F.lit(i)) for i, (_, a) in enumerate(found)])

    def fetch(batches):
        for b in batches:
            rows, size = [], 0
            for i in range(b.num_rows):
                rid, text, asked, k = (c[i].as_py() for c in b.columns)
                kind = kinds[k]
                text = kind.view(text)
                for q in asked:
                    rows.append((k, q["core"], q["n"], rid, q["s0"], q["span"], q["off"], q["crowded"], text[q["s0"] * kind.size : (q["s0"] + q["span"] + kind.depth) * kind.size]))
                    size += len(rows[-1][-1])
                if size > 4 * CHUNK or rows and i + 1 == b.num_rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(map(list, zip(*rows, strict=True)), _PIECE.types, strict=True)], schema=_PIECE)
                    rows, size = [], 0

    # repeated rows come twice here; their texts are resolved as wholes already, so that changes nothing
    cut = docs.join(asked.hint("merge"), "rid").select("rid", "bytes", "asked", "kind").mapInArrow(fetch, "kind int, core long, n long, rid long, s0 long, span short, off short, crowded boolean, piece binary")
    cut = stored(cut, "run_pieces")
    return [_spans(cut.where(F.col("kind") == i).drop("kind"), whole, kind) for i, (kind, (whole, _)) in enumerate(zip(kinds, found, strict=True))]


def _spans(cut: DataFrame, whole: DataFrame, kind: Tokens) -> DataFrame:
    """Spans of one kind from the pieces to be compared and the runs resolved as wholes."""
    spark, depth = cut.sparkSession, kind.depth

    def compare(batches):
        held: list[dict] = []
        size = 0

        def out(rows):
            core = np.array([r["core"] for r in rows])
            _, group = np.unique(core, return_inverse=True)
            found = radix_repeated([r["piece"] for r in rows], group, np.array([r["off"] for r in rows]), np.array([r["span"] for r in rows]), kind)
            got = [(r["rid"], r["s0"] + lo, r["s0"] + hi) for r, s in zip(rows, found, strict=True) if r["n"] == 1 for lo, hi in _intervals(s, depth)]
            return pa.RecordBatch.from_arrays([pa.array([g[i] for g in got], pa.int64()) for i in range(3)], names=["rid", "s", "e"])

        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                held += part.to_pylist()
                size += part.nbytes
                if size > CHUNK:  # the last core may go on
                    last = held[-1]["core"]
                    keep = next((i for i in range(len(held) - 1, -1, -1) if held[i]["core"] != last), -1) + 1
                    if keep:
                        yield from (out(x) for x in _by_size(held[:keep]))
                        held = held[keep:]
                    size = sum(len(r["piece"]) for r in held)
        if held:
            yield from (out(x) for x in _by_size(held))

    n = shuffle_partitions(spark)
    plain = cut.where("not crowded").repartition(n, "core").sortWithinPartitions("core").select("core", "n", "rid", "s0", "span", "off", "piece").mapInArrow(compare, "rid long, s long, e long")

    def windows(batches):
        for b in batches:
            for r in b.to_pylist():
                data = kind.array(r["piece"])
                sums = _sums(data)
                s = np.arange(r["span"] + 1)
                h, g = _mix(_stretch(sums, s, s + depth)), _mix(_stretch(sums, s, s + depth // 2) ^ np.uint64(0x5851F42D4C957F2D))
                k = len(s)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(g.view(np.int64)), pa.array(np.full(k, r["rid"])), pa.array(s + r["s0"]), pa.array(np.full(k, r["n"]))], names=["h", "g", "rid", "s", "n"])

    dense = cut.where("crowded").select("rid", "n", "s0", "span", "piece").mapInArrow(windows, "h long, g long, rid long, s long, n long")
    many = dense.groupBy("h", "g").agg(F.count("*").alias("c")).where("c > 1").drop("c")
    dense = dense.where("n = 1").join(many, ["h", "g"]).select("rid", "s", (F.col("s") + depth).alias("e"))

    def joined(batches):
        for b in batches:
            spans = [[{"s": s, "e": e} for s, e in merge([(x["s"], x["e"]) for x in got])] for got in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(spans, pa.list_(pa.struct([("s", pa.int64()), ("e", pa.int64())])))], names=["rid", "spans"])

    every = whole.unionByName(plain).unionByName(dense).groupBy("rid").agg(F.collect_set(F.struct("s", "e")).alias("spans"))  # of one document each
    return stored(every.mapInArrow(joined, "rid long, spans array<struct<s:long,e:long>>"), "run_spans")


_PIECE = pa.schema([("kind", pa.int32()), ("core", pa.int64()), ("n", pa.int64()), ("rid", pa.int64()), ("s0", pa.int64()), ("span", pa.int16()), ("off", pa.int16()), ("crowded", pa.bool_()), ("piece", pa.binary())])


def _by_size(rows: list[dict]) -> list[list[dict]]:
    """Rows of whole cores in lots of at most twice CHUNK bytes (one core may be more)."""
    out: list[list[dict]] = [[]]
    size = 0
    for i, r in enumerate(rows):
        if size > CHUNK and rows[i - 1]["core"] != r["core"]:
            out.append([])
            size = 0
        out[-1].append(r)
        size += len(r["piece"])
    return out


def row_key(id_col: str, text_col: str) -> Column:
    return F.xxhash64(F.coalesce(F.col(id_col).cast("string"), F.lit("null")), F.coalesce(F.col(text_col), F.lit("")))


def cut_out(text: bytes, spans: list[tuple[int, int]]) -> bytes:
    out, at = [], 0
    for s, e in spans:
        out.append(text[at:s])
        at = e
    return b"".join([*out, text[at:]])


SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_words long, n_words_repeated long, n_word_spans long"


def removed(docs: DataFrame, kind: Tokens = BYTES, words: Tokens = WORDS, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD) -> DataFrame:
    """Per document: bytes, bytes and spans removed, digest of what is left; words, and how many of them and how many
    runs of them lie in repeated passages of words (these are reported, not removed)."""
    keyed = docs.select(F.col(id_col).cast("long").alias("doc_id"), row_key(id_col, text_col).alias("rid"), F.coalesce(F.col(text_col), F.lit("")).cast("binary").alias("bytes"))
    spans, passages = repeated_spans(keyed, (kind, words), crowd)
    passages = passages.withColumnRenamed("spans", "passages")

    def run(batches):
        for b in batches:
            ids, texts, *both = (c.to_pylist() for c in b.columns)
            spans, passages = ([[(x["s"], x["e"]) for x in s or ()] for s in c] for c in both)
            digest = [hashlib.sha256(cut_out(t, s)).hexdigest() for t, s in zip(texts, spans, strict=True)]
            covered = [[sum(e - a for a, e in s) for s in c] for c in (spans, passages)]
            columns = [ids, list(map(len, texts)), covered[0], list(map(len, spans)), digest, [len(t.split()) for t in texts], covered[1], list(map(len, passages))]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.string() if c is digest else pa.int64()) for c in columns], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_words", "n_words_repeated", "n_word_spans"])

    joined = keyed.join(_fits(spans, "spans", 24), "rid", "left").join(_fits(passages, "passages", 24), "rid", "left")
    return joined.select("doc_id", "bytes", "spans", "passages").mapInArrow(run, SCHEMA)


def op6_suffix_radix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return removed(table(spark, sf_dir, "documents"))


QUERIES = {"op6_suffix_radix": op6_suffix_radix}
