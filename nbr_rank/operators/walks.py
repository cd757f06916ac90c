"""Random walks with deterministic draws: seed, start, number and step of a walk fix its path, whatever the plan.

Two plans give equal paths: joins with the chunked adjacency (any size), and a numpy kernel over broadcast arrays
where the graph's checked size allows it.

At a node without out-neighbours a walk stops (absorb) or ends without a stop (restart): what a restart at the source
would add is the same again, so scores under that policy are those of the walks that stop, divided by their share. So
walks can be shared between sources, which a walk that knew its source could not.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..session import stored
from .graph import CHUNK, Graph

STEPS_PER_JOB = 8
AT_ONCE = 1 << 19  # walks of a task at once
_P = [np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5)]


def unit(cfg: RankConfig, start: Column, idx: Column, draw: Column) -> Column:
    """A number in [0, 1) from the seed and three longs."""
    if cfg.rng == "md5":
        h = F.md5(F.concat_ws("|", F.lit(str(cfg.seed)), start.cast("string"), idx.cast("string"), draw.cast("string")))
        return F.conv(F.substring(h, 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    return F.shiftrightunsigned(F.xxhash64(F.lit(cfg.seed).cast("long"), start.cast("long"), idx.cast("long"), draw.cast("long")), 11).cast("double") / F.lit(float(1 << 53))


def _rotl(x, r):
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


def hash_long(value: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """XXH64 of one long, as Spark chains it over columns."""
    h = seed + _P[4] + np.uint64(8)
    h = _rotl(h ^ (_rotl(value * _P[1], 31) * _P[0]), 27) * _P[0] + _P[3]
    h = (h ^ (h >> np.uint64(33))) * _P[1]
    h = (h ^ (h >> np.uint64(29))) * _P[2]
    return h ^ (h >> np.uint64(32))


def units(cfg_rng: str, seed: int, start: np.ndarray, idx: np.ndarray, draw: int) -> np.ndarray:
    """unit() in numpy."""
    return Draws(cfg_rng, seed, start, idx)(np.arange(len(start)), draw)


class Draws:
    """unit() in numpy for given walks: what all draws of a walk have in common is hashed (xxhash) or written out (md5)
    once."""

    def __init__(self, rng: str, seed: int, start: np.ndarray, idx: np.ndarray):
        if rng == "md5":
            text = _prefixes(seed, start, idx)
            self.size = np.strings.str_len(text).astype(np.uint32)
            self.longest = int(self.size.max()) if len(text) else 0
            wide = text.astype(f"S{4 * min(14, self.longest // 4 + 3)}")  # room for the tail
            self.words, self.text = wide.view("<u4").reshape(len(text), -1).T.copy(), text
        else:
            with np.errstate(over="ignore"):
                self.words, self.chain = None, np.full(len(start), 42, np.uint64)
                for v in (np.full(len(start), seed, np.int64), start, idx):
                    self.chain = hash_long(v.astype(np.int64).view(np.uint64), self.chain)

    def __call__(self, live: np.ndarray, draw: int) -> np.ndarray:
        """A number in [0, 1) for each of the walks at places live."""
        if self.words is None:
            with np.errstate(over="ignore"):
                h = hash_long(np.full(len(live), draw, np.int64).view(np.uint64), self.chain[live])
            return (h >> np.uint64(11)).astype(float) / float(1 << 53)
        tail = str(draw).encode()
        if len(live) < MD5_FEW or self.longest + len(tail) > 55:  # more than one block
            return np.array([int(hashlib.md5(t + tail).hexdigest()[:8], 16) for t in self.text[live].tolist()], float) / 4294967296.0
        out = np.empty(len(live))
        for lo in range(0, len(live), MD5_AT_ONCE):
            part = live[lo : lo + MD5_AT_ONCE]
            out[lo : lo + MD5_AT_ONCE] = _md5_first(self.words[:, part], self.size[part], tail)
        return out / 4294967296.0


def _prefixes(seed: int, start: np.ndarray, idx: np.ndarray) -> np.ndarray:
    """'seed|start|idx|' as bytes. Numbers are written once a run of equal starts, and once a walk number of a dense range."""

    def text(v):
        t = v.astype("S")
        return t.astype(f"S{max(1, int(np.strings.str_len(t).max()))}") if len(t) else t

    if not len(start):
        return np.empty(0, "S4")
    first = np.flatnonzero(np.r_[True, start[1:] != start[:-1]])
    head = np.strings.add(np.strings.add(f"{seed}|".encode(), text(start[first])), b"|")
    lo, hi = int(idx.min()), int(idx.max())
    known, which = (np.arange(lo, hi + 1), idx - lo) if hi - lo <= 4 * len(idx) else np.unique(idx, return_inverse=True)
    return np.strings.add(np.repeat(head, np.diff(np.r_[first, len(start)])), np.strings.add(text(known), b"|")[which])


MD5_FEW = 256  # for so many the library is quicker
MD5_AT_ONCE = 1 << 13  # so that what is worked on stays in the cache of a core
_SINES = [int(abs(math.sin(i + 1)) * (1 << 32)) & 0xFFFFFFFF for i in range(64)]
_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))


def _md5_first(words: np.ndarray, size: np.ndarray, tail: bytes) -> np.ndarray:
    """The first 32 bits of the md5 of texts of one block: `size` bytes in words (row j: the j-th four bytes of each), and
    a tail that all have. These bits are the first register's, whose last change is in step 60."""
    for n in np.flatnonzero(np.bincount(size)):
        at = size == n
        for k, byte in enumerate(tail + b"\x80", int(n)):
            words[k // 4, at] |= np.uint32(byte << 8 * (k % 4))
    bits = np.uint32(8) * (size + np.uint32(len(tail)))
    a, b, c, d = (np.full(words.shape[1], x, np.uint32) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476))
    f = np.empty_like(a)
    for i in range(61):
        kind = i // 16
        j = (i, 5 * i + 1, 3 * i + 5, 7 * i)[kind] % 16
        if kind == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif kind == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif kind == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
        a += f
        a += np.uint32(_SINES[i])
        if j < len(words):
            a += words[j]
        elif j == 14:
            a += bits
        turn = _TURNS[kind][i % 4]
        np.left_shift(a, np.uint32(turn), out=f)
        a >>= np.uint32(32 - turn)
        a |= f
        a += b
        a, b, c, d = d, a, b, c
    return (b + np.uint32(0x67452301)).byteswap()


def pair_hashes(seed: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The first 32 bits of the md5 of 'seed|a|b'."""
    out = np.empty(len(a), np.uint32)
    for lo in range(0, len(a), MD5_AT_ONCE):
        text = np.strings.add(np.strings.add(f"{seed}|".encode(), a[lo : lo + MD5_AT_ONCE].astype("S")), b"|")
        text = np.strings.add(text, b[lo : lo + MD5_AT_ONCE].astype("S"))
        size = np.strings.str_len(text).astype(np.uint32)
        longest = int(size.max())
        if longest > 55:
            out[lo : lo + MD5_AT_ONCE] = [int(hashlib.md5(t).hexdigest()[:8], 16) for t in text.tolist()]
            continue
        wide = text.astype(f"S{4 * (longest // 4 + 1)}")
        out[lo : lo + MD5_AT_ONCE] = _md5_first(wide.view("<u4").reshape(len(text), -1).T.copy(), size, b"")
    return out


class Packed:
    """Positions below 2^24 - 1 in arrays of two bytes, and of a third one where more than 65,535 are told apart. The
    highest number stands for none (-1)."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray | None):
        self.lo, self.hi = lo, hi

    @classmethod
    def empty(cls, size: int, n: int) -> "Packed":
        return cls(np.zeros(size, np.uint16), np.zeros(size, np.uint8) if n > 0xFFFF else None)

    @staticmethod
    def bytes_of(at: np.ndarray) -> tuple[bytes, bytes]:
        return (at & 0xFFFF).astype(np.uint16).tobytes(), ((at >> 16) & 0xFF).astype(np.uint8).tobytes()

    def put(self, begin: np.ndarray, sizes: np.ndarray, lo: bytes, hi: bytes) -> None:
        """Runs of the given sizes to the places where they begin."""
        at = runs(begin, sizes)
        self.lo[at] = np.frombuffer(lo, np.uint16)
        if self.hi is not None:
            self.hi[at] = np.frombuffer(hi, np.uint8)

    def at(self, i) -> np.ndarray:
        if self.hi is None:
            return self.lo[i].astype(np.int64)
        x = self.hi[i].astype(np.int64)
        x <<= 16
        x |= self.lo[i]
        return x

    @property
    def none(self) -> int:
        return 0xFFFF if self.hi is None else 0xFFFFFF


def runs(begin: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """begin[0], begin[0] + 1, ... for sizes[0] places, then those from begin[1], and so on."""
    ends = np.cumsum(sizes)
    at = np.repeat(begin - (ends - sizes), sizes)
    at += np.arange(len(at))
    return at


class Csr:
    """A graph in arrays: sorted ids, offsets, neighbour positions (packed) in ascending order of id."""

    def __init__(self, ids: np.ndarray, offset: np.ndarray, lo: np.ndarray, hi: np.ndarray | None = None):
        self.ids, self.offset, self.to = ids, offset, Packed(lo, hi)
        self.deg = np.diff(offset)

    @property
    def nbr(self) -> np.ndarray:
        """All neighbour positions at eight bytes each, for small graphs."""
        return self.to.at(slice(None))

    @classmethod
    def of(cls, g: Graph) -> "Csr":
        """Collects a graph whose size has been checked (Graph.packed): tasks pack the neighbours, the driver takes one
        partition of them after the other."""
        if not (g.small or g.packed):
            raise ValueError("the graph is over the broadcast bound; use the relational plan")
        t = g.nodes.select("id", "deg").toArrow()
        order = np.argsort(t.column("id").to_numpy())
        ids = t.column("id").to_numpy()[order]
        offset = np.r_[0, np.cumsum(t.column("deg").to_numpy()[order], dtype=np.int64)].astype(np.int64)
        known = g.edges.sparkSession.sparkContext.broadcast((ids, offset))

        def pack(batches):
            ids, offset = known.value
            last, done = -1, 0  # the position of the source that the batch before ended in, and how many of its arcs came
            for b in batches:
                own = np.searchsorted(ids, b.column(0).to_numpy())
                if not len(own):
                    continue
                first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
                sizes = np.diff(np.r_[first, len(own)])
                begin = offset[own[first]]
                if own[0] == last:
                    begin[0] += done
                done = sizes[-1] + (done if len(first) == 1 and own[0] == last else 0)
                last = own[-1]
                lo, hi = Packed.bytes_of(np.searchsorted(ids, b.column(1).to_numpy()))
                yield pa.RecordBatch.from_pylist([{"begin": begin.tobytes(), "sizes": sizes.astype(np.int64).tobytes(), "lo": lo, "hi": hi}], PACKED)

        to = Packed.empty(int(offset[-1]), len(ids))
        dealt = stored(g.edges.repartition("src").sortWithinPartitions("src", "dst").mapInArrow(pack, "begin binary, sizes binary, lo binary, hi binary"), "packed")
        for r in dealt.toLocalIterator():
            to.put(np.frombuffer(r["begin"], np.int64), np.frombuffer(r["sizes"], np.int64), r["lo"], r["hi"])
        known.destroy()
        return cls(ids, offset, to.lo, to.hi)

    def parts(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]:
        return self.ids, self.offset, self.to.lo, self.to.hi


PACKED = pa.schema([("begin", pa.binary()), ("sizes", pa.binary()), ("lo", pa.binary()), ("hi", pa.binary())])


def shared(g: Graph):
    """The broadcast arrays of a graph, made once."""
    if g.arrays is None:
        g.arrays = g.edges.sparkSession.sparkContext.broadcast(Csr.of(g).parts())
    return g.arrays


def walk(csr: Csr, cfg: tuple[float, int, str, str], start: np.ndarray, idx: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(stop positions or -1, steps) of walks. cfg: alpha, seed, rng, dangling; start holds ids."""
    alpha, seed, rng, dangling = cfg
    cur = np.searchsorted(csr.ids, start)
    steps = np.zeros(len(cur), np.int64)
    draws = Draws(rng, seed, start, idx)
    live = np.arange(len(cur))
    step = 0
    while len(live):
        stay = draws(live, 2 * step) < alpha
        stuck = csr.deg[cur[live]] == 0
        if dangling == "absorb":
            stay |= stuck
        live, stuck = live[~stay], stuck[~stay]
        cur[live[stuck]] = -1
        live = live[~stuck]
        if not len(live):
            break
        u = draws(live, 2 * step + 1)
        at = cur[live]
        pick = np.minimum(csr.offset[at] + np.floor(u * csr.deg[at]).astype(np.int64), max(len(csr.to.lo) - 1, 0))
        cur[live] = csr.to.at(pick)
        steps[live] += 1
        step += 1
    return cur, steps


def tasks(g: Graph) -> int:
    """A few tasks a core, fewer for small graphs."""
    return max(1, min(8 * g.edges.sparkSession.sparkContext.defaultParallelism, g.n // 500))


def pieces(lo: np.ndarray, hi: np.ndarray, most: int):
    """(rows, lo, hi) of ranges, cut so that no piece has more than `most` numbers."""
    ends = np.cumsum(hi - lo)
    begin = ends - (hi - lo)
    for t in range(0, int(ends[-1]) if len(ends) else 0, most):
        at = np.arange(np.searchsorted(ends, t, "right"), np.searchsorted(begin, t + most))
        yield at, lo[at] + np.maximum(t - begin[at], 0), np.minimum(lo[at] + t + most - begin[at], hi[at])


def _walked(need: DataFrame, g: Graph, cfg: RankConfig, by: list[str], give, schema: str) -> DataFrame:
    """give(csr, columns by, idx, stop, steps) for the walks of need, which a task numbers itself, some at once."""
    arrays, how = shared(g), (cfg.alpha, cfg.seed, cfg.rng, cfg.dangling)

    def run(batches):
        csr = Csr(*arrays.value)
        for b in batches:
            *ids, lo, hi = (c.to_numpy() for c in b.columns)
            for at, low, high in pieces(lo, hi, AT_ONCE):
                n = high - low
                own, idx = [np.repeat(c[at], n) for c in ids], runs(low, n)
                yield give(csr, own, idx, *walk(csr, how, own[-1], idx))

    ranges = need.where("hi > lo").select(*by, *[F.col(c).cast("long").alias(c) for c in ("lo", "hi")])
    return ranges.repartition(tasks(g), "start").mapInArrow(run, schema)


def simulate(need: DataFrame, g: Graph, cfg: RankConfig, plan: str | None = None) -> DataFrame:
    """start, idx, stop, steps for walks of need(start, lo, hi): those numbered lo to hi - 1 of each start. A column src
    of need is carried along. stop is null where a walk ended at a node without out-neighbours under 'restart'."""
    g.check(cfg)
    plan = plan or ("kernel" if g.packed else "relational")
    by = ["src"] if "src" in need.columns else []
    if plan == "kernel":

        def rows(csr, ids, idx, stop, steps):
            return pa.RecordBatch.from_arrays([*map(pa.array, (*ids, idx)), pa.array(csr.ids[stop], mask=stop < 0), pa.array(steps)], names=[*by, "start", "idx", "stop", "steps"])

        return _walked(need, g, cfg, [*by, "start"], rows, ("src long, " if by else "") + "start long, idx long, stop long, steps long")
    tokens = need.where("hi > lo").select(*by, "start", F.explode(F.sequence(F.col("lo"), F.col("hi") - 1)).alias("idx"))
    adj = F.broadcast(g.adjacency) if g.small else g.adjacency
    deg = g.nodes.select(F.col("id").alias("start"), F.col("deg"))
    live = tokens.join(deg, "start").select(*by, "start", F.col("idx").cast("long").alias("idx"), F.col("start").alias("cur"), "deg", F.lit(0).cast("long").alias("steps"), F.lit(True).alias("alive"))
    done = None
    step = 0
    while True:
        for _ in range(STEPS_PER_JOB):
            stay = unit(cfg, F.col("start"), F.col("idx"), F.lit(2 * step)) < cfg.alpha
            if cfg.dangling == "absorb":
                stay = stay | (F.col("deg") == 0)
            at = F.floor(unit(cfg, F.col("start"), F.col("idx"), F.lit(2 * step + 1)) * F.col("deg")).cast("long")
            s = live.withColumn("alive", F.col("alive") & ~stay).withColumn("at", at)
            s = s.withColumn("lost", F.col("alive") & (F.col("deg") == 0)).withColumn("alive", F.col("alive") & ~F.col("lost")).withColumn("key", F.when(F.col("alive"), F.col("cur")))
            s = s.join(adj, (F.col("key") == F.col("id")) & (F.floor(F.col("at") / CHUNK).cast("int") == F.col("chunk")), "left")
            to = F.get("nbrs", (F.col("at") % CHUNK).cast("int"))
            live = s.select(
                *by, "start", "idx",
                F.when(~F.col("lost"), F.coalesce(to["dst"], F.col("cur"))).alias("cur"),
                F.coalesce(to["deg"], F.col("deg")).alias("deg"),
                (F.col("steps") + F.col("alive").cast("long")).alias("steps"), "alive",
            )
            step += 1
        live = stored(live, "walks")
        ended = live.where("not alive").select(*by, "start", "idx", F.col("cur").alias("stop"), "steps")
        done = ended if done is None else done.unionByName(ended)
        live = live.where("alive")
        if not live.limit(1).count():
            return done


def lengths(need: DataFrame, g: Graph, cfg: RankConfig, plan: str | None = None) -> DataFrame:
    """steps, n_walks of the walks of need; in the kernel plan they are counted where they are drawn."""
    g.check(cfg)
    if (plan or ("kernel" if g.packed else "relational")) == "relational":
        return simulate(need, g, cfg, "relational").groupBy("steps").agg(F.count("*").alias("n_walks"))

    def counts(csr, ids, idx, stop, steps):
        n = np.bincount(steps)
        return pa.RecordBatch.from_arrays([pa.array(np.flatnonzero(n)), pa.array(n[n > 0])], names=["steps", "n_walks"])

    return _walked(need, g, cfg, ["start"], counts, "steps long, n_walks long").groupBy("steps").agg(F.sum("n_walks").alias("n_walks"))
