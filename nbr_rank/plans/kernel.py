"""The broadcast plan: a graph whose checked size fits is held in arrays by every task, and sources are solved there.

Rounds are synchronous as in the relational plan, so both give the same states up to the order of sums.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..operators.graph import Graph
from ..operators.walks import PACKED, Csr, Packed, hash_long, pair_hashes, pieces, runs, shared, tasks, walk
from ..session import stored

SCHEMA = "src long, node long, deg int, src_deg int, w double, residue double, reserve double, pushed long"
NAMES = ["src", "node", "deg", "src_deg", "w", "residue", "reserve", "pushed"]
ROWS = 1 << 16  # rows of a batch that a task gives back
AT_ONCE = 1 << 19  # walks of a task at once
KEPT = 1 << 22  # arcs of a wide push that are kept for the next one, at eight bytes
LOCAL = 1 << 23  # walks that a task keeps for sources in a row, at four bytes


class Space:
    """Residue, reserve and push cost by position, and two arrays to work in; all zero between sources."""

    def __init__(self, n: int):
        self.r, self.p, self.h = np.zeros(n), np.zeros(n), np.zeros(n)
        self.c, self.turn = np.zeros(n, np.int64), np.zeros(n, np.int64)
        self.seen = np.zeros(n, bool)
        self.last: tuple | None = None  # the nodes of the last wide push, the ends of their arcs, the nodes that heard of it


def push_one(csr: Csr, s: int, slope: float, alpha: float, restart: bool, limit: int | None, x: Space) -> tuple[np.ndarray, int]:
    """Pushes from position s while residue > degree * slope; fills the arrays of space; returns touched positions, rounds.
    Under restart a dangling node keeps only the share that stops there (see push.push_round).

    Only nodes that received something in a round can be above their threshold in the next one."""
    r, p, c = x.r, x.p, x.c
    r[s] = 1.0
    x.seen[s] = True
    touched = [np.array([s])]
    heard = touched[0]
    rounds = 0
    while limit is None or rounds < limit:
        left = r[heard]
        at = heard[(left > csr.deg[heard] * slope) & (left > 0)]
        if not len(at):
            break
        at.sort()
        mass, d = r[at], csr.deg[at]
        r[at] = 0.0
        p[at] += np.where((d == 0) & (not restart), mass, alpha * mass)
        c[at] += d
        share = np.repeat((1 - alpha) * mass / np.maximum(d, 1), d)
        again = x.last is not None and np.array_equal(x.last[0], at)  # most wide pushes are those of the round before
        to = x.last[1] if again else csr.to.at(runs(csr.offset[at], d))
        if len(to) * 2 > len(r):
            r += np.bincount(to, share, len(r))
            if again:
                heard = x.last[2]
            else:
                hit = np.zeros(len(r), bool)
                hit[to] = True
                heard = np.flatnonzero(hit)
                x.last = (at, to, heard) if len(to) <= KEPT else None
        else:
            np.add.at(r, to, share)
            order = np.arange(len(to))
            x.turn[to] = order
            heard = to[x.turn[to] == order]  # each once
        new = heard[~x.seen[heard]]
        x.seen[new] = True
        touched.append(new)
        rounds += 1
    return np.concatenate(touched), rounds


def _dealt(sources: DataFrame, g: Graph, slope: Column, budget: Column, near: bool = False) -> DataFrame:
    """src, w, slope of every source in the graph, dealt to a few tasks a core; near: ranges of ids, in order."""
    s = sources.select("src").distinct().join(g.nodes.select(F.col("id").alias("src"), "deg"), "src").withColumn("w", budget.cast("double"))
    s = s.select("src", "w", slope.cast("double").alias("slope"))
    return s.repartitionByRange(tasks(g), "src").sortWithinPartitions("src") if near else s.repartition(tasks(g), "src")


def _pushed(batches, csr: Csr, alpha: float, restart: bool, limit: int | None):
    """(src, w, its position, touched positions, space) of one source after the other; then the space is cleared."""
    x = Space(len(csr.ids))
    for b in batches:
        for src, w, t in zip(*(c.to_pylist() for c in b.columns), strict=True):
            at = int(np.searchsorted(csr.ids, src))
            touched, _ = push_one(csr, at, t, alpha, restart, limit, x)
            yield src, w, at, touched, x
            for a in (x.r, x.p, x.c, x.seen):
                a[touched] = 0


def _batches(rows, names: list[str]):
    """Record batches of about ROWS rows from pieces (one array a column)."""
    held, size = [], 0
    for piece in rows:
        held.append(piece)
        size += len(piece[0])
        if size >= ROWS:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held, strict=True)], names=names)
            held, size = [], 0
    if size:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held, strict=True)], names=names)


def solve(sources: DataFrame, g: Graph, slope: Column, budget: Column, cfg: RankConfig, limit: int | None = None) -> DataFrame:
    """State rows of every source in the graph; slope: the rule's factor of the degree, over deg and w."""
    arrays, alpha, restart = shared(g), cfg.alpha, cfg.dangling == "restart"

    def rows(csr, batches):
        for src, w, at, touched, x in _pushed(batches, csr, alpha, restart, limit):
            k = len(touched)
            yield np.full(k, src), csr.ids[touched], csr.deg[touched].astype(np.int32), np.full(k, csr.deg[at], np.int32), np.full(k, w), x.r[touched], x.p[touched], x.c[touched]

    return _dealt(sources, g, slope, budget).mapInArrow(lambda batches: _batches(rows(Csr(*arrays.value), batches), NAMES), SCHEMA)


def shown(sources: DataFrame, g: Graph, slope: Column, budget: Column, cfg: RankConfig, limit: int | None = None, digits: int = 9) -> DataFrame:
    """src, node, residue, reserve, rounded, of the state rows that hold any mass: rows and columns that are not asked for
    stay in the task that solves the source."""
    arrays, alpha, restart = shared(g), cfg.alpha, cfg.dangling == "restart"
    scale = 10.0**digits

    def rows(csr, batches):
        for src, _, _, touched, x in _pushed(batches, csr, alpha, restart, limit):
            at = touched[(x.r[touched] > 0) | (x.p[touched] > 0)]
            yield np.full(len(at), src), csr.ids[at], np.floor(x.r[at] * scale + 0.5) / scale, np.floor(x.p[at] * scale + 0.5) / scale

    return _dealt(sources, g, slope, budget).mapInArrow(lambda batches: _batches(rows(Csr(*arrays.value), batches), ["src", "node", "residue", "reserve"]), "src long, node long, residue double, reserve double")


def walk_counts(residue: np.ndarray, w: float, rounding: str) -> np.ndarray:
    """walk_store.walk_count in numpy, without the stochastic form."""
    return (np.ceil(residue * w - 1e-9) if rounding == "ceil" else np.floor(residue * w + 1e-9)).astype(np.int64)


def totals(sources: DataFrame, g: Graph, slope: Column, budget: Column, cfg: RankConfig, limit: int | None = None) -> DataFrame:
    """src, w, residue, reserve, pushed, walks, n_left: the sums of every source's state, the walks it asks for and the
    nodes over the adaptive price, summed where it is solved, so that no state leaves its task."""
    arrays, alpha, restart, rounding = shared(g), cfg.alpha, cfg.dangling == "restart", cfg.rounding

    def rows(csr, batches):
        for src, w, _, touched, x in _pushed(batches, csr, alpha, restart, limit):
            r = x.r[touched]
            yield [[src], [w], [r.sum()], [x.p[touched].sum()], [int(x.c[touched].sum())], [int(walk_counts(r, w, rounding).sum())], [int((r > csr.deg[touched] / (alpha * w)).sum())]]

    return _dealt(sources, g, slope, budget).mapInArrow(lambda batches: _batches(rows(Csr(*arrays.value), batches), ["src", "w", "residue", "reserve", "pushed", "walks", "n_left"]), "src long, w double, residue double, reserve double, pushed long, walks long, n_left long")


def most_needed(sources: DataFrame, g: Graph, slope: Column, budget: Column, cfg: RankConfig, limit: int | None = None) -> DataFrame:
    """start, need: the most walks that any source asks of a node; a task gives back one row a node at most."""
    arrays, alpha, restart, rounding = shared(g), cfg.alpha, cfg.dangling == "restart", cfg.rounding

    def run(batches):
        csr = Csr(*arrays.value)
        most = np.zeros(len(csr.ids), np.int64)
        for _, w, _, touched, x in _pushed(batches, csr, alpha, restart, limit):
            most[touched] = np.maximum(most[touched], walk_counts(x.r[touched], w, rounding))
        at = np.flatnonzero(most)
        yield pa.RecordBatch.from_arrays([pa.array(csr.ids[at]), pa.array(most[at])], names=["start", "need"])

    return _dealt(sources, g, slope, budget).mapInArrow(run, "start long, need long").groupBy("start").agg(F.max("need").alias("need"))


def covered(ahead: DataFrame, sources: DataFrame, g: Graph, slope: Column, budget: Column) -> bool:
    """Whether walks drawn ahead (start, need) are all that sources may ask for once no residue is over degree * slope."""
    s = sources.select("src").distinct().join(g.nodes.select(F.col("id").alias("src"), "deg"), "src").withColumn("w", budget.cast("double"))
    top = s.agg(F.max(slope * F.col("w"))).first()[0] or 0.0
    asked = F.col("deg") * F.lit(float(top))
    have = g.nodes.where("deg > 0").join(ahead.select(F.col("start").alias("id"), "need"), "id", "left")
    return not have.where((F.ceil(asked) > F.coalesce("need", F.lit(0))) | (asked > 1e6)).limit(1).count()  # larger ones: rounding might ask for one more


def draw(need: DataFrame, g: Graph, cfg: RankConfig, held: int = 0):
    """(broadcast begin by position and packed stops of walks 0 to need - 1 of each start, walks drawn); None for the
    first where they are over the broadcast bound, of which other arrays take `held` bytes."""
    drawn = need.agg(F.coalesce(F.sum("need"), F.lit(0))).first()[0]
    if held + 3 * drawn + 8 * g.n > g.limit:
        return None, drawn
    arrays, how = shared(g), (cfg.alpha, cfg.seed, cfg.rng, cfg.dangling)

    def run(batches):
        csr = Csr(*arrays.value)
        for b in batches:
            start, count = (c.to_numpy() for c in b.columns)
            lo = 0
            while lo < len(start):
                hi = max(lo + 1, lo + int(np.searchsorted(np.cumsum(count[lo:]), AT_ONCE, "right")))
                n = count[lo:hi]
                stop, _ = walk(csr, how, np.repeat(start[lo:hi], n), runs(np.zeros(len(n), np.int64), n))
                low, high = Packed.bytes_of(stop)
                yield pa.RecordBatch.from_pylist([{"begin": np.searchsorted(csr.ids, start[lo:hi]).astype(np.int64).tobytes(), "sizes": n.tobytes(), "lo": low, "hi": high}], PACKED)
                lo = hi

    ends = stored(need.select("start", "need").repartition(tasks(g), "start").mapInArrow(run, "begin binary, sizes binary, lo binary, hi binary"), "drawn")
    have = np.zeros(g.n, np.int64)
    for r in ends.select("begin", "sizes").toLocalIterator():
        have[np.frombuffer(r["begin"], np.int64)] = np.frombuffer(r["sizes"], np.int64)
    begin = np.cumsum(have) - have
    stops = Packed.empty(drawn, g.n)
    for r in ends.toLocalIterator():
        stops.put(begin[np.frombuffer(r["begin"], np.int64)], np.frombuffer(r["sizes"], np.int64), r["lo"], r["hi"])
    return g.edges.sparkSession.sparkContext.broadcast((begin, stops.lo, stops.hi)), drawn


def _own_base(src: int) -> int:
    """Where the walk numbers of a source of its own begin (methods._own_walks)."""
    with np.errstate(over="ignore"):
        return int(hash_long(np.array([src], np.int64).view(np.uint64), np.full(1, 42, np.uint64))[0] >> np.uint64(34)) << 30


class Local:
    """The walks that some sources of a task ask for, drawn in the task: as many of each start as any of them needs."""

    def __init__(self, csr: Csr, how: tuple, most: np.ndarray):
        at = np.flatnonzero(most)
        n = most[at]
        self.begin = np.zeros(len(most), np.int64)
        self.begin[at] = np.cumsum(n) - n
        self.stop = np.empty(int(n.sum()), np.int32)
        for part, lo, hi in pieces(np.zeros(len(at), np.int64), n, AT_ONCE):
            start, idx = np.repeat(csr.ids[at[part]], hi - lo), runs(lo, hi - lo)
            self.stop[runs(self.begin[at[part]] + lo, hi - lo)] = walk(csr, how, start, idx)[0]

    def read(self, at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Stop positions (-1: none) of walks lo to hi - 1 of each start."""
        return self.stop[runs(self.begin[at] + lo, hi - lo)]


class Sent:
    """The same from the broadcast store."""

    def __init__(self, begin: np.ndarray, lo: np.ndarray, hi: np.ndarray | None, restart: bool):
        self.begin, self.stops, self.restart = begin, Packed(lo, hi), restart

    def read(self, at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        stop = self.stops.at(runs(self.begin[at] + lo, hi - lo))
        if self.restart:  # else none is without a stop
            stop[stop == self.stops.none] = -1
        return stop


class Drawn:
    """Walks drawn when they are read and kept nowhere, numbered from base on."""

    def __init__(self, csr: Csr, how: tuple, base: int = 0):
        self.csr, self.how, self.base = csr, how, base

    def read(self, at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        return walk(self.csr, self.how, np.repeat(self.csr.ids[at], hi - lo), self.base + runs(lo, hi - lo))[0]


def answers(
    sources: DataFrame, g: Graph, slope: Column, budget: Column, cfg: RankConfig, store=None, limit: int | None = None, own: bool = False, roles: np.ndarray | None = None,
) -> DataFrame:
    """src, dst, score for every out-neighbour of every source: pushed again, and the walks it asks for read, where it is
    solved. Neither states nor walks leave the task.

    store: the broadcast walks (draw). Without one a task draws for some sources after the other, in order of id, what
    they ask for, LOCAL walks at a time: the same walks, for their draws are fixed, some of them in several tasks. own:
    every source has walks of its own. roles, by position: 1 for nodes whose answers are given back, 2 for those that
    get theirs mirrored from the solved ends of their edges (undirected graphs).
    """
    arrays, alpha, restart, rounding = shared(g), cfg.alpha, cfg.dangling == "restart", cfg.rounding
    how = (cfg.alpha, cfg.seed, cfg.rng, cfg.dangling)
    role = None if roles is None else g.edges.sparkSession.sparkContext.broadcast(roles)

    def one(csr, src, w, at, touched, x, walks):
        r = x.r[touched]
        count = walk_counts(r, w, rounding)
        walked = np.flatnonzero((r > 0) & (count > 0))
        landed = x.p[touched].sum()
        hit = []
        for part, lo, hi in pieces(np.zeros(len(walked), np.int64), count[walked], AT_ONCE):
            part = walked[part]
            stop = walks.read(touched[part], lo, hi)
            credit = np.repeat(r[part] / count[part], hi - lo)
            if restart:
                found = stop >= 0
                stop, credit = stop[found], credit[found]
            if len(stop) * 2 > len(x.h):
                x.h += np.bincount(stop, credit, len(x.h))
            else:
                np.add.at(x.h, stop, credit)
            landed += credit.sum()
            hit.append(stop)
        to = csr.to.at(slice(csr.offset[at], csr.offset[at + 1]))
        score = x.p[to] + x.h[to]
        for stop in hit:
            x.h[stop] = 0
        if restart:
            score = score / landed if landed > 0 else 0 * score
        if role is None or role.value[at] & 1:
            yield np.full(len(to), src), csr.ids[to], score
        if role is not None:
            far = role.value[to] & 2 > 0
            back = to[far]
            yield csr.ids[back], np.full(len(back), src), score[far] * csr.deg[at] / csr.deg[back]

    def local(csr, batches):
        most, total, held = np.zeros(len(csr.ids), np.int64), 0, []

        def read():
            few = pa.RecordBatch.from_pylist([{"src": src, "w": w, "slope": t} for src, w, t in held])
            walks = Local(csr, how, most) if total <= 2 * LOCAL else Drawn(csr, how)
            for pushed in _pushed([few], csr, alpha, restart, limit):
                yield from one(csr, *pushed, walks)

        x = Space(len(csr.ids))
        for b in batches:
            for src, w, t in zip(*(c.to_pylist() for c in b.columns), strict=True):
                touched, _ = push_one(csr, int(np.searchsorted(csr.ids, src)), t, alpha, restart, limit, x)
                count = walk_counts(x.r[touched], w, rounding)
                more = int(np.maximum(count - most[touched], 0).sum())
                for a in (x.r, x.p, x.c, x.seen):
                    a[touched] = 0
                if held and total + more > LOCAL:
                    yield from read()
                    held, total = [], 0
                    most[:] = 0
                    more = int(count.sum())
                most[touched] = np.maximum(most[touched], count)
                total += more
                held.append((src, w, t))
        if held:
            yield from read()

    def rows(csr, batches):
        if own:
            for src, *rest in _pushed(batches, csr, alpha, restart, limit):
                yield from one(csr, src, *rest, Drawn(csr, how, _own_base(src)))
        elif store is None:
            yield from local(csr, batches)
        else:
            walks = Sent(*store.value, restart)
            for pushed in _pushed(batches, csr, alpha, restart, limit):
                yield from one(csr, *pushed, walks)

    dealt = _dealt(sources, g, slope, budget, near=store is None and not own)
    return dealt.mapInArrow(lambda batches: _batches(rows(Csr(*arrays.value), batches), ["src", "dst", "score"]), "src long, dst long, score double")


def roles(g: Graph, sources: DataFrame, mirrored: DataFrame) -> np.ndarray:
    """One byte a node: 1 for sources(src), 2 for mirrored(src)."""
    ids = shared(g).value[0]
    out = np.zeros(len(ids), np.uint8)
    for df, bit in ((sources, 1), (mirrored, 2)):
        own = df.select("src").join(g.nodes.select(F.col("id").alias("src")), "src", "left_semi").toArrow().column(0).to_numpy()
        out[np.searchsorted(ids, own)] |= bit
    return out


def _stretches(g: Graph) -> tuple[DataFrame, np.ndarray]:
    """A row i for every task, and bounds: task i has positions bounds[i] to bounds[i + 1] - 1, about as many arcs each."""
    offset, k = shared(g).value[1], tasks(g)
    return g.edges.sparkSession.range(0, k, 1, k), np.searchsorted(offset, np.linspace(0, offset[-1], k + 1)[1:-1]).tolist()


def _arcs(csr: Csr, lo: int, hi: int):
    """(positions, ends) of the arcs from positions lo to hi - 1, about AT_ONCE at a time, none of a source parted."""
    while lo < hi:
        last = max(lo + 1, min(hi, int(np.searchsorted(csr.offset, csr.offset[lo] + AT_ONCE, "right")) - 1))
        yield np.repeat(np.arange(lo, last), csr.deg[lo:last]), csr.to.at(slice(csr.offset[lo], csr.offset[last]))
        lo = last


def asymmetric(g: Graph) -> bool:
    """Whether an arc has no opposite, by looking each up among the neighbours of its end."""
    arrays = shared(g)
    rows, cuts = _stretches(g)
    cuts = [0, *cuts, g.n]

    def run(batches):
        csr = Csr(*arrays.value)
        for b in batches:
            n = 0
            for i in b.column(0).to_pylist():
                for own, to in _arcs(csr, cuts[i], cuts[i + 1]):
                    lo, hi = csr.offset[to], csr.offset[to + 1] - 1
                    n += int((hi < lo).sum())
                    own, lo, hi = own[hi >= lo], lo[hi >= lo], hi[hi >= lo]
                    while (lo < hi).any():
                        mid = (lo + hi) >> 1
                        less = csr.to.at(mid) < own
                        lo, hi = np.where(less & (lo < hi), mid + 1, lo), np.where(less, hi, mid)
                    n += int((csr.to.at(lo) != own).sum())
            yield pa.RecordBatch.from_arrays([pa.array([n])], names=["n"])

    return rows.mapInArrow(run, "n long").agg(F.sum("n")).first()[0] > 0


def matching_cover(g: Graph, seed: int) -> DataFrame:
    """cover.matching_cover over the packed arrays of an undirected graph: in each round a task finds the live neighbour
    of least hash of each of its live nodes, and the driver takes the pairs that chose each other. No edge is written."""
    arrays, spark = shared(g), g.edges.sparkSession
    rows, cuts = _stretches(g)
    cuts = [0, *cuts, g.n]
    alive, taken = np.ones(g.n, bool), []

    def run(batches, known):
        csr = Csr(*arrays.value)
        live = np.unpackbits(known.value, count=len(csr.ids)).astype(bool)
        for b in batches:
            for i in b.column(0).to_pylist():
                for own, to in _arcs(csr, cuts[i], cuts[i + 1]):
                    keep = live[own] & live[to]
                    own, to = own[keep], to[keep]
                    if not len(own):
                        continue
                    x, y = csr.ids[np.minimum(own, to)], csr.ids[np.maximum(own, to)]
                    h = pair_hashes(seed, x, y)
                    first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
                    size = np.diff(np.r_[first, len(own)])
                    least = np.flatnonzero(h == np.repeat(np.minimum.reduceat(h, first), size))
                    same = np.bincount(own[least] - own[0])[own[least] - own[0]] > 1
                    best = dict(zip(own[least[~same]].tolist(), to[least[~same]].tolist()))
                    whole: dict[int, str] = {}
                    for j in least[same].tolist():  # equal in 32 bits: by the whole hash
                        full = hashlib.md5(f"{seed}|{x[j]}|{y[j]}".encode()).hexdigest()
                        if full < whole.get(int(own[j]), "g"):
                            whole[int(own[j])], best[int(own[j])] = full, int(to[j])
                    yield pa.RecordBatch.from_arrays([pa.array(list(best), pa.int32()), pa.array(list(best.values()), pa.int32())], names=["at", "best"])

    while True:
        known = spark.sparkContext.broadcast(np.packbits(alive))
        found = rows.mapInArrow(lambda batches, known=known: run(batches, known), "at int, best int").toArrow()
        known.destroy()
        if not found.num_rows:
            break
        best = np.full(g.n, -1, np.int32)
        at = found.column("at").to_numpy()
        best[at] = found.column("best").to_numpy()
        both = at[best[best[at]] == at]
        alive[:] = best >= 0
        alive[both] = False
        taken.append(both)
    ids = arrays.value[0]
    return spark.createDataFrame(pa.table({"id": ids[np.concatenate(taken)] if taken else ids[:0]}))


def reverse_one(back: Csr, out: np.ndarray, t: int, r_max: float, alpha: float, absorb: bool, x: Space) -> np.ndarray:
    """Pushes from position t to in-neighbours while residue > r_max (push.reverse_push); returns touched positions.
    back: the arcs turned round; out: out-degrees."""
    r, p = x.r, x.p
    r[t] = 1.0
    x.seen[t] = True
    touched = [np.array([t])]
    heard = touched[0]
    while True:
        at = heard[r[heard] > r_max]
        if not len(at):
            return np.concatenate(touched)
        mass, d = r[at], back.deg[at]
        stuck = (out[at] == 0) & absorb
        r[at] = 0.0
        p[at] += np.where(stuck, mass, alpha * mass)
        to = back.to.at(runs(back.offset[at], d))
        np.add.at(r, to, np.repeat((1 - alpha) * mass / np.where(stuck, alpha, 1.0), d) / out[to])
        order = np.arange(len(to))
        x.turn[to] = order
        heard = to[x.turn[to] == order]  # each once
        new = heard[~x.seen[heard]]
        x.seen[new] = True
        touched.append(new)


def _residues(classes: DataFrame, g: Graph, arrays, cfg: RankConfig, held: int):
    """The broadcast residues and reserves of every (target, r_max) of classes, pushed back in tasks: (targets, thresholds
    in order, their classes, begin, packed nodes, residues, begin of reserves, their nodes, reserves). None where they are
    over the broadcast bound, of which other arrays take `held` bytes: they are counted before any is kept."""
    alpha, restart = cfg.alpha, cfg.dangling == "restart"

    def pushed(batches):
        turned, out = arrays.value
        csr = Csr(*turned)
        x = Space(len(csr.ids))
        for b in batches:
            for t, r_max in zip(*(c.to_pylist() for c in b.columns), strict=True):
                touched = reverse_one(csr, out, int(np.searchsorted(csr.ids, t)), r_max, alpha, not restart, x)
                left, kept = touched[x.r[touched] > 0], touched[x.p[touched] > 0]
                yield t, r_max, left, x.r[left], kept, x.p[kept]
                for a in (x.r, x.p, x.seen):
                    a[touched] = 0

    def sizes(batches):
        n = np.zeros(3, np.int64)
        for _, _, left, _, kept, _ in pushed(batches):
            n += 1, len(left), len(kept)
        yield pa.RecordBatch.from_arrays([pa.array([v]) for v in n], names=["classes", "left", "kept"])

    def rows(batches):
        held, size = [], 0

        def row():
            t, r_max, left, r, kept, p = zip(*held, strict=True)
            low, high = Packed.bytes_of(np.concatenate(left))
            whole = {"target": np.array(t, np.int64), "r_max": np.array(r_max), "left": np.array([len(v) for v in left]), "residue": np.concatenate(r)}
            whole |= {"kept": np.array([len(v) for v in kept]), "at": np.concatenate(kept).astype(np.int32), "reserve": np.concatenate(p)}
            return pa.RecordBatch.from_pylist([{k: v.tobytes() for k, v in whole.items()} | {"lo": low, "hi": high}], schema)

        for x in pushed(batches):
            held.append(x)
            size += len(x[2]) + len(x[4])
            if size >= ROWS:
                yield row()
                held, size = [], 0
        if held:
            yield row()

    schema = pa.schema([(c, pa.binary()) for c in ("target", "r_max", "left", "residue", "kept", "at", "reserve", "lo", "hi")])
    dealt = stored(classes.select("target", "r_max"), "classes").repartition(tasks(g), "target")
    n_classes, n_left, n_kept = (v or 0 for v in dealt.mapInArrow(sizes, "classes long, left long, kept long").agg(F.sum("classes"), F.sum("left"), F.sum("kept")).first())
    if held + 11 * n_left + 12 * n_kept + 40 * n_classes > g.limit:
        return None
    nodes, residue = Packed.empty(n_left, g.n), np.zeros(n_left)
    at, reserve = np.zeros(n_kept, np.int32), np.zeros(n_kept)
    target, r_max, left, kept = np.zeros(n_classes, np.int64), np.zeros(n_classes), np.zeros(n_classes, np.int64), np.zeros(n_classes, np.int64)
    c = i = j = 0
    for r in stored(dealt.mapInArrow(rows, ", ".join(f"{f.name} binary" for f in schema)), "residues").toLocalIterator():
        more = len(r["target"]) // 8
        for have, name, kind in ((target, "target", np.int64), (r_max, "r_max", float), (left, "left", np.int64), (kept, "kept", np.int64)):
            have[c : c + more] = np.frombuffer(r[name], kind)
        k = len(r["residue"]) // 8
        residue[i : i + k] = np.frombuffer(r["residue"])
        nodes.put(np.array([i]), np.array([k]), r["lo"], r["hi"])
        c, i, k = c + more, i + k, len(r["reserve"]) // 8
        at[j : j + k], reserve[j : j + k] = np.frombuffer(r["at"], np.int32), np.frombuffer(r["reserve"])
        j += k
    order = np.lexsort((r_max, target))
    return g.edges.sparkSession.sparkContext.broadcast((target[order], r_max[order], order, np.r_[0, np.cumsum(left)], nodes.lo, nodes.hi, residue, np.r_[0, np.cumsum(kept)], at, reserve))


def _lots(n: np.ndarray, most: int):
    """(lo, hi) of stretches whose numbers sum up to `most`, or of one place."""
    ends, lo = np.cumsum(n), 0
    while lo < len(n):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
        yield lo, hi
        lo = hi


def _local_walks(csr: Csr, how: tuple, own: np.ndarray, n: np.ndarray):
    """The first n walks of each start, drawn once; or when they are read, where they are too many to keep."""
    most = np.zeros(len(csr.ids), np.int64)
    np.maximum.at(most, own, n)
    return Local(csr, how, most) if most.sum() <= 2 * LOCAL else Drawn(csr, how)


def _by_source(residues, arrays, cfg: RankConfig):
    """Scores of pairs in order of their source: its walks are drawn and counted by where they stop, and the count is read
    where the targets have residues."""
    how, restart = (cfg.alpha, cfg.seed, cfg.rng, cfg.dangling), cfg.dangling == "restart"

    def run(batches):
        targets, thresholds, classes, begin, lo, hi, residue, begin_kept, at_kept, reserve = residues.value
        csr, nodes = Csr(*arrays.value), Packed(lo, hi)
        h = np.zeros(len(csr.ids))
        for b in batches:
            src, target, r_max, walks = (c.to_numpy() for c in b.columns)
            if not len(src):
                continue
            own, score = np.searchsorted(csr.ids, src), np.zeros(len(src))
            place = np.searchsorted(targets, target)
            while len(far := np.flatnonzero(thresholds[place] != r_max)):
                place[far] += 1
            place = classes[place]
            first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
            last = np.r_[first[1:], len(own)]
            need = np.maximum.reduceat(walks, first)
            for low, high in _lots(need, LOCAL >> 2):
                store = _local_walks(csr, how, own[first[low:high]], need[low:high])
                for i, j in zip(first[low:high], last[low:high], strict=True):
                    s, done, landed, hit = own[i], 0, 0, []
                    for n in np.unique(walks[i:j]):  # one number for all pairs of a source, as a rule
                        for _, a, z in pieces(np.array([done]), np.array([n]), AT_ONCE):
                            stop = store.read(np.array([s]), a, z)
                            stop = stop[stop >= 0] if restart else stop
                            landed += len(stop)
                            if len(stop) * 2 > len(h):
                                h += np.bincount(stop, minlength=len(h))
                            else:
                                np.add.at(h, stop, 1.0)
                            hit.append(stop)
                        done = n
                        pair = i + np.flatnonzero(walks[i:j] == n)
                        c = place[pair]
                        size, kept = begin[c + 1] - begin[c], begin_kept[c + 1] - begin_kept[c]
                        read, own_kept = runs(begin[c], size), runs(begin_kept[c], kept)
                        met = np.bincount(np.repeat(np.arange(len(c)), size), h[nodes.at(read)] * residue[read], len(c))
                        base = np.bincount(np.repeat(np.arange(len(c)), kept), np.where(at_kept[own_kept] == s, reserve[own_kept], 0.0), len(c))
                        score[pair] = (base + met / n) / (landed / n if landed else np.inf)
                    for stop in hit:
                        h[stop] = 0
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(score)], names=["src", "dst", "score"])

    return run


def _by_target(store, arrays, back, cfg: RankConfig):
    """Scores of pairs in order of their target, which is pushed back once for each threshold. The walks of the sources come
    from the broadcast store, or are drawn in the task for some sources after the other."""
    how, alpha, restart = (cfg.alpha, cfg.seed, cfg.rng, cfg.dangling), cfg.alpha, cfg.dangling == "restart"

    def scores(turned, out, x, own, target, r_max, walks, store):
        score = np.zeros(len(own))
        first = np.flatnonzero(np.r_[True, (target[1:] != target[:-1]) | (r_max[1:] != r_max[:-1])])
        for i, j in zip(first, [*first[1:], len(own)], strict=True):
            touched = reverse_one(turned, out, int(np.searchsorted(turned.ids, target[i])), r_max[i], alpha, not restart, x)
            s, n = own[i:j], walks[i:j]
            met, landed = np.zeros(j - i), n.astype(float)
            for at, low, high in pieces(np.zeros(j - i, np.int64), n, AT_ONCE):
                which, stop = np.repeat(at, high - low), store.read(s[at], low, high)
                if restart:
                    landed -= np.bincount(which[stop < 0], minlength=j - i)
                    which, stop = which[stop >= 0], stop[stop >= 0]
                met += np.bincount(which, x.r[stop], j - i)
            score[i:j] = (x.p[s] + met / n) / np.where(landed > 0, landed / n, np.inf)
            for a in (x.r, x.p, x.seen):
                a[touched] = 0
        return score

    def batch(src, target, score):
        return pa.RecordBatch.from_arrays([pa.array(src), pa.array(target), pa.array(score)], names=["src", "dst", "score"])

    def run(batches):
        parts, out = back.value
        turned, x = Csr(*parts), Space(len(parts[0]))
        if store is not None:
            sent = Sent(*store.value, restart)
            for b in batches:
                src, target, r_max, walks = (c.to_numpy() for c in b.columns)
                if len(src):
                    yield batch(src, target, scores(turned, out, x, np.searchsorted(turned.ids, src), target, r_max, walks, sent))
            return
        csr = Csr(*arrays.value)

        def lot(held):
            src, target, r_max, walks = (np.concatenate(c) for c in zip(*held, strict=True))
            order = np.lexsort((r_max, target))
            src, target, r_max, walks = src[order], target[order], r_max[order], walks[order]
            own = np.searchsorted(csr.ids, src)
            return batch(src, target, scores(turned, out, x, own, target, r_max, walks, _local_walks(csr, how, own, walks)))

        held, total, rows = [], 0, 0
        for b in batches:
            src, target, r_max, walks = (c.to_numpy() for c in b.columns)
            first = np.flatnonzero(np.r_[True, src[1:] != src[:-1]]) if len(src) else np.zeros(0, np.int64)
            last, need = np.r_[first[1:], len(src)], np.maximum.reduceat(walks, first) if len(src) else first
            for i, j, n in zip(first, last, need, strict=True):
                if held and (total + n > LOCAL or rows > 1 << 20):
                    yield lot(held)
                    held, total, rows = [], 0, 0
                held.append((src[i:j], target[i:j], r_max[i:j], walks[i:j]))
                total, rows = total + n, rows + j - i
        if held:
            yield lot(held)

    return run


def pair_scores(pairs: DataFrame, g: Graph, cfg: RankConfig) -> DataFrame | None:
    """src, dst, score of pairs(src, target, r_max, walks). Targets are pushed back in tasks. If their residues may be
    broadcast, a source draws its walks where its pairs are scored; else its walks may be broadcast, and a target is pushed
    back where its pairs are; else both is done in a task, for some sources after the other. None if the arcs and the arcs
    turned round are over the bound."""
    back = Graph(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), g.nodes.select("id", F.col("in_deg").alias("deg"), F.col("deg").alias("in_deg")), g.blocks, g.n, g.m)
    if not back.packed or 6 * g.m + 36 * g.n > g.limit:
        return None
    forward = shared(g)
    turned = g.edges.sparkSession.sparkContext.broadcast((Csr.of(back).parts(), np.diff(forward.value[1]).astype(np.int32)))
    asked = pairs.select("src", "target", F.col("r_max").cast("double").alias("r_max"), F.col("walks").cast("long").alias("walks"))
    schema = "src long, dst long, score double"
    residues = _residues(asked.select("target", "r_max").distinct(), g, turned, cfg, 3 * g.m + 16 * g.n)
    if residues is not None:
        return asked.repartition(tasks(g), "src").sortWithinPartitions("src").mapInArrow(_by_source(residues, forward, cfg), schema)
    store, _ = draw(stored(pairs.groupBy(F.col("src").alias("start")).agg(F.max("walks").alias("need")), "need"), g, cfg, 3 * g.m + 20 * g.n)
    if store is not None:
        return asked.repartition(tasks(g), "target").sortWithinPartitions("target", "r_max").mapInArrow(_by_target(store, forward, turned, cfg), schema)
    return asked.repartitionByRange(tasks(g), "src").sortWithinPartitions("src").mapInArrow(_by_target(None, forward, turned, cfg), schema)


ARCS = 1 << 21  # arcs worked on at once where all of them count


def _ends(csr: Csr, at: np.ndarray):
    """(lo, hi, ends of the arcs from positions at[lo:hi]), about ARCS of them at a time."""
    for lo, hi in _lots(csr.deg[at], ARCS):
        yield lo, hi, csr.to.at(runs(csr.offset[at[lo:hi]], csr.deg[at[lo:hi]]))


def _sent(csr: Csr, at: np.ndarray, share: np.ndarray) -> np.ndarray:
    """What every position receives if those of `at`, where there is any, send a share along each of their arcs."""
    out = np.zeros(len(csr.ids))
    at, share = at[share > 0], share[share > 0]
    for lo, hi, to in _ends(csr, at):
        out += np.bincount(to, np.repeat(share[lo:hi], csr.deg[at[lo:hi]]), len(out))
    return out


def reached(csr: Csr, s: int) -> np.ndarray:
    """Positions that walks from position s can come to, ascending."""
    seen = np.zeros(len(csr.ids), bool)
    seen[s] = True
    now = np.array([s])
    while len(now):
        new = np.zeros(len(seen), bool)
        for _, _, to in _ends(csr, now):
            new[to] = True
        new &= ~seen
        seen |= new
        now = np.flatnonzero(new)
    return np.flatnonzero(seen)


class Turned:
    """The arcs among given positions (which have no others) in order of their ends, so that what arrives at a node is
    one stretch. Positions are numbered anew, in four bytes."""

    def __init__(self, csr: Csr, at: np.ndarray):
        self.at, self.deg = at, csr.deg[at]
        place = np.zeros(len(csr.ids), np.int32)
        place[at] = np.arange(len(at))
        to = place[csr.to.at(runs(csr.offset[at], self.deg))]
        self.owner = np.repeat(np.arange(len(at), dtype=np.int32), self.deg)[np.argsort(to, kind="stable")]
        size = np.bincount(to, minlength=len(at))
        self.ends = np.flatnonzero(size)
        self.first = (np.cumsum(size) - size)[self.ends]


def truth(sources: DataFrame, g: Graph, cfg: RankConfig, tol: float = 1e-9) -> DataFrame:
    """src, dst, pi for every reached node by power iteration over what the source reaches. Sources are dealt to tasks and
    taken one after the other; those that reach the same nodes in a row share the turned arcs. Where these would be over
    the broadcast bound (sixteen bytes an arc), the packed arcs are read in every round instead."""
    g.check(cfg)
    arrays, alpha, restart, most = shared(g), cfg.alpha, cfg.dangling == "restart", g.limit

    def run(batches):
        csr = Csr(*arrays.value)
        part = None
        for b in batches:
            for src in b.column(0).to_pylist():
                s = int(np.searchsorted(csr.ids, src))
                at = reached(csr, s)
                deg = csr.deg[at]
                if 16 * (int(deg.sum()) + len(at)) > most:
                    part = None
                elif part is None or not np.array_equal(part.at, at):
                    part = None
                    part = Turned(csr, at)
                own, n = int(np.searchsorted(at, s)), len(at)
                stuck = deg == 0
                share = (1 - alpha) / np.maximum(deg, 1)
                f, pi, left = np.zeros(n), np.zeros(n), 1.0
                f[own] = 1.0
                while left > tol:
                    pi += alpha * f
                    if not restart:
                        pi[stuck] += (1 - alpha) * f[stuck]
                    if part is None:
                        move = _sent(csr, at, f * share)[at]
                    else:
                        move = np.zeros(n)
                        if len(part.owner):
                            move[part.ends] = np.add.reduceat((f * share)[part.owner], part.first)
                    if restart:
                        move[own] += (1 - alpha) * f[stuck].sum()
                    f = move
                    left *= 1 - alpha
                seen = np.flatnonzero(pi > 0)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(seen), src)), pa.array(csr.ids[at[seen]]), pa.array(pi[seen])], names=["src", "dst", "pi"])

    known = sources.select("src").distinct().join(g.nodes.select(F.col("id").alias("src")), "src")
    return known.repartition(tasks(g), "src").sortWithinPartitions("src").mapInArrow(run, "src long, dst long, pi double")


def pagerank(g: Graph, cfg: RankConfig, tol: float = 1e-9) -> DataFrame:
    """id, score of walks from a uniform start, in one task over the packed arrays, some of the arcs at a time."""
    spark = g.edges.sparkSession
    arrays, alpha, restart = shared(g), cfg.alpha, cfg.dangling == "restart"
    g.check(cfg)

    def run(batches):
        for _ in batches:
            pass
        csr = Csr(*arrays.value)
        n = len(csr.ids)
        every, share = np.arange(n), (1 - alpha) / np.maximum(csr.deg, 1)
        f, pi, left = np.full(n, 1 / max(n, 1)), np.zeros(n), 1.0
        while left > tol:
            pi += np.where((csr.deg == 0) & (not restart), f, alpha * f)
            f = _sent(csr, every, f * share)
            left *= 1 - alpha
        pi /= pi.sum() if restart else 1.0
        yield pa.RecordBatch.from_arrays([pa.array(csr.ids), pa.array(pi)], names=["id", "score"])

    return spark.range(1).coalesce(1).mapInArrow(run, "id long, score double")
