"""Document fingerprints from collection statistics: one hash per randomised lexicon subset.

Terms (lower-cased words) whose document frequency, as a share of all documents, lies within a band form the
lexicon; frequencies are exact counts over every document. Since a term of the lexicon is in at least low * N
documents, the lexicon has at most (mean distinct terms of a document) / low terms, whatever N is: a proven bound,
so it is broadcast. A document's distinct lexicon terms are sorted and hashed once for every subset; subsets take
a term at five rates (1/8, 1/32, 1/128, 1/512, 1/2048), 24 subsets each, so that documents of every length have subsets
in which only a few of their terms fall. Likeness is the share of equal hashes among the subsets that either
document has terms in, at the finest rate with at least four such subsets (else the coarsest with any).

Defined results: null text is empty text; a document with under four lexicon terms hashes all its terms; one with
no words compares by the hash of nothing (likeness 1 to another such, else 0); equal texts have equal fingerprints;
repeated ids are neighbours in order of their text; null ids come first; an only document follows itself; an
empty table gives an empty result; only id and text columns are read.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shuffle_partitions, table

LOW, HIGH = 0.0005, 0.05
RATES = (3, 5, 7, 9, 11)  # a subset takes a term with probability 2 ** -rate
PER_RATE = 24
LEAST_TERMS = 4
LEAST_SUBSETS = 4
FLUSH_TERMS = 500_000
CANDIDATES = 2_000_000


def terms(text: bytes) -> set[bytes]:
    return set(text.lower().split())


def _counted(docs: DataFrame, text_col: str, schema: str, make) -> DataFrame:
    """Rows of make(counter, documents) for every chunk of a task's documents; a chunk ends at FLUSH_TERMS terms."""

    def run(batches):
        df: Counter = Counter()
        n = 0
        for b in batches:
            for t in b.column(0).to_pylist():
                df.update(terms(t or b""))
                n += 1
                if len(df) > FLUSH_TERMS:
                    yield make(df, n)
                    df, n = Counter(), 0
        yield make(df, n)

    return docs.select(F.col(text_col).cast("binary")).mapInArrow(run, schema)


def document_frequency(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """term (binary), df: exact over all documents; tasks add up their own documents first."""

    def make(df, _):
        return pa.RecordBatch.from_arrays([pa.array(list(df), pa.binary()), pa.array(list(df.values()), pa.int64())], names=["term", "n"])

    return _counted(docs, text_col, "term binary, n long", make).groupBy("term").agg(F.sum("n").alias("df"))


def frequent_terms(docs: DataFrame, low: float, n: int, text_col: str = "text", most: int = CANDIDATES) -> DataFrame:
    """term, df of the terms in at least low * n documents, exact.

    A term over the share in all documents is over it in some chunk of them: those candidates are few, and a second
    pass counts nothing else. With more than `most` candidates all terms are counted instead.
    """

    def make(df, own):
        found = [t for t, k in df.items() if k >= low * own]
        return pa.RecordBatch.from_arrays([pa.array(found, pa.binary())], names=["term"])

    candidates = _counted(docs, text_col, "term binary", make).distinct().limit(most + 1).toArrow().column(0).to_pylist()
    if len(candidates) > most:
        return document_frequency(docs, text_col).where(F.col("df") >= low * n)
    candidates.sort()
    shared = docs.sparkSession.sparkContext.broadcast(candidates)

    def count(batches):
        index = {t: i for i, t in enumerate(shared.value)}
        df = np.zeros(len(index), np.int64)
        for b in batches:
            for t in b.column(0).to_pylist():
                df[[index[w] for w in terms(t or b"") if w in index]] += 1
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(df[at])], names=["i", "n"])

    counts = docs.select(F.col(text_col).cast("binary")).mapInArrow(count, "i int, n long").groupBy("i").agg(F.sum("n").alias("df")).where(F.col("df") >= low * n)
    rows = counts.toArrow().to_pydict()
    return docs.sparkSession.createDataFrame(pa.table({"term": pa.array([candidates[i] for i in rows["i"]], pa.binary()), "df": pa.array(rows["df"], pa.int64())}))


class Lexicon:
    """The band's terms with their hashes and subset memberships, in arrays."""

    def __init__(self, state: tuple):
        self.terms, self.hash, self.start, self.subset = state
        self.index: dict[bytes, int] = {}

    @classmethod
    def of(cls, found: list[bytes]) -> "Lexicon":
        found = sorted(found)
        h = np.array([xxhash.xxh64_intdigest(t, 0) for t in found], np.uint64)
        member = subsets(h)
        return cls((found, h, np.r_[0, np.cumsum(member.sum(1, dtype=np.int64))], np.nonzero(member)[1].astype(np.int16)))

    def state(self) -> tuple:
        """Plain values, to be broadcast."""
        return self.terms, self.hash, self.start, self.subset

    def lookup(self) -> dict[bytes, int]:
        if not self.index:
            self.index = {t: i for i, t in enumerate(self.terms)}
        return self.index


def lexicon(docs: DataFrame, low: float = LOW, high: float = HIGH, text_col: str = "text") -> Lexicon:
    """Terms of the band. At most mean distinct terms / low entries."""
    n = docs.count()
    rows = frequent_terms(docs, low, n, text_col).where(F.col("df") <= max(high * n, 2)).select("term").toArrow()
    return Lexicon.of([bytes(t) for t in rows.column(0).to_pylist()])


def _spread(h: np.ndarray, step: int) -> np.ndarray:
    """64 further bits of each hash (a mixing step of the splitmix kind)."""
    z = h + np.uint64((step * 0x9E3779B97F4A7C15) & (2**64 - 1))
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def subsets(h: np.ndarray) -> np.ndarray:
    """(terms, rates * PER_RATE) of 0 and 1: the subsets that each term is in."""
    cols, step = [], 1
    for rate in RATES:
        word = np.full(len(h), 2**64 - 1, np.uint64)
        for _ in range(rate):
            word &= _spread(h, step)
            step += 1
        cols.append(np.unpackbits(word.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1)[:, :PER_RATE])
    return np.concatenate(cols, axis=1)


def sketch(text: bytes, lex: Lexicon) -> np.ndarray:
    """One 16-bit hash per subset (0: no term of it), then that of all terms taken."""
    words = terms(text)
    index = lex.lookup()
    at = np.array(sorted(index[w] for w in words if w in index), np.int64)
    if len(at) < LEAST_TERMS:
        h = np.array(sorted(xxhash.xxh64_intdigest(w, 0) for w in words), np.uint64)
        row, subset = np.nonzero(subsets(h))
        weight = _spread(h, 99)[row]
    else:
        h = lex.hash[at]
        lo, n = lex.start[at], lex.start[at + 1] - lex.start[at]
        subset = lex.subset[np.repeat(lo - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(int(n.sum()))]
        weight = np.repeat(_spread(h, 99), n)
    sig = np.zeros(len(RATES) * PER_RATE, np.uint64)
    np.add.at(sig, subset, weight)  # a sum over distinct sorted terms: order-free, so equal sets have equal hashes
    sig = np.where(sig != 0, _spread(sig, 7) % np.uint64(65535) + np.uint64(1), np.uint64(0))
    return np.append(sig, _spread(h, 98).sum(dtype=np.uint64) >> np.uint64(48)).astype(np.uint16)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Share of equal hashes, see the module's text."""
    best = None
    for i in range(len(RATES) - 1, -1, -1):
        x, y = a[i * PER_RATE : (i + 1) * PER_RATE], b[i * PER_RATE : (i + 1) * PER_RATE]
        used = (x != 0) | (y != 0)
        n = int(used.sum())
        if n:
            best = float((x == y)[used].sum() / n)
            if n >= LEAST_SUBSETS:
                return best
    return float(a[-1] == b[-1]) if best is None else best


def render(sig: np.ndarray) -> str:
    return sig.astype(">u2").tobytes().hex()


def fingerprints(docs: DataFrame, lex: Lexicon, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint."""
    shared = docs.sparkSession.sparkContext.broadcast(lex.state())

    def run(batches):
        lex = Lexicon(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([render(sketch(t or b"", lex)) for t in b.column(1).to_pylist()], pa.string())], names=["doc_id", "fingerprint"]
            )

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("binary")).mapInArrow(run, "doc_id long, fingerprint string")


def in_order(docs: DataFrame, id_col: str, text_col: str, parts: int) -> DataFrame:
    """(bucket, carry, doc_id, text) in partitions whose buckets are id ranges, sorted; the first document of the next
    range comes again at the end of a bucket as its carry row, and the very first one after the last bucket."""
    key = F.coalesce(F.col(id_col).cast("long"), F.lit(-(2**63)))
    d = docs.select(key.alias("key"), F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    edges = sorted(set(d.approxQuantile("key", [i / parts for i in range(1, parts)], 0.2 / parts))) if parts > 1 else []
    edges = [int(e) for e in edges]
    bucket = F.expr(f"size(filter(array({', '.join(f'{e}L' for e in edges if e > -(2**63))}), e -> key >= e))") if [e for e in edges if e > -(2**63)] else F.lit(0)
    d = d.withColumn("bucket", bucket)
    firsts = sorted((r["bucket"], r["k"]) for r in d.groupBy("bucket").agg(F.min("key").alias("k")).collect())
    heads = [(k, firsts[i - 1][0]) for i, (_, k) in enumerate(firsts)]  # one row per bucket
    d = d.join(F.broadcast(docs.sparkSession.createDataFrame(heads, "key long, to int")), "key", "left")
    one = lambda b, c: F.struct(F.col(b).alias("bucket"), F.lit(c).alias("carry"))
    d = d.withColumn("at", F.explode(F.when(F.col("to").isNull(), F.array(one("bucket", 0))).otherwise(F.array(one("bucket", 0), one("to", 1)))))
    d = d.select("at.bucket", "at.carry", "key", "doc_id", "text")
    return d.repartition(parts, "bucket").sortWithinPartitions("bucket", "carry", "key", "text").select("bucket", "carry", "doc_id", "text")


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edited_likeness(docs: DataFrame, lex: Lexicon, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited form (last quarter replaced by the head of the next document)."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(lex.state())

    def run(batches):
        lex = Lexicon(shared.value)
        last = None  # bucket, id, text, sketch
        done = None  # the bucket whose carry row is past
        rows: list[tuple] = []

        def pair(doc, nxt):
            _, i, t, s = doc
            k = len(t) // 4
            edited = t[: len(t) - k] + nxt[2][:k]
            e = sketch(edited.encode("utf-8", "surrogatepass"), lex) if k else s
            return i, len(t), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), render(s), render(e), likeness(s, e), likeness(s, nxt[3])

        for b in batches:
            for bucket, carry, i, t in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if carry and bucket == done:
                    continue
                doc = (bucket, i, t, sketch(t.encode("utf-8", "surrogatepass"), lex))
                if last is not None:
                    rows.append(pair(last, doc))
                last = None if carry else doc
                if carry:
                    done = bucket
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in map(list, zip(*rows, strict=True))], schema=SHAPE)
                rows.clear()

    return in_order(docs, id_col, text_col, 3 * shuffle_partitions(spark)).mapInArrow(run, SCHEMA)


SHAPE = pa.schema(
    [("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())]
)


def op9_imatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return edited_likeness(docs, lexicon(docs))


QUERIES = {"op9_imatch": op9_imatch}
