"""Toxicity by a chain of linear classifiers.

Categories are predicted one after another; each later model gets the earlier categories' probabilities as features.
While it is trained these are out-of-fold predictions, so it learns from probabilities as they will come. The models
are logistic regressions over word and word-beginning features (3 to 8 letters, so that inflected forms of a stem
count together) and a few style measures. Features are picked by a two-sided test against each category.

The `labels` table holds two marks, so the chain has these categories: low_quality (quality is 0), toxic (toxic is
1), both at once (toxic_low). A document is rejected if its toxic probability is at least the threshold.

Fitting uses at most `train_rows` labelled ids, taken by hash over the whole table (the least text of a repeated
id); counting features and predicting run distributed, and predicting covers every document.

Defined results: null text is empty text; null marks count as 0 for that category; of equal scores the feature
that comes first in order is picked; without labelled rows of both
kinds a category's probability is its smoothed share (0 without any row); repeated ids give one row each; an empty
table gives an empty result; only the named columns are read.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

CATEGORIES = ("low_quality", "toxic", "toxic_low")
TRAIN_ROWS = 8_000
PER_CATEGORY = 512
BEGINNINGS = (3, 4, 5, 6, 7, 8)
LEAST_COUNT = 3
FLUSH_FEATURES = 200_000
FOLDS = 5
THRESHOLD = 0.25
N_STYLE = 6
_WORD = re.compile(r"[^\W\d_]+")


def word_features(text: str) -> set[str]:
    """Words (marked by a leading '=') and their beginnings of 3 to 8 letters."""
    words = set(_WORD.findall(text.lower()))
    out = {"=" + w for w in words}
    for k in BEGINNINGS:
        out.update(w[:k] for w in words if len(w) >= k)
    return out


def style(text: str) -> list[float]:
    """Constant, length, and the shares of capitals, marks, distinct words, line ends."""
    n = max(1, len(text))
    words = text.split()
    upper = sum(map(str.isupper, text)) / n
    marks = sum(text.count(c) for c in "#*$%&!|<>{}=") / n
    return [1.0, np.log(n) / 10, upper, min(1.0, 10 * marks), len(set(words)) / max(1, len(words)), min(1.0, 50 * text.count("\n") / n)]


def _active(text: str, index: dict[str, int]) -> list[int]:
    out = set()
    get = index.get
    for w in set(_WORD.findall(text.lower())):
        for key in ("=" + w, *[w[:k] for k in BEGINNINGS]):
            at = get(key)
            if at is not None and (key[0] == "=" or len(w) >= len(key)):
                out.add(at)
    return sorted(out)


def _sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def logistic(x: np.ndarray, y: np.ndarray, n_presence: int, ridge: float = 3.0, rounds: int = 120) -> np.ndarray:
    """Weights by accelerated gradient steps on the ridge-penalised likelihood.

    The first n_presence columns (0 or 1) are scaled by their smoothed log-ratio between the classes, so that rare but
    pure features aren't shrunk away; the weights returned are for the unscaled columns.
    """
    pos, neg = x[y == 1, :n_presence].sum(0), x[y == 0, :n_presence].sum(0)
    scale = np.ones(x.shape[1], np.float32)
    scale[:n_presence] = np.log((pos + 0.5) / (y.sum() + 1)) - np.log((neg + 0.5) / (len(y) - y.sum() + 1))
    x = x * scale
    w = np.zeros(x.shape[1], np.float32)
    lip = 0.25 * _norm(x) + ridge
    z, t = w.copy(), 1.0
    for _ in range(rounds):
        g = x.T @ (_sigmoid(x @ z) - y) + ridge * z
        new = (z - g / lip).astype(np.float32)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        z = (new + (t - 1) / t2 * (new - w)).astype(np.float32)
        w, t = new, t2
    return w * scale


def _norm(x: np.ndarray) -> float:
    """Largest eigenvalue of x'x by power steps, a little enlarged."""
    v = np.ones(x.shape[1], np.float32)
    s = 1.0
    for _ in range(12):
        v = x.T @ (x @ v)
        s = float(np.linalg.norm(v))
        v = v / max(s, 1e-9)
    return 1.05 * s


def fit_chain(x: np.ndarray, ys: np.ndarray, fold: np.ndarray, n_presence: int) -> list:
    """One model per category; a float stands for a constant probability."""
    models, feats = [], x.astype(np.float32)
    for y in ys:
        n, k = len(y), float(y.sum())
        if k < 1 or n - k < 1:
            models.append((k + 0.5) / (n + 1) if n else 0.0)
            oof = np.full(n, models[-1], np.float32)
        else:
            models.append(logistic(feats, y, n_presence))
            oof = np.zeros(n, np.float32)
            for f in range(FOLDS):
                out = fold == f
                oof[out] = _sigmoid(feats[out] @ logistic(feats[~out], y[~out], n_presence))
        feats = np.concatenate([feats, oof[:, None]], 1)
    return models


def predict_chain(models: list, x: np.ndarray) -> np.ndarray:
    """(rows, categories) probabilities."""
    feats, out = x.astype(np.float32), []
    for m in models:
        p = np.full(len(feats), m, np.float32) if isinstance(m, float) else _sigmoid(feats @ m).astype(np.float32)
        out.append(p)
        feats = np.concatenate([feats, p[:, None]], 1)
    return np.stack(out, 1)


def _matrix(rows: list[tuple[list[int], list[float]]], n: int) -> np.ndarray:
    x = np.zeros((len(rows), n + N_STYLE), np.float32)
    for i, (active, s) in enumerate(rows):
        x[i, active] = 1.0
        x[i, n:] = s
    return x


def train(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, per_category: int = PER_CATEGORY) -> tuple[dict[str, int], list]:
    """(feature index, chain of models)."""
    marks = labels.select(
        F.col("doc_id").cast("long").alias("i"),
        (F.coalesce(F.col("quality"), F.lit(1)) == 0).cast("int").alias("low"),
        (F.coalesce(F.col("toxic"), F.lit(0)) == 1).cast("int").alias("tox"),
    ).where("i is not null")
    marks = marks.groupBy("i").agg(F.max("low").alias("low"), F.max("tox").alias("tox")).withColumn("h", F.xxhash64("i"))
    marks = marks.orderBy("h", "i").limit(train_rows)
    sample = docs.select(F.col("doc_id").cast("long").alias("i"), F.coalesce(F.col("text"), F.lit("")).alias("text")).join(F.broadcast(marks), "i")  # at most train_rows marks
    sample = stored(sample.groupBy("i").agg(F.min(F.struct("text", "low", "tox")).alias("r")).select("i", "r.*"), "toxicity_sample")

    def count(batches):
        n: Counter = Counter()

        def out():
            keys = list(n)
            return pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int32()), pa.array(list(n.values()), pa.int64())], names=["f", "kind", "n"])

        for b in batches:
            for text, low, tox in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                kind = low + 2 * tox
                n.update((f, kind) for f in word_features(text))
                if len(n) > FLUSH_FEATURES:
                    yield out()
                    n.clear()
        yield out()

    total = {r["kind"]: r["n"] for r in sample.groupBy((F.col("low") + 2 * F.col("tox")).alias("kind")).agg(F.count("*").alias("n")).collect()}
    rows = sum(total.values())
    counts = sample.select("text", "low", "tox").mapInArrow(count, "f string, kind int, n long").groupBy("f").agg(*[F.sum(F.when(F.col("kind") == k, F.col("n")).otherwise(0)).alias(f"k{k}") for k in range(4)])
    counts = stored(counts.withColumn("all", F.expr("k0 + k1 + k2 + k3")).where(F.col("all") >= LEAST_COUNT), "toxicity_counts")
    chosen: dict[str, int] = {}
    for with_kind in ((1, 3), (2, 3), (3,)):
        pos = sum(total.get(k, 0) for k in with_kind)
        if not 0 < pos < rows:
            continue
        share = pos / rows
        hit = sum((F.col(f"k{k}") for k in with_kind), F.lit(0))
        z = F.abs(hit - F.col("all") * share) / F.sqrt(F.col("all") * share * (1 - share) + 1e-9)
        z = z * F.sqrt(F.greatest(1 - F.col("all") / (rows + 1.0), F.lit(0.0)))
        for r in counts.select("f", z.alias("z")).orderBy(F.desc("z"), "f").limit(per_category).collect():
            chosen.setdefault(r["f"], len(chosen))

    def encode(batches):
        for b in batches:
            ids, texts, lows, toxs = (c.to_pylist() for c in b.columns)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(lows, pa.int32()), pa.array(toxs, pa.int32()), pa.array([_active(t, chosen) for t in texts], pa.list_(pa.int32())), pa.array([style(t) for t in texts], pa.list_(pa.float64()))],
                names=["i", "low", "tox", "active", "style"],
            )

    got = sample.select("i", "text", "low", "tox").mapInArrow(encode, "i long, low int, tox int, active array<int>, style array<double>").toPandas()
    got = got.sort_values("i")
    x = _matrix(list(zip(got["active"], got["style"], strict=True)), len(chosen))
    low, tox = got["low"].to_numpy(np.float32), got["tox"].to_numpy(np.float32)
    fold = (got["i"].to_numpy(np.int64).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) % FOLDS
    return chosen, fit_chain(x, np.stack([low, tox, low * tox]), fold, len(chosen))


SCHEMA = "doc_id long, p_low_quality double, p_toxic double, p_toxic_low double, toxic boolean"


def scores(docs: DataFrame, model: tuple[dict[str, int], list], threshold: float = THRESHOLD) -> DataFrame:
    """Probabilities of each category and the decision, for every document."""

    def run(batches):
        index, models = model
        for b in batches:
            p = np.concatenate([predict_chain(models, _matrix([(_active(t or "", index), style(t or "")) for t in b.column(1).slice(at, 1000).to_pylist()], len(index))) for at in range(0, b.num_rows, 1000)] or [np.zeros((0, 3))])
            p = p.astype(float).round(6)
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(p[:, j]) for j in range(3)], pa.array(p[:, 1] >= threshold)], names=["doc_id", "p_low_quality", "p_toxic", "p_toxic_low", "toxic"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text")).mapInArrow(run, SCHEMA)


def clean(docs: DataFrame, model: tuple[dict[str, int], list], threshold: float = THRESHOLD) -> DataFrame:
    """docs without those that the chain rejects; all columns stay."""

    def run(batches):
        index, models = model
        for b in batches:
            at = b.schema.get_field_index("text")
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                p = predict_chain(models, _matrix([(_active(t or "", index), style(t or "")) for t in part.column(at).to_pylist()], len(index)))
                yield part.filter(pa.array(p[:, 1].astype(float).round(6) < threshold))

    return docs.mapInArrow(run, docs.schema)


def op1_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return scores(docs, train(docs, table(spark, sf_dir, "labels")))


QUERIES = {"op1_toxicity_chain": op1_toxicity_chain}
