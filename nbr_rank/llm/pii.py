"""Personal data by a skip-chain conditional random field over candidate segments.

Four kinds are marked: email, ip, card, phone; a fifth, secret (keys, tokens, passwords), is reported beside them. A
set of base patterns gives spans of the four kinds that always stay. The remaining digit runs, '@' tokens and opaque
tokens of a document become nodes of a conditional random field together with the base spans: neighbours in reading
order share a chain factor; segments that repeat or resemble each other anywhere in the document share a skip factor
(equal trailing digits, equal mail name, equal token, or equal length and one character apart). Loopy sum-product
message passing then lets a clearly written number pull a badly written copy of it to the same label. Tokens without a
digit or '@' are observed as plain text; their factors are constants, so they are left out of the graph.

The weights are fitted on at most `train_rows` documents, taken by hash over the whole table. Labels come from the
base patterns and from assignments ("password=...", known key prefixes). The field has to find what these miss, so it
is also shown badly written copies of each labelled segment (a phone without its country code, a card with a slip,
a mail without its domain's end, a bare token), tied to it by a skip edge and carrying its label, and for each of
them `DECOYS` look-alikes of random digits labelled none. By its shape alone such a segment is therefore more likely
nothing; what decides is whether it resembles a clear one in its document. Unary weights are fitted by soft-max
regression, chain and skip factors as smoothed log-ratios of label pairs.

Defined results: null text is empty text and gives no spans; repeated ids give one row each; an empty table gives
an empty result; only the id and text columns are read, so other columns may have any name.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401 - pa.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

KINDS = ("email", "ip", "card", "phone", "secret")
BASE_KINDS = 4
EMAIL, IP, CARD, PHONE, SECRET = range(len(KINDS))
O = len(KINDS)
N_LABELS = O + 1
TRAIN_ROWS = 2000
DECOYS = 3
SLICE_BYTES = 1 << 20

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
#: Candidate segments outside the base spans: an opaque token, a phone with its country code, four groups of four, a
#: phone without it, a plain or dotted run.
_RUN = re.compile(
    r"(?<![A-Za-z0-9_+-])(?=[A-Za-z_+-]*+[0-9])(?=[0-9_+-]*+[A-Za-z])[A-Za-z0-9_+-]{16,}"
    r"|\+[0-9]{1,3}[ .-]?\(?[0-9]{2,4}\)?(?:[ .-][0-9]{2,4}){1,3}(?![0-9])"
    r"|(?<![0-9])[0-9]{4}(?:[ -]?[0-9]{4}){3}(?![0-9])"
    r"|\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9])"
    r"|[0-9]+(?:[.-][0-9]+)*"
)
_AT_STOP = frozenset(" \t\n\r\x0b\x0c@,;<>\"")
_AT_RIGHT = re.compile(r"[^\s@,;<>\"]+")
#: What names a secret just before it.
_NAMED = re.compile(r"(?:pass(?:word|wd|phrase)?|pwd|token|secret|api[_-]?key|access[_-]?key|bearer|auth)[\"' ]{0,3}[:= ][\"' ]{0,3}\Z", re.I)
# Published prefixes of keys.
KEY_PREFIXES = ("AKIA", "ASIA", "ghp_", "gho_", "github_pat_", "glpat-", "sk_live_", "xoxb-", "xoxp-", "AIza")
_LUHN2 = (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)


def luhn(digits: str) -> bool:
    total = sum(map(int, digits[-1::-2])) + sum(_LUHN2[int(d)] for d in digits[-2::-2])
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    last, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        end = at + 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            last = end = m.end()
        at = text.find("@", end)


def _ips(text: str) -> Iterator[tuple[int, int]]:
    for m in _DOTTED.finditer(text):
        run = m.group()
        if run.count(".") < 3:
            continue
        parts, at = run.split("."), m.start()
        for i in range(0, len(parts) - 3, 4):
            four = parts[i : i + 4]
            size = sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p[-4:]) <= 255 for p in four):
                yield at, at + size
            at += size + 1


def _cards(text: str) -> Iterator[tuple[int, int]]:
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16:
            digits = m.group().replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                yield m.span()


def _phones(text: str) -> Iterator[tuple[int, int]]:
    for m in _PHONE.finditer(text):
        if 8 <= sum(c.isdigit() for c in m.group()) <= 15:
            yield m.span()


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) in code points, by kind then start."""
    out = [(0, *s) for s in _emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        out += [(1, *s) for s in _ips(text)]
        out += [(2, *s) for s in _cards(text)]
        if "+" in text:
            out += [(3, *s) for s in _phones(text)]
    return out


def _mails(text: str, at: int, end: int) -> Iterator[tuple[int, int]]:
    """'@' tokens of text[at:end]."""
    a = text.find("@", at, end)
    while a >= 0:
        lo = a
        while lo > at and text[lo - 1] not in _AT_STOP and not text[lo - 1].isspace():
            lo -= 1
        m = _AT_RIGHT.match(text, a + 1, end)
        if lo < a and m:
            yield lo, m.end()
        at = m.end() if m else a + 1
        a = text.find("@", at, end)


def _gaps(text: str, base: list[tuple[int, int, int]]) -> Iterator[tuple[int, int]]:
    """Candidate segments outside the base spans."""
    at = 0
    for start, end in [*sorted((s, e) for _, s, e in base), (len(text), len(text))]:
        if start > at:
            for m in _RUN.finditer(text, at, start):
                yield m.span()
            yield from _mails(text, at, start)
        at = max(at, end)


N_FEATURES = 22


def _digits(s: str) -> str:
    return "".join(c for c in s if c in "0123456789")


def _features(s: str, before: str) -> list[float]:
    """before: the characters just in front of the segment."""
    digits = _digits(s)
    n = len(digits)
    parts = s.split(".")
    letters = sum(c.isalpha() for c in s)
    opaque = letters > 0 and n > 0 and len(s) >= 16 and "@" not in s
    return [
        1.0,
        float("@" in s),
        float("@" in s and "." in s.partition("@")[2]),
        float(len(parts) == 4 and all(p.isascii() and p.isdigit() and len(p) <= 3 for p in parts)),
        float(s[:1] == "+" and n > 0),
        float("(" in s),
        float("-" in s),
        float(" " in s),
        float(n <= 4),
        float(5 <= n <= 7),
        float(8 <= n <= 15),
        float(n == 10),
        float(16 <= n <= 19),
        float(n > 19),
        float(16 <= n <= 19 and not letters and luhn(digits)),
        float("." in s),
        float(letters > 0),
        float(opaque),
        float(opaque and set(s) <= set("0123456789abcdef")),
        float(opaque and len(s) >= 32),
        float(opaque and bool(_NAMED.search(before))),
        float(opaque and s.startswith(KEY_PREFIXES)),
    ]


def _skip_keys(s: str) -> list[tuple]:
    """Segments that share a key may resemble each other; the first key alone is enough."""
    if "@" in s:
        return [("@", s.partition("@")[0].lower())]
    if any(c.isalpha() for c in s):
        h = len(s) // 2
        return [("t", s), ("l", len(s), s[:h]), ("r", len(s), s[h:])] if len(s) >= 16 else []
    d = _digits(s)
    h = len(d) // 2
    return ([("d", d[-7:])] if len(d) >= 7 else []) + ([("l", len(d), d[:h]), ("r", len(d), d[h:])] if len(d) >= 10 else [])


def _alike(a: str, b: str) -> bool:
    """Equal length and at most one character apart."""
    return len(a) == len(b) and sum(x != y for x, y in zip(a, b, strict=True)) <= 1


class _Graph:
    """Documents as one graph: nodes (document, start, end, label or -1), features, chain and skip edges."""

    def __init__(self):
        self.nodes: list[tuple[int, int, int, int]] = []
        self.feats: list[list[float]] = []
        self.chain: list[tuple[int, int]] = []
        self.skip: list[tuple[int, int]] = []

    def add(self, d: int, text: str, base: list[tuple[int, int, int]]) -> None:
        if not base and not _DIGIT.search(text) and "@" not in text:
            return
        own = sorted([(s, e, k) for k, s, e in base] + [(s, e, -1) for s, e in _gaps(text, base)])
        seen: dict[tuple, int] = {}
        for i, (s, e, k) in enumerate(own):
            at = len(self.nodes)
            piece = text[s:e]
            self.nodes.append((d, s, e, k))
            self.feats.append(_features(piece, text[max(0, s - 24) : s]))
            if i:
                self.chain.append((at - 1, at))
            for n, key in enumerate(_skip_keys(piece)):
                other = seen.get(key)
                if other is not None and (other, at) not in self.skip[-3:]:
                    if n == 0 or _alike(*((x if any(map(str.isalpha, x)) else _digits(x)) for x in (piece, text[self.nodes[other][1] : self.nodes[other][2]]))):
                        self.skip.append((other, at))
                seen[key] = at

    def matrix(self) -> np.ndarray:
        return np.array(self.feats, float).reshape(len(self.nodes), N_FEATURES)


def misspelt(kind: int, s: str, rng: random.Random) -> str:
    """A badly written copy of a labelled segment, which the base patterns don't take."""
    d = _digits(s)
    if kind == EMAIL:
        return s.rpartition(".")[0].replace(".", "-", s.partition("@")[2].count(".") - 1) if "." in s.partition("@")[2] else s
    if kind == IP:
        return s.replace(".", "-")
    if kind == CARD:
        i = rng.randrange(len(d))
        wrong = d[:i] + str((int(d[i]) + rng.randint(1, 9)) % 10) + d[i + 1 :]
        return wrong if rng.random() < 0.7 else ".".join(wrong[i : i + 4] for i in range(0, len(wrong), 4))
    if kind == PHONE:
        d = d[-10:]
        return rng.choice([f"({d[:-7]}) {d[-7:-4]}-{d[-4:]}", f"{d[:-7]}-{d[-7:-4]}-{d[-4:]}", d, d[-7:]])
    return s


def _decoy(s: str, rng: random.Random) -> str:
    return "".join(rng.choice("0123456789") if c in "0123456789" else rng.choice("abcdef") if c in "abcdef" else c for c in s)


def fit(texts: list[str]) -> dict[str, np.ndarray]:
    """Piecewise weights from labelled documents, their misspelt copies and decoys: unary (labels x features), chain
    and skip log-factors."""
    g = _Graph()
    for d, text in enumerate(texts):
        g.add(d, text, base_spans(text))
    x = g.matrix()
    y = [k if k >= 0 else SECRET if f[20] or f[21] else O for (*_, k), f in zip(g.nodes, g.feats, strict=True)]
    rng = random.Random(7)
    copies, pairs = [], list(g.skip)
    for i, (d, s, e, _) in enumerate(g.nodes):
        if y[i] != O:
            copy = misspelt(y[i], texts[d][s:e], rng)
            pairs.append((i, len(y)))
            y.append(y[i])
            copies.append(_features(copy, ""))
            for _ in range(DECOYS):
                y.append(O)
                copies.append(_features(_decoy(copy, rng), ""))
    x = np.concatenate([x, np.array(copies, float).reshape(len(copies), N_FEATURES)])
    y = np.array(y, int)
    w = np.zeros((N_LABELS, N_FEATURES))
    w[O, 0] = 1.0
    if len(y):
        hot = np.eye(N_LABELS)[y]
        for step in range(400):
            z = x @ w.T
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            w -= 2.0 / (1 + step / 100) * ((p - hot).T @ x / len(y) + 1e-4 * w)

    def counted(edges, prior):
        c = np.array(prior, float)
        for a, b in edges:
            c[y[a], y[b]] += 1
            c[y[b], y[a]] += 1
        return c / c.sum()

    # documents without any pair leave the priors: chains say nothing, alike segments agree
    chain = counted(g.chain, np.full((N_LABELS, N_LABELS), 20.0))
    skip = counted(pairs, np.full((N_LABELS, N_LABELS), 0.5) + 5 * np.eye(N_LABELS))
    of_chain = np.log(chain) - np.log(chain.sum(1, keepdims=True)) - np.log(chain.sum(0, keepdims=True))
    of_skip = np.log(skip) - 0.5 * np.log(skip.sum(1, keepdims=True)) - 0.5 * np.log(skip.sum(0, keepdims=True))  # rare labels agree no more than others
    return {"unary": w, "chain": 0.5 * of_chain, "skip": of_skip}


def marginals(unary: np.ndarray, edges: np.ndarray, factor: np.ndarray, rounds: int = 10) -> np.ndarray:
    """Loopy sum-product, all messages at once. edges: (m, 2); factor: (m, labels, labels) in logs."""
    belief = unary.copy()
    if len(edges):
        ends = np.concatenate([edges, edges[:, ::-1]])
        pair = np.concatenate([factor, factor.transpose(0, 2, 1)])
        m = len(edges)
        back = np.concatenate([np.arange(m, 2 * m), np.arange(m)])
        msg = np.zeros((2 * m, unary.shape[1]))
        for _ in range(rounds):
            out = belief[ends[:, 0]] - msg[back]
            new = out[:, :, None] + pair
            top = new.max(1, keepdims=True)
            new = np.log(np.exp(new - top).sum(1)) + top[:, 0]
            new -= np.log(np.exp(new - new.max(1, keepdims=True)).sum(1, keepdims=True)) + new.max(1, keepdims=True)
            new = 0.5 * msg + 0.5 * new
            done = np.abs(new - msg).max() < 1e-4
            msg = new
            belief = unary.copy()
            np.add.at(belief, ends[:, 1], msg)
            if done:
                break
    belief = np.exp(belief - belief.max(1, keepdims=True))
    return belief / belief.sum(1, keepdims=True)


def find_spans(texts: list[str], weights: dict[str, np.ndarray]) -> tuple[list, list]:
    """Base spans and all spans of each text, both as (kind, start, end) by kind, then start."""
    bases = [base_spans(t) for t in texts]
    g = _Graph()
    for d, (text, base) in enumerate(zip(texts, bases, strict=True)):
        g.add(d, text, base)
    alls = [list(b) for b in bases]
    label = np.array([k for *_, k in g.nodes], int)
    known = label >= 0
    if not known.all():
        unary = g.matrix() @ weights["unary"].T
        unary[known] = -50.0
        unary[np.flatnonzero(known), label[known]] = 0.0
        edges = np.array(g.chain + g.skip, int).reshape(-1, 2)
        factor = np.concatenate([np.repeat(weights["chain"][None], len(g.chain), 0), np.repeat(weights["skip"][None], len(g.skip), 0)])
        best = marginals(unary, edges, factor)
        pick = best.argmax(1)
        for i in np.flatnonzero(~known & (pick != O) & (best.max(1) > 0.5)):
            d, s, e, _ = g.nodes[i]
            alls[d].append((int(pick[i]), s + (texts[d][s] == "(" and ")" not in texts[d][s:e]), e))
    return bases, [sorted(a) for a in alls]


def sliced(batches, at: int) -> Iterator[pa.RecordBatch]:
    """The batches in parts of about SLICE_BYTES of the text in column `at` (one row may be more)."""
    for b in batches:
        size = np.cumsum(np.nan_to_num(pa.compute.binary_length(b.column(at)).to_numpy(zero_copy_only=False)))
        cuts = np.flatnonzero(np.diff(size // SLICE_BYTES)) + 1
        for lo, hi in zip(np.r_[0, cuts], np.r_[cuts, b.num_rows], strict=True):
            if hi > lo:
                yield b.slice(int(lo), int(hi - lo))


def render(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in spans)


def redact(text: str, spans: list[tuple[int, int, int]]) -> str:
    """Text with each span replaced by its kind in brackets; overlapping spans merge into the first."""
    out, at = [], 0
    for s, e, k in sorted((s, e, k) for k, s, e in spans):
        if s >= at:
            out += [text[at:s], f"<{KINDS[k]}>"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def train(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", train_rows: int = TRAIN_ROWS) -> dict[str, np.ndarray]:
    """Weights from the `train_rows` documents with the least hash among those that hold a digit or '@'."""
    cand = docs.select(F.xxhash64(F.col(id_col)).alias("h"), F.col(text_col).alias("t")).where(F.col("t").rlike("[0-9@]"))
    last = cand.select("h").orderBy("h").limit(train_rows).agg(F.max("h")).first()[0]  # only hashes go to the driver here
    if last is None:
        return fit([])
    rows = cand.where(F.col("h") <= last).select("h", "t").orderBy("h", "t").limit(train_rows).collect()
    return fit([r["t"] for r in rows])


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long, secrets string, n_private long"


def detect(docs: DataFrame, weights: dict[str, np.ndarray], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: counts of base spans, digest of the base spans, all spans of the four kinds and how many
    the field added, spans of secrets, number of all spans."""

    def run(batches):
        for b in sliced(batches, 1):
            texts = [t or "" for t in b.column(1).to_pylist()]
            bases, alls = find_spans(texts, weights)
            secrets = [[x for x in a if x[0] == SECRET] for a in alls]
            alls = [[x for x in a if x[0] != SECRET] for a in alls]
            counts = [[sum(s[0] == k for s in base) for base in bases] for k in range(BASE_KINDS)]
            yield pa.RecordBatch.from_arrays(
                [
                    b.column(0),
                    *[pa.array(c, pa.int64()) for c in counts],
                    pa.array([hashlib.sha256(render(x).encode()).hexdigest() for x in bases]),
                    pa.array([render(x) for x in alls], pa.string()),
                    pa.array([len(a) - len(x) for a, x in zip(alls, bases, strict=True)], pa.int64()),
                    pa.array([render(x) for x in secrets], pa.string()),
                    pa.array([len(a) + len(x) for a, x in zip(alls, secrets, strict=True)], pa.int64()),
                ],
                names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added", "secrets", "n_private"],
            )

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(run, SCHEMA)


def redacted(docs: DataFrame, weights: dict[str, np.ndarray], text_col: str = "text") -> DataFrame:
    """docs with every span of its text replaced; other columns and their order stay. Null text stays null."""
    at = docs.columns.index(text_col)

    def run(batches):
        for b in sliced(batches, at):
            texts = b.column(at).to_pylist()
            _, alls = find_spans([t or "" for t in texts], weights)
            new = [t and redact(t, s) for t, s in zip(texts, alls, strict=True)]
            yield b.set_column(at, b.schema.field(at), pa.array(new, b.schema.field(at).type))

    return docs.mapInArrow(run, docs.schema)


def op2_pii_skip_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return detect(docs, train(docs))


QUERIES = {"op2_pii_skip_chain": op2_pii_skip_chain}
