"""SentencePiece encoding by a streaming Viterbi search, and decoding.

The vocabulary comes from a public model file (its path is a parameter). The search walks the text once with a trie
of pieces and keeps scores only for the positions that a piece may still end at, so at most the longest piece ahead.
Back pointers are kept until all surviving paths meet in one boundary; then everything before it is committed. Where
no piece of the vocabulary has a space mark behind another character, a mark that follows a character is such a
boundary for every path, so the stretches between them are searched on their own and remembered in a bounded table.

Scores: a unigram model's own. The scores of a merge model are ranks, not probabilities; there rank r counts as
-ln(r + 1) - 2.4 (a Zipf law over the vocabulary). A character without a piece falls back to the pieces of its
bytes, each 10 below the least score. Of equal paths the one with the longer last piece wins.

Defined results: null and empty text give no ids; other text gets the dummy prefix; a literal space mark in a text
decodes to a space, as the model's format has it, and every other text comes back whole; repeated rows give one row
each; an empty table gives an empty result; only id and text columns are read.
"""

from __future__ import annotations

import hashlib
import math
import re
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

MARK = "▁"
REMEMBERED = 400_000
SHORT = 64  # characters of a stretch that is searched at once and remembered
UNIT = 1 << 24  # scores are summed as whole numbers, so that ties don't hang on where a sum began
_STRETCH = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")


def default_model() -> str:
    from nbr_rank import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def load_vocabulary(model_file: str, merge_scores: bool | None = None) -> list[tuple[str, float, int]]:
    """(piece, score, byte value or -1) by id; control and unknown pieces have an empty text."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    n = sp.get_piece_size()
    score = [sp.get_score(i) for i in range(n)]
    if merge_scores is None:  # merge ranks are whole numbers that go down by one
        own = [score[i] for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        merge_scores = all(float(s).is_integer() for s in own[:1000])
    out = []
    for i in range(n):
        if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
            out.append(("", 0.0, -1))
        elif sp.is_byte(i):
            out.append(("", 0.0, int(sp.id_to_piece(i)[3:5], 16)))
        else:
            out.append((sp.id_to_piece(i), -math.log(1 - min(score[i], 0.0)) - 2.4 if merge_scores else score[i], -1))
    return out


class Coder:
    """Encodes and decodes with one vocabulary."""

    def __init__(self, vocabulary: list[tuple[str, float, int]]):
        root: dict = {}
        self.pieces: list[bytes] = []
        self.of_byte: dict[int, int] = {}
        least = min((s for p, s, _ in vocabulary if p), default=0.0)
        self.fallback = round((least - 10.0) * UNIT)
        self.longest = 1
        self.splits = True
        for i, (piece, score, byte) in enumerate(vocabulary):
            self.pieces.append(bytes([byte]) if byte >= 0 else piece.replace(MARK, " ").encode())
            if byte >= 0:
                self.of_byte[byte] = i
            if piece:
                node = root
                for c in piece[:-1]:
                    node = node.setdefault(c, [{}, -1, 0])[0]
                node.setdefault(piece[-1], [{}, -1, 0])[1:] = i, round(score * UNIT)
                self.longest = max(self.longest, len(piece))
                self.splits &= MARK not in piece.lstrip(MARK)
        self.steps = root  # character: next node, id or -1, score
        self.known: dict[str, array] = {}

    def search_short(self, s: str) -> array:
        """The ids of search() for a stretch whose back pointers are few: they are kept to its end."""
        n = len(s)
        best: list[int | None] = [None] * (n + 1)
        best[0] = 0
        start, piece = [0] * (n + 1), [-1] * (n + 1)
        steps, fallback = self.steps, self.fallback
        for i in range(n):
            here = best[i]
            node, j = steps, i
            alone = False
            for c in s[i:] if i else s:
                step = node.get(c)
                if step is None:
                    break
                j += 1
                node, which, score = step
                if which >= 0:
                    if j == i + 1:
                        alone = True
                    old = best[j]
                    if old is None or here + score > old:
                        best[j], start[j], piece[j] = here + score, i, which
            if not alone:
                total = here + fallback * len(s[i].encode("utf-8", "surrogatepass"))
                old = best[i + 1]
                if old is None or total > old:
                    best[i + 1], start[i + 1], piece[i + 1] = total, i, -1
        ids: list[int] = []
        while n:
            if piece[n] >= 0:
                ids.append(piece[n])
            else:
                ids.extend(self.of_byte.get(b, 0) for b in reversed(s[start[n] : n].encode("utf-8", "surrogatepass")))
            n = start[n]
        return array("i", ids[::-1])

    def search(self, s: str, out: array) -> int:
        """Appends the ids of the best path through s; returns the most back pointers that were held at once."""
        n, longest = len(s), self.longest
        best = {0: 0}
        back: dict[int, tuple[int, int]] = {}  # position -> start of its last piece, id (-1: bytes)
        done = held = 0
        root, fallback = self.steps, self.fallback
        for i in range(n):
            here = best.pop(i)
            node, j = root, i
            alone = False
            while j < n:
                step = node.get(s[j])
                if step is None:
                    break
                j += 1
                node, which, score = step
                if which >= 0:
                    alone |= j == i + 1
                    total = here + score
                    old = best.get(j)
                    if old is None or total > old:
                        best[j] = total
                        back[j] = (i, which)
            if not alone:
                total = here + fallback * len(s[i].encode("utf-8", "surrogatepass"))
                old = best.get(i + 1)
                if old is None or total > old:
                    best[i + 1] = total
                    back[i + 1] = (i, -1)
            if len(back) > 2 * longest and i % longest == 0:
                held = max(held, len(back))
                ends = set(best)
                while len(ends) > 1:
                    top = max(ends)
                    ends.discard(top)
                    ends.add(back[top][0])
                done = self._commit(s, back, done, ends.pop(), out)
        self._commit(s, back, done, n, out)
        return max(held, len(back))

    def _commit(self, s: str, back: dict[int, tuple[int, int]], done: int, upto: int, out: array) -> int:
        """Writes the path from `done` to the boundary `upto` and forgets what lies before it."""
        if upto <= done:
            return done
        path, at = [], upto
        while at > done:
            start, piece = back[at]
            path.append((start, at, piece))
            at = start
        for start, end, piece in reversed(path):
            if piece >= 0:
                out.append(piece)
            else:
                out.extend(self.of_byte.get(b, 0) for b in s[start:end].encode("utf-8", "surrogatepass"))
        for k in [k for k in back if k <= upto]:
            del back[k]
        return upto

    def encode(self, text: str) -> array:
        out = array("i")
        if not text:
            return out
        s = MARK + text.replace(" ", MARK)
        if not self.splits:
            self.search(s, out)
            return out
        known = self.known
        for piece in _STRETCH.findall(s):
            ids = known.get(piece)
            if ids is None:
                if len(piece) <= SHORT:
                    ids = self.search_short(piece)
                    if len(known) >= REMEMBERED:
                        known.clear()
                    known[piece] = ids
                else:
                    ids = array("i")
                    self.search(piece, ids)
            out.extend(ids)
        return out

    def decode(self, ids) -> str:
        text = b"".join(map(self.pieces.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if text[:1] == " " else text


SCHEMA = "doc_id long, n_ids long, ids array<int>, decoded_sha256 string"


def encode_decode(docs: DataFrame, model_file: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_ids, ids, and the digest of the text that the ids decode to."""
    vocabulary = load_vocabulary(model_file or default_model())
    shared = docs.sparkSession.sparkContext.broadcast({"vocabulary": vocabulary})  # as many entries as the model has pieces

    def run(batches):
        held = shared.value  # stays with the worker, and so do its trie and what it remembers
        coder = held.get("coder") or held.setdefault("coder", Coder(held["vocabulary"]))
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                b = whole.slice(at, 1000)
                ids = [coder.encode(t or "") for t in b.column(1).to_pylist()]
                sizes = list(map(len, ids))
                flat = np.concatenate([np.frombuffer(x, np.int32) for x in ids if x] or [np.zeros(0, np.int32)])
                lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), pa.array(flat))
                digest = [hashlib.sha256(coder.decode(x).encode()).hexdigest() for x in ids]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), lists, pa.array(digest, pa.string())], names=["doc_id", "n_ids", "ids", "decoded_sha256"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(run, SCHEMA)


def decode(rows: DataFrame, model_file: str | None = None) -> DataFrame:
    """doc_id, text of rows (doc_id, ids). Null ids decode to the empty text."""
    shared = rows.sparkSession.sparkContext.broadcast(load_vocabulary(model_file or default_model()))

    def run(batches):
        coder = Coder(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([coder.decode(x or []) for x in b.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return rows.select(F.col("doc_id").cast("long"), "ids").mapInArrow(run, "doc_id long, text string")


def op10_sentencepiece_viterbi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents"))


QUERIES = {"op10_sentencepiece_viterbi": op10_sentencepiece_viterbi}
