"""Quality scoring from weak labels.

Labellers look at a text and vote good (1), bad (0) or abstain (2): marked-up words, shouting,
table debris, repeated words, repeated lines, word lengths, sentence ends, sheer size.  The
votes of *all* documents are counted per vote pattern (at most 3^8 patterns, one partial
aggregate); expectation-maximisation over the pattern counts estimates every labeller's
accuracy and, with that, the posterior of each pattern.  The posteriors are the soft labels of
a logistic scorer over hashed word shapes and repetition marks, fitted on a hash sample of about
``FIT_ROWS`` documents.  The scorer's probability is the score.

Null and empty texts: every labeller abstains but the one for size; they are scored like any.
An empty table gives an empty result.  Repeated rows give repeated results.  ``kept`` returns
the input's columns.
"""

from __future__ import annotations

import re
import zlib
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

FIT_ROWS = 6000
DIMS = 1 << 12
LABELLERS = ("marks", "shouting", "debris", "word_repeats", "line_repeats", "word_length", "sentences", "size")
GOOD, BAD, ABSTAIN = 1, 0, 2
SLANDER = 0.003


def measure(text: str | None) -> tuple:
    """(words, lines, distinct words, words ending in a triple mark, letters, upper-case letters,
    lone bars, repeated lines, lines ending a sentence, neighbouring equal words)."""
    text = text or ""
    words = text.split()
    lines = [x for x in text.split("\n") if x]
    marked = len(_marks(text))
    upper = len(_upper(text))
    lower = len(_lower(text))
    same = sum(map(str.__eq__, words, words[1:])) if words else 0
    return (len(words), len(lines), len(set(words)), marked, lower + upper, upper, words.count("|"), len(lines) - len(set(lines)), sum(x[-1] in ".!?:;\"'" for x in lines), same, len(text))


_marks = re.compile(r"([#$%&*!?=~_+-])\1\1+(?=\s|$)|!!(?=\s|$)").findall
_upper = re.compile(r"[A-ZÀ-ÖØ-Þ]").findall
_lower = re.compile(r"[a-zß-öø-ÿ]").findall


def votes(m: tuple) -> tuple:
    n, lines, distinct, marked, letters, upper, bars, again, ended, same, chars = m
    few = n < 12
    return (
        ABSTAIN if n == 0 else BAD if marked > 0.2 * n else ABSTAIN,
        ABSTAIN if letters < 10 else BAD if upper > 0.5 * letters else ABSTAIN,
        ABSTAIN if n == 0 else BAD if bars > 0.12 * n else ABSTAIN,
        ABSTAIN if few else BAD if same > 0.2 * n or distinct < 0.12 * n else ABSTAIN,
        ABSTAIN if lines < 3 else BAD if again > 0.3 * lines else ABSTAIN,
        ABSTAIN if n == 0 else GOOD if 3 <= chars / n <= 11 else BAD,
        ABSTAIN if lines == 0 else GOOD if ended > 0.7 * lines else ABSTAIN,
        BAD if n < 3 else ABSTAIN if n < 15 else GOOD,
    )


def pattern_of(m: tuple) -> int:
    code = 0
    for v in votes(m):
        code = code * 3 + v
    return code


def unpack(code: np.ndarray) -> np.ndarray:
    out = np.zeros((len(code), len(LABELLERS)), np.int64)
    for k in range(len(LABELLERS) - 1, -1, -1):
        out[:, k] = code % 3
        code = code // 3
    return out


class Weak(NamedTuple):
    patterns: np.ndarray
    posterior: np.ndarray  # of good
    accuracy: np.ndarray  # P(vote right | it votes), good and bad side, of each labeller
    prior: float


def expectation_maximisation(patterns: np.ndarray, counts: np.ndarray, rounds: int = 200) -> Weak:
    """Class-conditional vote probabilities by EM over pattern counts; an abstention is a vote
    of its own.  Weak priors say that a labeller blames few good texts (at most SLANDER of them);
    how many of the bad ones it finds, and what its praise is worth, the counts tell."""
    v = unpack(patterns)
    w = counts / max(1.0, counts.sum())
    one = np.stack([(v == k).astype(float) for k in (BAD, GOOD, ABSTAIN)], axis=2)  # pattern, labeller, vote
    q = np.where((v == BAD).any(1), 0.1, 0.95)
    prior, theta = 0.5, np.zeros((2, v.shape[1], 3))
    for _ in range(rounds):
        prior = float(np.clip((w * q).sum(), 0.02, 0.98))
        for c, mass in ((1, w * q), (0, w * (1 - q))):
            t = np.einsum("p,pkv->kv", mass, one) + 1e-4
            theta[c] = t / t.sum(1, keepdims=True)
        theta[1, :, BAD] = np.minimum(theta[1, :, BAD], SLANDER)
        theta[0, :, BAD] = np.maximum(theta[0, :, BAD], 2 * theta[1, :, BAD])
        theta /= theta.sum(2, keepdims=True)
        logit = np.log(prior / (1 - prior)) + np.einsum("pkv,kv->p", one, np.log(theta[1]) - np.log(theta[0]))
        new = 1 / (1 + np.exp(-np.clip(logit, -30, 30)))
        done = np.abs(new - q).max() < 1e-7
        q = new
        if done:
            break
    right = np.c_[theta[1, :, GOOD] / (theta[1, :, GOOD] + theta[1, :, BAD]), theta[0, :, BAD] / (theta[0, :, GOOD] + theta[0, :, BAD])]
    return Weak(patterns, q, right, prior)


_shape_cache: dict[str, int] = {}
_letters = str.maketrans({**{chr(c): "a" for c in [*range(97, 123), *range(0xDF, 0xF7), *range(0xF8, 0x100)]}, **{chr(c): "A" for c in [*range(65, 91), *range(0xC0, 0xD7), *range(0xD8, 0xDF)]}, **{chr(c): "0" for c in range(48, 58)}})
_runs = re.compile(r"(.)\1+").sub


def shape_slot(word: str) -> int:
    k = _shape_cache.get(word)
    if k is None:
        if len(_shape_cache) > 200_000:
            _shape_cache.clear()
        k = _shape_cache[word] = zlib.crc32(_runs(r"\1\1", word.translate(_letters))[:24].encode("utf-8", "replace")) % (DIMS - 64)
    return k


def hashed(text: str | None, m: tuple) -> dict[int, float]:
    """Sparse features: shares of word shapes, and marks of repetition and size."""
    n, lines, distinct, marked, letters, upper, bars, again, ended, same, chars = m
    x: dict[int, float] = {}
    if n:
        slots = list(map(shape_slot, (text or "").split()))
        for k in set(slots):
            x[k] = slots.count(k) / n if n < 64 else 0.0
        if n >= 64:
            for k, c in zip(*np.unique(np.array(slots), return_counts=True)):
                x[int(k)] = c / n
    base = DIMS - 64
    x |= {base: 1.0, base + 1: same / max(1, n), base + 2: distinct / max(1, n), base + 3: again / max(1, lines), base + 4: ended / max(1, lines),
          base + 5: upper / max(1, letters), base + 6: min(1.0, np.log1p(n) / 8), base + 7: float(n < 3), base + 8: bars / max(1, n), base + 9: marked / max(1, n), base + 10 + min(9, int(chars / max(1, n))): 1.0}
    return x


def fit_scorer(rows: list, label: np.ndarray, rounds: int = 120) -> np.ndarray:
    """L2 logistic regression on soft labels by accelerated gradient steps over sparse rows."""
    r = np.repeat(np.arange(len(rows)), [len(x) for x in rows])
    c = np.array([k for x in rows for k in x], np.int64)
    v = np.array([z for x in rows for z in x.values()])
    w, prev = np.zeros(DIMS), np.zeros(DIMS)
    for t in range(rounds):
        u = w + (t / (t + 3)) * (w - prev)
        p = 1 / (1 + np.exp(-np.bincount(r, v * u[c], minlength=len(rows))))
        g = np.bincount(c, v * (p - label)[r], minlength=DIMS) / len(rows) + 1e-4 * u
        prev, w = w, u - 2.0 * g
    return w


class Model(NamedTuple):
    weak: Weak
    weights: np.ndarray


def vote_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(pattern, n) over all documents."""
    def run(batches):
        for b in at.sub_batches(batches, 512):
            codes, n = np.unique(np.array([pattern_of(measure(t)) for t in b.column(0).to_pylist()], np.int64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(codes), pa.array(n.astype(np.int64))], names=["pattern", "n"])

    return docs.select(text_col).mapInArrow(at.frugal(run), "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, text_col: str = "text", fit_rows: int = FIT_ROWS) -> Model:
    got = sorted((r.pattern, r.n) for r in vote_counts(docs, text_col).collect())  # at most 3^8 rows
    if not got:
        return Model(Weak(np.zeros(0, np.int64), np.zeros(0), np.zeros((8, 2)), 0.5), np.zeros(DIMS))
    weak = expectation_maximisation(np.array([g[0] for g in got]), np.array([g[1] for g in got], float))
    total = sum(g[1] for g in got)
    of = dict(zip(weak.patterns.tolist(), weak.posterior.tolist()))
    sample = docs.select(F.col(text_col).alias("text")).where(at.unit_hash("text") < min(1.0, fit_rows / total))

    def run(batches):
        for b in at.sub_batches(batches, 256):
            keys, vals, post = [], [], []
            for t in b.column(0).to_pylist():
                m = measure(t)
                x = hashed(t, m)
                keys.append(list(x)), vals.append(list(map(float, x.values()))), post.append(of.get(pattern_of(m), 0.5))
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.list_(pa.int32())), pa.array(vals, pa.list_(pa.float64())), pa.array(post, pa.float64())], names=["k", "v", "y"])

    rows = sample.mapInArrow(at.frugal(run), "k array<int>, v array<double>, y double").distinct().collect()
    rows = sorted((tuple(r.k), tuple(r.v), r.y) for r in rows)
    weights = fit_scorer([dict(zip(r[0], r[1])) for r in rows], np.array([r[2] for r in rows])) if rows else np.zeros(DIMS)
    return Model(weak, weights)


def score(text: str | None, m: tuple, weights: np.ndarray) -> float:
    x = hashed(text, m)
    return float(1 / (1 + np.exp(-sum(weights[k] * v for k, v in x.items()))))


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, weak_label (posterior of good by the votes), keep of every row."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    of = dict(zip(model.weak.patterns.tolist(), model.weak.posterior.tolist()))
    held = docs.sparkSession.sparkContext.broadcast((of, model.weights))

    def run(batches):
        post, w = held.value
        for b in at.sub_batches(batches, 512):
            s, weak = [], []
            for t in b.column(1).to_pylist():
                m = measure(t)
                s.append(score(t, m, w))
                weak.append(post.get(pattern_of(m), 0.5))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s, pa.float64()), pa.array(weak, pa.float64()), pa.array([x >= 0.5 for x in s], pa.bool_())], names=["doc_id", "score", "weak_label", "keep"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, score double, weak_label double, keep boolean")


def kept(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows whose score is at least 0.5, with the input's columns."""
    held = docs.sparkSession.sparkContext.broadcast(model.weights)
    place = docs.columns.index(text_col)

    def run(batches):
        for b in at.sub_batches(batches, 512):
            yield b.filter(pa.array([score(t, measure(t), held.value) >= 0.5 for t in b.column(place).to_pylist()], pa.bool_()))

    return docs.mapInArrow(at.frugal(run), docs.schema)
