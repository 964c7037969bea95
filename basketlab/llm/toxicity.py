"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over a block-max index.

Terms are words and word beginnings (``PREFIXES`` letters of longer words) that toxic
labelled rows hold more often than the others; all other words of a text fold into one
background term, so that a text's direction also tells how dense its terms are.  Weights
are (1 + ln tf) * idf, normalised.  The examples are an inverted index in blocks of
``BLOCK`` rows with the largest weight of each (term, block).  A search adds up the block
maxima, scores blocks from the highest bound on, and stops when no bound beats the k-th
score: the k nearest are exact, ties go to the smaller example number.  Votes are weighted
by distance, and a logistic curve fitted on leave-one-out votes calibrates the score.

Fitting: hash samples of about ``TOXIC_ROWS`` and ``CLEAN_ROWS`` labelled rows; terms are
counted as rows and ranked by a top-``MAX_TERMS`` query, so the driver gets only the terms
and the examples' sparse vectors.

Null and empty texts have only a (zero) background and get the base rate of such texts.
Labels that are null don't count; a doc_id with several labels counts with each.  Without
labelled rows every score is 0.  Repeated rows and very long texts are scored like any.
"""

from __future__ import annotations

import math
import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

TOXIC_ROWS = 3000
CLEAN_ROWS = 6000
MAX_TERMS = 600
MIN_ROWS = 5
PREFIXES = (4, 5, 6, 7, 8, 9)
BLOCK = 64
NEIGHBOURS = 15
CACHE = 300_000

words = re.compile(r"[^\W\d_]+").findall


def terms_of(word: str) -> list[str]:
    """The word itself and its beginnings (marked by a hyphen)."""
    return [word, *(word[:n] + "-" for n in PREFIXES if len(word) > n)]


class Model(NamedTuple):
    terms: dict  # term -> number; 0 is the background
    idf: np.ndarray
    label: np.ndarray
    ids: np.ndarray
    rows: list  # sparse unit vectors ([term], [weight]) of the examples
    curve: tuple  # intercept and slope on the logit of the vote


class BlockMaxIndex:
    """Top-k by inner product over sparse non-negative rows; exact."""

    def __init__(self, rows: list, n_terms: int):
        self.n = len(rows)
        self.n_blocks = -(-self.n // BLOCK) if self.n else 0
        row = np.repeat(np.arange(self.n), [len(t) for t, _ in rows]) if rows else np.zeros(0, int)
        term = np.concatenate([t for t, _ in rows]).astype(np.int64) if rows else np.zeros(0, int)
        weight = np.concatenate([w for _, w in rows]) if rows else np.zeros(0)
        order = np.lexsort((row, term))
        self.row, self.weight, term = row[order], weight[order], term[order]
        cell = term * max(1, self.n_blocks) + self.row // BLOCK
        self.start = np.searchsorted(cell, np.arange(n_terms * max(1, self.n_blocks) + 1))
        self.peak = np.zeros(n_terms * max(1, self.n_blocks))
        np.maximum.at(self.peak, cell, self.weight)
        self.peak = self.peak.reshape(n_terms, max(1, self.n_blocks))

    def search(self, term: list, weight: list, k: int, skip: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """(row numbers, scores) of the k best rows, best first; ``skip`` is left out."""
        if not self.n:
            return np.zeros(0, int), np.zeros(0)
        bound = np.asarray(weight) @ self.peak[term]
        order = np.argsort(-bound, kind="stable")
        got_rows, got = np.zeros(0, int), np.zeros(0)
        step, i = 2, 0
        while i < len(order):
            chunk = order[i : i + step]
            if len(got) >= k and bound[chunk[0]] < got[k - 1] - 1e-12:
                break
            score = np.zeros((len(chunk), BLOCK))
            for t, q in zip(term, weight):
                base = t * self.n_blocks
                for c, b in enumerate(chunk):
                    s, e = self.start[base + b], self.start[base + b + 1]
                    if s < e:
                        score[c, self.row[s:e] - b * BLOCK] += q * self.weight[s:e]
            rows = (chunk[:, None] * BLOCK + np.arange(BLOCK)).ravel()
            ok = (rows < self.n) & (rows != skip)
            rows, score = np.r_[got_rows, rows[ok]], np.r_[got, score.ravel()[ok]]
            best = np.lexsort((rows, -np.round(score, 12)))[:k]
            got_rows, got = rows[best], score[best]
            i += step
            step = min(64, step * 2)
        return got_rows, got


class Scorer:
    def __init__(self, model: Model):
        self.m = model
        self.index = BlockMaxIndex(model.rows, len(model.terms) + 1)
        self.of_word: dict[str, tuple] = {}
        self.votes: dict[tuple, tuple] = {}

    def counts(self, text: str | None) -> dict[int, int]:
        """Term frequencies; 0 counts the words without terms."""
        tf: dict[int, int] = {}
        if not text:
            return tf
        known, found = self.of_word, words(text.lower())
        if len(known) > CACHE:
            known.clear()
        rest = 0
        for w in found:
            t = known.get(w)
            if t is None:
                t = known[w] = tuple(self.m.terms[x] for x in terms_of(w) if x in self.m.terms)
            if t:
                for x in t:
                    tf[x] = tf.get(x, 0) + 1
            else:
                rest += 1
        if rest:
            tf[0] = rest
        return tf

    def vector(self, tf: dict[int, int]) -> tuple[list, list]:
        term = sorted(tf)
        weight = [(1 + math.log(tf[t])) * self.m.idf[t] for t in term]
        norm = math.sqrt(sum(w * w for w in weight)) or 1.0
        return term, [w / norm for w in weight]

    def vote(self, term: list, weight: list, skip: int = -1) -> tuple[float, list]:
        """Share of label 1 among the nearest, by weights that fall with the distance."""
        rows, cos = self.index.search(term, weight, NEIGHBOURS, skip) if term else (np.zeros(0, int), np.zeros(0))
        if not len(rows):
            return float(self.m.label.mean()) * 0.5 if len(self.m.label) else 0.0, []
        w = 1 / (0.02 + np.maximum(0, 1 - cos))
        return float((w * self.m.label[rows]).sum() / w.sum()), rows[:3].tolist()

    def score(self, text: str | None) -> tuple[float, list]:
        term, weight = self.vector(self.counts(text))
        key = (tuple(term), tuple(round(x, 9) for x in weight))
        hit = self.votes.get(key)
        if hit is None:
            if len(self.votes) > 50_000:
                self.votes.clear()
            raw, near = self.vote(term, weight)
            hit = self.votes[key] = (calibrate(raw, self.m.curve) if len(self.m.label) else 0.0, [int(self.m.ids[r]) for r in near])
        return hit


def calibrate(raw: float, curve: tuple) -> float:
    raw = min(0.995, max(0.005, raw))
    return 1 / (1 + math.exp(-(curve[0] + curve[1] * math.log(raw / (1 - raw)))))


def fit_curve(raw: np.ndarray, label: np.ndarray, weight: np.ndarray) -> tuple:
    """Logistic regression of the label on the logit of the vote (Newton, slightly damped)."""
    raw = np.clip(raw, 0.005, 0.995)
    x = np.c_[np.ones(len(raw)), np.log(raw / (1 - raw))]
    b = np.array([0.0, 1.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-x @ b))
        g = x.T @ (weight * (label - p)) - np.array([0.0, 1e-2]) * (b - np.array([0.0, 1.0]))
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag([1e-6, 1e-2])
        step = np.linalg.solve(h, g)
        b = b + np.clip(step, -1, 1)
        if np.abs(step).max() < 1e-8:
            break
    return float(b[0]), float(max(b[1], 0.1))


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", id_col: str = "doc_id", text_col: str = "text", toxic_rows: int = TOXIC_ROWS, clean_rows: int = CLEAN_ROWS) -> Model:
    lab = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    totals = {r.y: r.n for r in lab.groupBy("y").agg(F.count("*").alias("n")).collect()}
    none = Model({}, np.ones(1), np.zeros(0), np.zeros(0, np.int64), [], (0.0, 1.0))
    if not totals:
        return none
    rate = {y: min(1.0, most / totals[y]) for y, most in ((1, toxic_rows), (0, clean_rows)) if y in totals}
    picked = lab.where(at.unit_hash(F.col("doc_id")) < F.create_map(*[F.lit(x) for kv in rate.items() for x in kv])[F.col("y")])
    text = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where("doc_id is not null")
    sample = text.join(F.broadcast(picked), "doc_id")  # about toxic_rows + clean_rows rows of 12 bytes
    sample = at.checkpointed(sample.repartition(F.col("doc_id")))

    def spread(batches):
        for b in at.sub_batches(batches, 64):
            y, term = [], []
            for t, l in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                got = {x for w in set(words((t or "").lower())) for x in terms_of(w)}
                y += [l] * len(got)
                term += got
            yield pa.RecordBatch.from_arrays([pa.array(term, pa.string()), pa.array(y, pa.int32())], names=["term", "y"])

    distinct = sample.dropDuplicates(["text", "y"]).select("text", "y")
    size = {r.y: r.n for r in distinct.groupBy("y").agg(F.count("*").alias("n")).collect()}
    n1, n0 = max(1, size.get(1, 0)), max(1, size.get(0, 0))
    p1, p0 = (F.col("a") + 0.5) / (n1 + 1), (F.col("b") + 0.5) / (n0 + 1)
    ranked = (
        distinct.mapInArrow(at.frugal(spread), "term string, y int").groupBy("term")
        .agg(F.sum("y").alias("a"), F.sum(1 - F.col("y")).alias("b"))
        .where((F.col("a") >= MIN_ROWS) & (p1 > 4 * p0))
        .withColumn("gain", F.col("a") * F.log(p1 / p0))
        .orderBy(F.desc("gain"), "term").limit(MAX_TERMS)
    )
    terms = {r.term: i for i, r in enumerate(ranked.collect(), 1)}
    bare = Model(terms, np.ones(len(terms) + 1), np.zeros(0), np.zeros(0, np.int64), [], (0.0, 1.0))

    def sparse(batches):
        s = Scorer(bare)
        for b in at.sub_batches(batches, 64):
            tf = [s.counts(t) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([sorted(x) for x in tf], pa.list_(pa.int32())), pa.array([[x[k] for k in sorted(x)] for x in tf], pa.list_(pa.int32()))], names=["doc_id", "y", "term", "tf"])

    got = sample.select("doc_id", "y", "text").mapInArrow(at.frugal(sparse), "doc_id long, y int, term array<int>, tf array<int>").collect()
    # Rows with the same terms stand together, so that block maxima are tight.
    got = sorted(((r.y, tuple(-t for t in reversed(r.term)), tuple(r.tf), r.doc_id, r.term) for r in got if r.term), key=lambda r: (r[1], r[0], r[2], r[3]))
    df = np.zeros(len(terms) + 1)
    for r in got:
        df[list(r[4])] += 1
    idf = np.log((1 + len(got)) / (1 + df)) + 0.3
    m = bare._replace(idf=idf, label=np.array([r[0] for r in got], float), ids=np.array([r[3] for r in got], np.int64))
    s = Scorer(m)
    m = m._replace(rows=[(np.array(t), np.array(w)) for t, w in (s.vector(dict(zip(r[4], r[2]))) for r in got)])
    s = Scorer(m)
    raw = np.array([s.vote(t.tolist(), w.tolist(), skip=i)[0] for i, (t, w) in enumerate(m.rows)])
    weight = np.where(m.label == 1, 1 / rate.get(1, 1), 1 / rate.get(0, 1))
    return m._replace(curve=fit_curve(raw, m.label, weight / weight.mean())) if len(raw) else m


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, predicted, evidence (ids of the nearest examples) of every row."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    held = docs.sparkSession.sparkContext.broadcast(tuple(model))

    def run(batches):
        s = Scorer(Model(*held.value))
        for b in at.sub_batches(batches, 512):
            got = [s.score(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([
                b.column(0), pa.array([g[0] for g in got], pa.float64()), pa.array([int(g[0] >= 0.5) for g in got], pa.int32()),
                pa.array([g[1] for g in got], pa.list_(pa.int64()))], names=["doc_id", "score", "predicted", "evidence"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, score double, predicted int, evidence array<long>")


def accepted(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows whose score stays under 0.5, with the input's columns."""
    held = docs.sparkSession.sparkContext.broadcast(tuple(model))
    place = docs.columns.index(text_col)

    def run(batches):
        s = Scorer(Model(*held.value))
        for b in at.sub_batches(batches, 512):
            yield b.filter(pa.array([s.score(t)[0] < 0.5 for t in b.column(place).to_pylist()], pa.bool_()))

    return docs.mapInArrow(at.frugal(run), docs.schema)
