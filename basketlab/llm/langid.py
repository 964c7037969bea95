"""Language identification by the nearest of several centroids per language.

A text is lower-cased, characters that are no letters become one blank, and the counts
of its 1-, 2- and 3-character grams are hashed to ``DIMS`` coordinates, damped, weighted
by inverse document frequency and normalised.  Every language has several centroids
(spherical k-means over its vectors); the cosine to the nearest one names the language.
A text farther from that centroid than every training text was, by a margin, is rejected.

Fitting: a hash sample of labelled rows, about ``per_language`` of each language and
``MAX_FIT_ROWS`` in all; their vectors, not their texts, reach the driver.

Null texts, empty texts and texts without a letter: ``und``, score 0, rejected.  Ties go to
the first centroid in (language, number) order.  With no labelled row every text is ``und``.
Repeated rows and very long texts are scored like any; ``accepted`` keeps the input's columns.
"""

from __future__ import annotations

from functools import lru_cache
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

DIMS = 4096
CENTROIDS = 8
PER_LANGUAGE = 400
MAX_FIT_ROWS = 4000
MARGIN = 0.2
FARTHEST = 0.92  # no radius exceeds this distance
UNDETERMINED = "und"
SLAB_CHARS = 1 << 19


class Model(NamedTuple):
    languages: list  # of each centroid
    centroids: np.ndarray  # (c, DIMS)
    idf: np.ndarray
    radius: np.ndarray  # largest accepted distance of each centroid


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def gram_counts(texts: list[str | None]) -> np.ndarray:
    """(rows, DIMS) counts; rows of texts without letters are zero."""
    out = np.zeros((len(texts), DIMS), np.float32)
    i = 0
    while i < len(texts):
        j, size, low = i, 0, []
        while j < len(texts) and (j == i or size + len(texts[j] or "") < SLAB_CHARS):
            low.append((texts[j] or "").lower())
            size += len(low[-1])
            j += 1
        out[i:j] = _slab_counts(low)
        i = j
    return out


def _slab_counts(low: list[str]) -> np.ndarray:
    n = len(low)
    code = np.frombuffer(("  ".join(["", *low, ""])).encode("utf-32-le", "surrogatepass"), np.uint32)
    row = np.r_[np.zeros(2, np.int64), np.repeat(np.arange(n), [len(t) + 2 for t in low])]
    ink = _letters()[code]
    keep = np.empty(len(code), bool)
    keep[:1] = True
    keep[1:] = ink[1:] | ink[:-1]  # of a run of blanks the first
    code, row = np.where(ink, code, 32)[keep].astype(np.uint64), row[keep]
    if len(code) < 3:
        return np.zeros((n, DIMS), np.float32)
    a = code * np.uint64(0x9E3779B97F4A7C15)
    b = code * np.uint64(0xC2B2AE3D27D4EB4F)
    c = code * np.uint64(0x165667B19E3779F9)
    top = np.uint64(52)
    base = row * DIMS
    cells = np.zeros(n * DIMS, np.int64)
    ok = code != 32
    cells += np.bincount(base[ok] + (at.mix64(a[ok]) >> top).astype(np.int64), minlength=n * DIMS)
    same = row[1:] == row[:-1]
    same &= ok[1:] | ok[:-1]
    cells += np.bincount(base[1:][same] + (at.mix64(a[:-1] + b[1:])[same] >> top).astype(np.int64), minlength=n * DIMS)
    same = (row[2:] == row[:-2]) & ok[1:-1]
    cells += np.bincount(base[2:][same] + (at.mix64(a[:-2] + b[1:-1] + c[2:])[same] >> top).astype(np.int64), minlength=n * DIMS)
    return cells.reshape(n, DIMS).astype(np.float32)


def vectors(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = np.log1p(counts) * idf
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    return np.divide(x, norm, out=np.zeros_like(x), where=norm > 0)


def _cluster(x: np.ndarray, k: int, rounds: int = 25) -> np.ndarray:
    """Spherical k-means from farthest-first seeds (deterministic)."""
    seeds = [int(np.argmax(x @ x.mean(0)))]
    near = x @ x[seeds[0]]
    while len(seeds) < min(k, len(x)):
        s = int(np.argmin(near))
        if near[s] > 0.999:
            break
        seeds.append(s)
        near = np.maximum(near, x @ x[s])
    cent = x[seeds].copy()
    for _ in range(rounds):
        own = np.argmax(x @ cent.T, axis=1)
        new = np.array([x[own == i].sum(0) if (own == i).any() else cent[i] for i in range(len(cent))])
        new /= np.maximum(np.linalg.norm(new, axis=1, keepdims=True), 1e-12)
        if np.allclose(new, cent, atol=1e-5):
            break
        cent = new
    return cent.astype(np.float32)


def fit(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang", per_language: int = PER_LANGUAGE, centroids: int = CENTROIDS, margin: float = MARGIN) -> Model:
    rows = labelled.select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where("lang is not null and text is not null")
    rate = at.row_sample_rate(rows, "lang", per_language)
    per_language = min(per_language, MAX_FIT_ROWS // max(1, len(rate)))
    empty = Model([], np.zeros((0, DIMS), np.float32), np.ones(DIMS, np.float32), np.zeros(0, np.float32))
    if not rate:
        return empty
    shares = F.create_map(*[F.lit(x) for kv in at.row_sample_rate(rows, "lang", per_language).items() for x in kv])
    picked = rows.where(at.unit_hash(F.col("text")) < shares[F.col("lang")])

    def run(batches):
        for b in at.sub_batches(batches, 256):
            c = gram_counts(b.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([r.tobytes() if r.any() else b"" for r in c], pa.binary())], names=["lang", "counts"])

    got = sorted((r.lang, bytes(r.counts)) for r in picked.mapInArrow(at.frugal(run), "lang string, counts binary").dropDuplicates().collect() if r.counts)
    if not got:
        return empty
    names = np.array([g[0] for g in got])
    counts = np.frombuffer(b"".join(g[1] for g in got), np.float32).reshape(len(got), DIMS)
    idf = (np.log((1 + len(got)) / (1 + (counts > 0).sum(0))) + 1).astype(np.float32)
    x = vectors(counts, idf)
    langs, cents = [], []
    for lang in sorted(set(names.tolist())):
        c = _cluster(x[names == lang], centroids)
        langs += [lang] * len(c)
        cents.append(c)
    cent = np.vstack(cents)
    sim = x @ cent.T
    best = np.argmax(sim, axis=1)
    far = 1 - sim[np.arange(len(x)), best]
    # A radius for each language: short texts lie far from any centroid and must stay.
    widest = {lang: max([far[i] for i in range(len(x)) if langs[best[i]] == lang], default=0.0) for lang in set(langs)}
    return Model(langs, cent, idf, np.array([min(FARTHEST, widest[lang] + margin) for lang in langs], np.float32))


def classify(texts: list[str | None], model: Model) -> tuple[list[str], list[float], list[bool]]:
    """(language, cosine, rejected) of each text."""
    if not model.languages:
        return [UNDETERMINED] * len(texts), [0.0] * len(texts), [True] * len(texts)
    counts = gram_counts(texts)
    sim = vectors(counts, model.idf) @ model.centroids.T
    best = np.argmax(sim, axis=1)
    top = np.clip(sim[np.arange(len(texts)), best], 0, 1)
    blank = ~counts.any(axis=1)
    away = blank | (1 - top > model.radius[best])
    return [UNDETERMINED if e else model.languages[i] for i, e in zip(best, blank)], np.where(blank, 0, top).astype(float).tolist(), away.tolist()


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score, rejected of every row."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    held = docs.sparkSession.sparkContext.broadcast(tuple(model))

    def run(batches):
        m = Model(*held.value)
        for b in at.sub_batches(batches, 256):
            lang, score, away = classify(b.column(1).to_pylist(), m)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(away, pa.bool_())], names=["doc_id", "lang_pred", "score", "rejected"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, lang_pred string, score double, rejected boolean")


def accepted(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows that are not rejected, with the input's columns."""
    held = docs.sparkSession.sparkContext.broadcast(tuple(model))
    place = docs.columns.index(text_col)

    def run(batches):
        m = Model(*held.value)
        for b in at.sub_batches(batches, 256):
            yield b.filter(pa.array([not x for x in classify(b.column(place).to_pylist(), m)[2]], pa.bool_()))

    return docs.mapInArrow(at.frugal(run), docs.schema)
