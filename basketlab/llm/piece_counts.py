"""Token counts of a piece vocabulary (BPE with byte fallback) by rank-synchronous
array merging.

No piece holds a word mark after another character, so a text falls apart into
*units* (a run of marks, then a run of other characters) that never merge with each
other; characters in no piece part units as well.  New units are batched as one ragged
array of symbol ids with the rank of every adjacent pair.  A round takes each unit's
lowest rank, merges its occurrences from the left at once - up to the first that makes a
pair of no higher rank, for that pair comes next - ranks the new neighbours and compacts
the array; units without a mergeable pair drop out.  A unit takes as many rounds as it
has ranks, not merges.  What survives is counted: one token per symbol, or its UTF-8
length where the symbol is in no piece.  Counts of units are kept in a bounded table per
worker.

Nulls count as empty texts; empty texts have no token.  Repeated rows give repeated
results, an empty table an empty one.  Only the two named columns are read, so other
columns may clash with nothing.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import arrowtext as at

MARK = "▁"
CACHE_UNITS = 400_000
BATCH_SYMBOLS = 1 << 19
UNRANKED = 1 << 40


class PieceCounter:
    """Counts tokens as the piece library's encoder gives them (no added tokens)."""

    def __init__(self, model_file: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
        score, self.whole = {}, {}
        for i in range(sp.get_piece_size()):
            if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)):
                score[sp.id_to_piece(i)] = sp.get_score(i)
        chars = sorted({c for p in score for c in p})
        names = list(dict.fromkeys([*chars, *score]))
        self.symbol = {p: i for i, p in enumerate(names)}
        self.cost = np.array([1 if p in score else len(p.encode()) for p in names], np.int64)
        ranked = {p: r for r, (p, _) in enumerate(sorted(score.items(), key=lambda x: -x[1]))}
        self.width = len(names)
        pairs = {}
        for p, r in ranked.items():
            for k in range(1, len(p)):
                a, b = self.symbol.get(p[:k]), self.symbol.get(p[k:])
                if a is not None and b is not None:
                    pairs[a * self.width + b] = (r, self.symbol[p])
        self.keys = np.array(sorted(pairs), np.int64)
        self.ranks = np.array([pairs[k][0] for k in self.keys.tolist()], np.int64)
        self.merged = np.array([pairs[k][1] for k in self.keys.tolist()], np.int64)
        inner = "".join(re.escape(c) for c in chars if c != MARK)
        self.odd = re.compile(f"[^{inner}{MARK} ]")
        self.known: dict[str, int] = {}

    def merge_counts(self, units: list[str]) -> list[int]:
        """Surviving symbols of units whose characters all are symbols."""
        out = np.zeros(len(units), np.int64)
        lens = np.fromiter(map(len, units), np.int64, len(units))
        ids = np.fromiter(map(self.symbol.__getitem__, "".join(units)), np.int64, int(lens.sum()))
        unit = np.repeat(np.arange(len(units)), lens)
        rank, to = self._pairs(ids[:-1], ids[1:], unit[:-1] == unit[1:])
        rank, to = np.r_[rank, UNRANKED], np.r_[to, 0]
        while len(ids):
            first = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
            low = np.minimum.reduceat(rank, first)
            size = np.diff(np.r_[first, len(ids)])
            if (low == UNRANKED).any():
                done = np.repeat(low == UNRANKED, size)
                np.add.at(out, unit[done], self.cost[ids[done]])
                ids, unit, rank, to = ids[~done], unit[~done], rank[~done], to[~done]
                continue
            hit = np.flatnonzero(rank == np.repeat(low, size))
            # Of occurrences that overlap every other one, from the left; a unit's last symbol has no pair.
            run = np.flatnonzero(np.r_[True, np.diff(hit) > 1])
            chosen = hit[(np.arange(len(hit)) - np.repeat(run, np.diff(np.r_[run, len(hit)]))) % 2 == 0]
            own, made = unit[chosen], to[chosen]
            # The pairs that each would make: with what lies before it then, and with what follows.
            before = np.where(chosen > 0, ids[chosen - 1], 0)
            beside = np.flatnonzero(np.diff(chosen) == 2) + 1
            before[beside] = made[beside - 1]
            back = np.where(np.r_[False, np.diff(chosen) == 2], chosen - 2, chosen - 1)
            left, _ = self._pairs(before, made, (chosen > 0) & (unit[back] == own))
            after = np.minimum(chosen + 2, len(ids) - 1)
            right, _ = self._pairs(made, ids[after], (chosen + 2 < len(ids)) & (unit[after] == own))
            early = np.minimum(left, right) <= rank[chosen]
            # Of a unit's chosen ones those up to its first early one.
            begin = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
            count = np.cumsum(early) - early
            chosen_ok = count == np.repeat(count[begin], np.diff(np.r_[begin, len(own)]))
            chosen, made = chosen[chosen_ok], made[chosen_ok]
            ids[chosen] = made
            keep = np.ones(len(ids), bool)
            keep[chosen + 1] = False
            place = np.cumsum(keep) - 1
            ids, unit, rank, to = ids[keep], unit[keep], rank[keep], to[keep]
            fresh = place[chosen]
            fresh = np.unique(np.r_[fresh, fresh[fresh > 0] - 1])
            follow = np.minimum(fresh + 1, len(ids) - 1)
            rank[fresh], to[fresh] = self._pairs(ids[fresh], ids[follow], (fresh + 1 < len(ids)) & (unit[follow] == unit[fresh]))
        return out.tolist()

    def _pairs(self, a: np.ndarray, b: np.ndarray, ok: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and merged symbol of each pair; UNRANKED where there is none."""
        key = a * self.width + b
        i = np.searchsorted(self.keys, key)
        i[i == len(self.keys)] = 0
        hit = ok & (self.keys[i] == key)
        return np.where(hit, self.ranks[i], UNRANKED), np.where(hit, self.merged[i], 0)

    def _learn(self, units: set[str]) -> None:
        if len(self.known) + len(units) > CACHE_UNITS:
            self.known.clear()
        plain, size, todo = [], 0, []
        for u in units:
            plain.append(u)
            size += len(u)
            if size >= BATCH_SYMBOLS:
                todo.append(plain)
                plain, size = [], 0
        todo.append(plain)
        for batch in todo:
            if batch:
                self.known.update(zip(batch, self.merge_counts(batch)))

    def counts(self, texts: list[str]) -> list[int]:
        """Tokens of each text.  A blank starts each text, as the model's prefix rule says."""
        split, extra = [], []
        for t in texts:
            if not t:
                split.append(None)
                extra.append(0)
                continue
            t = " " + t
            n = 0
            if self.odd.search(t):
                lone = self.odd.findall(t)
                n = len("".join(lone).encode("utf-8", "surrogatepass"))
                parts = self.odd.split(t)
            else:
                parts = (t,)
            units = []
            for p in parts:
                if MARK in p:
                    p = p.replace(MARK, " ")
                if "  " in p or p[-1:] == " ":
                    units += _runs.findall(p.replace(" ", MARK))
                    continue
                head, *rest = p.split(" ")
                if head:
                    units.append(head)
                units += [MARK + r for r in rest]
            split.append(units)
            extra.append(n)
        fresh = set()
        for u in split:
            if u:
                fresh.update(u)
        known = self.known
        fresh = {u for u in fresh if u not in known}
        if fresh:
            if len(known) + len(fresh) > CACHE_UNITS:
                fresh = {x for u in split if u for x in u}
            self._learn(fresh)
        get = self.known.__getitem__
        return [n + (sum(map(get, u)) if u else 0) for u, n in zip(split, extra)]


_runs = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")


@lru_cache(maxsize=2)
def counter(model_file: str) -> PieceCounter:
    return PieceCounter(model_file)


def token_counts(docs: DataFrame, model_file: str, limit: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_bytes, n_tokens, over_limit.  ``model_file`` must be
    readable on every executor (the tokenizer package is installed there)."""
    from pyspark.sql import functions as F

    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def run(batches):
        c = counter(model_file)
        for b in at.sub_batches(batches, 512):
            texts = b.column(1).to_pylist()
            n = c.counts(texts)
            size = [len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(size, pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return kept.mapInArrow(at.frugal(run), "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
