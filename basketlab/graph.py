"""The AND-graph of one pass, and the choice of regeneration pairs."""

from __future__ import annotations

from itertools import combinations

import numpy as np


class AndGraph:
    """Nodes in topological order: stored vectors, then leaves, then candidates level by level.
    ``left``/``right`` are node numbers (-1 for stored vectors)."""

    def __init__(self, stored: list, leaves: list[tuple], pairs: dict[tuple, tuple], candidates: dict[int, list], policy: str = "prefix", support: dict | None = None):
        self.stored = stored
        number = {("stored", s): i for i, s in enumerate(stored)}
        self.sets: list = list(stored)
        left, right, level = [-1] * len(stored), [-1] * len(stored), [0] * len(stored)
        self.node: dict[tuple, int] = {}
        for s in leaves:
            self.node[s] = len(self.sets)
            a, b = pairs[s]
            self.sets.append(s)
            left.append(number["stored", a])
            right.append(number["stored", b])
            level.append(len(s))
        self.first_leaf, self.first_candidate = len(stored), len(self.sets)
        for k in sorted(candidates):
            for c in candidates[k]:
                if policy == "prefix" or not support:
                    a, b = c[:-1], c[:-2] + c[-1:]
                else:  # the two subsets of least support
                    subs = sorted((c[:d] + c[d + 1 :] for d in range(len(c))), key=lambda s: (support.get(s, 0), s))
                    a, b = subs[0], subs[1]
                self.node[c] = len(self.sets)
                self.sets.append(c)
                left.append(self.node[a])
                right.append(self.node[b])
                level.append(k)
        self.left, self.right, self.level = np.array(left, np.int32), np.array(right, np.int32), np.array(level, np.int32)

    def plan(self) -> dict:
        """What the executors need."""
        return {"left": self.left, "right": self.right, "level": self.level, "stored": len(self.stored), "first_candidate": self.first_candidate}


def estimate(candidates: dict[int, list], support: dict[tuple, int]) -> dict[tuple, float]:
    """Expected supports, from the two generating subsets and their common part, level by level:
    independence given the common part, and never above the smaller subset."""
    est: dict[tuple, float] = {}
    known = lambda s: est.get(s, support.get(s))
    for k in sorted(candidates):
        for c in candidates[k]:
            x, y, both = known(c[:-1]) or 0, known(c[:-2] + c[-1:]) or 0, known(c[:-2])
            est[c] = min(x, y, x * y / both) if both else min(x, y)
    return est


def splits(top: tuple, size: int, most: int = 256):
    """Pairs of ``size``-subsets whose union is ``top``, each once; they overlap if ``top`` is
    shorter than twice the size.  At most ``most`` pairs, evenly spread, for long sets."""
    n = len(top)
    rest = combinations(range(1, n), size - 1)
    if size == n:
        yield top, top
        return
    count = 0
    for a in rest:
        a = (0, *a)
        left = tuple(top[i] for i in a)
        missing = [i for i in range(n) if i not in a]
        fill = size - len(missing)
        for extra in combinations(a, fill) if fill else ((),):
            right = tuple(top[i] for i in sorted((*missing, *extra)))
            yield left, right
            count += 1
            if count >= most:
                return
            if fill:
                break


def cover(tops: list[tuple], size: int, support: dict[tuple, int], expected: dict[tuple, float] | None = None, method: str = "greedy", prefer: str = "high") -> dict[tuple, tuple]:
    """A regeneration pair for each top set.

    ``before``: every top on its own; ``overlapped``: leaves already chosen are reused;
    ``greedy``: also by decreasing expected support, and among equals the leaves of higher
    (or lower) support, so that the cover stays small."""
    order = sorted(tops, key=lambda t: (-(expected or {}).get(t, 0.0), t)) if method == "greedy" else sorted(tops)
    chosen: set = set()
    pairs: dict[tuple, tuple] = {}
    sign = -1 if prefer == "high" else 1
    for t in order:
        options = list(splits(t, size))
        if method == "before":
            best = options[0]
        elif method == "overlapped":
            best = min(options, key=lambda p: len({*p} - chosen))
        else:
            best = min(options, key=lambda p: (len({*p} - chosen), sign * (support.get(p[0], 0) + support.get(p[1], 0)), p))
        pairs[t] = best
        chosen.update(best)
    return pairs
