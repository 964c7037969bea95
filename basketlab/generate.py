"""Candidate generation: from frequent (or candidate) k-itemsets to (k+1)-candidates whose
k-subsets all are in the given family.  Itemsets are increasing tuples of ints."""

from __future__ import annotations

from collections import Counter
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

DRIVER_LIMIT = 2_000_000  # itemsets; beyond it the SQL form is used


def classify(family) -> dict[tuple, list]:
    """prefix -> its extensions, in order."""
    classes: dict[tuple, list] = {}
    for s in sorted(family):
        classes.setdefault(s[:-1], []).append(s[-1])
    return classes


def classes(family, probes: Counter | None = None) -> list[tuple]:
    """Class generator with shared searches.  For a member of a class the later members are
    narrowed by one look at each other class that its siblings need: all siblings use it.  In
    lexicographic order no class looks back at an earlier one, so each is released when done."""
    wanted = {p: frozenset(x) for p, x in classify(family).items()}
    out: list[tuple] = []
    for prefix in sorted(wanted):
        members = sorted(wanted[prefix])
        for at, t in enumerate(members):
            left = members[at + 1 :]
            base = prefix + (t,)
            for drop in range(len(prefix)):
                if not left:
                    break
                other = wanted.get(base[:drop] + base[drop + 1 :])
                if probes is not None:
                    probes["class looks"] += 1
                left = [x for x in left if x in other] if other else []
            out += [base + (x,) for x in left]
        del wanted[prefix]
        if probes is not None:
            probes["released"] += 1
    return out


def one_by_one(family, probes: Counter | None = None) -> list[tuple]:
    """The same classes without sharing: every subset of every candidate is looked up."""
    have, out = set(family), []
    for prefix, members in sorted(classify(have).items()):
        for a, b in combinations(members, 2):
            c, ok = prefix + (a, b), True
            for drop in range(len(c) - 2):
                if probes is not None:
                    probes["class looks"] += 1
                if c[:drop] + c[drop + 1 :] not in have:
                    ok = False
                    break
            if ok:
                out.append(c)
    return out


class HashTree:
    """Interior nodes hash on successive items; leaves hold a few itemsets."""

    def __init__(self, itemsets, fanout: int = 16, leaf: int = 24):
        self.fanout, self.leaf, self.root, self.looks = fanout, leaf, [], 0
        for s in itemsets:
            self.add(s)

    def add(self, s: tuple) -> None:
        node, depth, slot = self.root, 0, None
        parent = None
        while isinstance(node, dict):
            parent, slot = node, s[depth] % self.fanout
            node = node.setdefault(slot, [])
            depth += 1
        node.append(s)
        if len(node) > self.leaf and depth < len(s):
            grown: dict[int, list] = {}
            for x in node:
                grown.setdefault(x[depth] % self.fanout, []).append(x)
            if parent is None:
                self.root = grown
            else:
                parent[slot] = grown

    def holds(self, s: tuple) -> bool:
        node, depth = self.root, 0
        while isinstance(node, dict):
            self.looks += 1
            node = node.get(s[depth] % self.fanout, [])
            depth += 1
        self.looks += 1
        return s in node


def apriori(family, probes: Counter | None = None) -> list[tuple]:
    """Join on common prefixes, then prune by looking every subset up in a hash tree."""
    tree = HashTree(sorted(family))
    out = [p + (a, b) for p, m in sorted(classify(family).items()) for a, b in combinations(m, 2)]
    out = [c for c in out if all(tree.holds(c[:d] + c[d + 1 :]) for d in range(len(c) - 2))]
    if probes is not None:
        probes["class looks"] += tree.looks
    return out


def levels(family, start: int, upto: int, limit: int | None = None, generator=classes) -> tuple[dict[int, list], int]:
    """Candidates of the levels start+1..upto, each from the one before, and the level reached.
    Generation stops early when a level is empty or all candidates exceed ``limit``; at
    least one level is kept."""
    found: dict[int, list] = {}
    total, current, reached = 0, family, start
    for level in range(start + 1, upto + 1):
        current = generator(current)
        if not current:
            break
        if limit is not None and found and total + len(current) > limit:
            break
        found[level] = current
        total += len(current)
        reached = level
    return found, reached


def candidates_frame(family: DataFrame, items: str = "items") -> DataFrame:
    """The class generator as a plan, for families beyond the driver: classes by prefix, the
    remnants of every member, and the other classes joined by the prefixes they need."""
    f = family.select(F.col(items).alias("s")).where(F.size("s") >= 1)
    k = F.size("s")
    table = f.groupBy(F.slice("s", F.lit(1), k - 1).alias("prefix")).agg(F.array_sort(F.collect_set(F.element_at("s", -1))).alias("exts"))
    member = table.select("prefix", F.explode("exts").alias("t"), "exts").select("prefix", "t", F.filter("exts", lambda x: x > F.col("t")).alias("left")).where(F.size("left") > 0)
    base = member.select(F.concat("prefix", F.array("t")).alias("base"), "left")
    n = F.size("base")
    # A singleton class has no other subset to look up; arrays of such rows are empty.
    need = base.withColumn("need", F.expr("transform(sequence(0, size(base) - 1), d -> filter(base, (x, i) -> i <> d))")).withColumn("need", F.slice("need", F.lit(1), n - 1))
    ask = need.select("base", "left", F.explode_outer("need").alias("q"))
    got = ask.join(table.select(F.col("prefix").alias("q"), "exts"), "q", "left")
    mine = F.when(F.col("q").isNull(), F.col("left")).otherwise(F.array_intersect("left", F.coalesce("exts", F.array().cast("array<int>"))))
    merged = got.withColumn("mine", mine).groupBy("base").agg(F.collect_list("mine").alias("all"))
    kept = F.aggregate(F.slice("all", F.lit(2), F.size("all")), F.element_at("all", 1), lambda a, x: F.array_intersect(a, x))
    return merged.select("base", F.explode(kept).alias("x")).select(F.concat("base", F.array("x")).alias("items"))


def grow(family, spark=None, limit: int = DRIVER_LIMIT):
    """Driver form up to ``limit`` itemsets, the plan beyond it."""
    if spark is None or len(family) <= limit:
        return classes(family)
    frame = spark.createDataFrame([(list(s),) for s in family], "items array<int>")
    return [tuple(r["items"]) for r in candidates_frame(frame).toLocalIterator()]
