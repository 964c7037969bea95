"""Every query of the miner's side, each with the SQL that DuckDB checks it by.

The SQL is written in another form than the engine: bit strings extended item by item in one
recursion, against passes over compressed vectors.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import baselines as bl
from . import baskets as bk
from . import codec, counter, generate, graph, layout, measures, miner, register, rules, streaming, workloads

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def _rows(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    return bk.blocked(bk.view(spark, sf_dir, view))[0]


def family(spark: SparkSession, sf_dir: str, view: str, minsup: float) -> miner.Result:
    """A mined family, for the queries that start from one; mined anew for each."""
    return miner.mine(bk.view(spark, sf_dir, view), minsup)


# ---------------------------------------------------------------- SQL pieces

def duck_frequent(view: str, minsup: float, deepest: int = 99, bits: int = 60000) -> str:
    """CTEs v, f(level, itemset, items, support, b) of all frequent itemsets of a view."""
    q = Fraction(str(minsup))
    return f"""
WITH RECURSIVE v AS (SELECT DISTINCT tid, item FROM ({bk.duck_view(view)}) x WHERE tid IS NOT NULL AND item IS NOT NULL),
t AS (SELECT tid, row_number() OVER (ORDER BY tid) - 1 AS p FROM (SELECT DISTINCT tid FROM v) x),
d AS (SELECT count(*) AS n, (count(*) * {q.numerator} + {q.denominator - 1}) // {q.denominator} AS need FROM t),
one AS (SELECT item, bitstring_agg(p, 0, {bits}) AS b FROM v JOIN t USING (tid) GROUP BY item),
good AS (SELECT item, b FROM one, d WHERE bit_count(b) >= need),
f(level, itemset, items, last, support, b) AS (
    SELECT 1, item, [item], item, bit_count(b)::BIGINT, b FROM good
    UNION ALL
    SELECT level + 1, itemset || ',' || g.item, list_append(items, g.item), g.item, bit_count(f.b & g.b)::BIGINT, f.b & g.b
    FROM f JOIN good g ON g.item > f.last, d WHERE level < {deepest} AND bit_count(f.b & g.b) >= need)
"""


def duck_mined(view: str, minsup: float, **kw) -> str:
    return duck_frequent(view, minsup, **kw) + "SELECT level, itemset, support FROM f"


DENSE = """
WITH v AS (SELECT DISTINCT tid, item FROM ({view}) x WHERE tid IS NOT NULL AND item IS NOT NULL),
t AS (SELECT tid, row_number() OVER (ORDER BY tid) - 1 AS off FROM (SELECT DISTINCT tid FROM v) x),
n AS (SELECT count(*) AS n_bits FROM t),
o AS (SELECT item, off, off - coalesce(lag(off) OVER (PARTITION BY item ORDER BY off), -1) - 1 AS gap FROM v JOIN t USING (tid)),
i AS (SELECT *, sum(CASE WHEN gap > 0 THEN 1 ELSE 0 END) OVER (PARTITION BY item ORDER BY off) AS isle FROM o),
r AS (SELECT item, isle, count(*) AS ones, max(gap) AS gap, max(off) AS last FROM i GROUP BY item, isle),
c AS (
    SELECT item, n_bits, sum(ones)::BIGINT AS n_ones,
           sum(ones + 1 + CASE WHEN gap > 0 THEN gap // 256 + 9 ELSE 0 END) + CASE WHEN min(isle) > 0 THEN 1 ELSE 0 END
             + CASE WHEN n_bits - 1 > max(last) THEN (n_bits - 1 - max(last)) // 256 + 9 ELSE 0 END AS bits,
           count(*) + sum(CASE WHEN gap > 0 THEN 1 ELSE 0 END) + CASE WHEN min(isle) > 0 THEN 1 ELSE 0 END + CASE WHEN n_bits - 1 > max(last) THEN 1 ELSE 0 END AS rle_words
    FROM r, n GROUP BY item, n_bits)
"""


def dense(view: str) -> str:
    return DENSE.format(view=bk.duck_view(view))


def _dense_rows(spark, sf_dir, view) -> tuple[DataFrame, int]:
    b = bk.view(spark, sf_dir, view)
    off = bk.dense_ids(b.select("tid").distinct(), "tid", "off")
    return b.join(off, "tid").select(F.col("item").alias("item_id"), F.lit(0).alias("block"), "off", "tid"), off.count()


def duck_items(view: str) -> str:
    return f"WITH v AS (SELECT DISTINCT tid, item FROM ({bk.duck_view(view)}) x), k AS (SELECT item, (row_number() OVER (ORDER BY item) - 1)::INTEGER AS item_id FROM (SELECT DISTINCT item FROM v) y)"


# ---------------------------------------------------------------- layouts

@query(duck_items("order_brand") + " SELECT tid::BIGINT AS tid, string_agg(item_id::VARCHAR, ',' ORDER BY item_id) AS items FROM v JOIN k USING (item) GROUP BY tid")
def layout_hil(spark, sf_dir):
    return layout.to_hil(_rows(spark, sf_dir, "order_brand")).select("tid", F.concat_ws(",", F.transform("items", lambda i: i.cast("string"))).alias("items"))


@query(SQL["layout_hil"])
def layout_hiv(spark, sf_dir):
    back = layout.from_hiv(layout.to_hiv(_rows(spark, sf_dir, "order_brand")))
    return layout.to_hil(back).select("tid", F.concat_ws(",", F.transform("items", lambda i: i.cast("string"))).alias("items"))


@query(f"SELECT item, count(*)::BIGINT AS n_tids, sum(tid)::BIGINT AS tid_sum FROM ({bk.duck_view('order_brand')}) v GROUP BY item")
def layout_vtl(spark, sf_dir):
    rows = _rows(spark, sf_dir, "order_brand")
    back = layout.from_vtl(layout.to_vtl(rows)).join(rows.select("block", "off", "tid").distinct(), ["block", "off"])
    return back.join(rows.select("item_id", "item").distinct(), "item_id").groupBy("item").agg(F.count("*").alias("n_tids"), F.sum("tid").alias("tid_sum"))


@query(f"SELECT item, count(*)::BIGINT AS n_tids FROM ({bk.duck_view('order_tags')}) v GROUP BY item")
def layout_vtv_counts(spark, sf_dir):
    rows = _rows(spark, sf_dir, "order_tags")
    return layout.to_vtv(rows).groupBy("item_id").agg(F.sum(F.bitmap_count("bits")).alias("n_tids")).join(rows.select("item_id", "item").distinct(), "item_id").select("item", "n_tids")


@query(SQL["layout_vtl"].replace("order_brand", "order_tags").replace(bk.duck_view("order_brand"), bk.duck_view("order_tags")))
def layout_ctv_roundtrip(spark, sf_dir):
    rows, blocks, _ = bk.blocked(bk.view(spark, sf_dir, "order_tags"))
    back = layout.from_ctv(layout.to_ctv(rows, blocks)).join(rows.select("block", "off", "tid").distinct(), ["block", "off"])
    return back.join(rows.select("item_id", "item").distinct(), "item_id").groupBy("item").agg(F.count("*").alias("n_tids"), F.sum("tid").alias("tid_sum"))


# ---------------------------------------------------------------- codec

@query(dense("order_part") + "SELECT item, n_ones, bits::BIGINT AS bits FROM c")
def codec_bits_by_item(spark, sf_dir):
    rows, n = _dense_rows(spark, sf_dir, "order_part")
    return codec.size_frame(rows, F.lit(n)).select(F.col("item_id").alias("item"), "n_ones", "bits")


@query(dense("order_tags") + "SELECT item, rle_words::BIGINT AS rle_words FROM c")
def codec_rle_words(spark, sf_dir):
    rows, n = _dense_rows(spark, sf_dir, "order_tags")
    return codec.size_frame(rows, F.lit(n)).select(F.col("item_id").alias("item"), "rle_words")


@query(dense("order_tags") + "SELECT item, n_ones, bits::BIGINT AS bits, bits < 16 * n_ones AS under_half FROM c WHERE n_ones * 400 >= n_bits")
def codec_bound_check(spark, sf_dir):
    rows, n = _dense_rows(spark, sf_dir, "order_tags")
    x = codec.size_frame(rows, F.lit(n)).where(F.col("n_ones") * 400 >= F.lit(n))
    return x.select(F.col("item_id").alias("item"), "n_ones", "bits", (F.col("bits") < 16 * F.col("n_ones")).alias("under_half"))


@query(duck_items("order_part") + """,
w AS (SELECT count(*) AS n_bits FROM k),
h AS (SELECT tid, item_id AS off, item_id - coalesce(lag(item_id) OVER (PARTITION BY tid ORDER BY item_id), -1) - 1 AS gap FROM v JOIN k USING (item)),
i AS (SELECT *, sum(CASE WHEN gap > 0 THEN 1 ELSE 0 END) OVER (PARTITION BY tid ORDER BY off) AS isle FROM h),
r AS (SELECT tid, isle, count(*) AS ones, max(gap) AS gap, max(off) AS last FROM i GROUP BY tid, isle),
hiv AS (SELECT sum(bits) AS bits FROM (SELECT tid, sum(ones + 1 + CASE WHEN gap > 0 THEN gap // 256 + 9 ELSE 0 END) + CASE WHEN min(isle) > 0 THEN 1 ELSE 0 END
    + CASE WHEN n_bits - 1 > max(last) THEN (n_bits - 1 - max(last)) // 256 + 9 ELSE 0 END AS bits FROM r, w GROUP BY tid, n_bits) x),
vtv AS (""" + dense("order_part") + """SELECT sum(bits) AS bits FROM c)
SELECT hiv.bits::BIGINT AS hiv_bits, vtv.bits::BIGINT AS vtv_bits FROM hiv, vtv""")
def codec_hiv_vs_vtv_bits(spark, sf_dir):
    rows, n = _dense_rows(spark, sf_dir, "order_part")
    items = bk.dense_ids(rows.select(F.col("item_id").alias("item")).distinct(), "item", "pos")
    across = rows.join(items, rows["item_id"] == items["item"]).select("tid", F.lit(0).alias("block"), F.col("pos").alias("off"))
    a = codec.size_frame(across, F.lit(items.count()), group=("tid", "block")).agg(F.sum("bits").alias("hiv_bits"))
    return a.crossJoin(codec.size_frame(rows, F.lit(n)).agg(F.sum("bits").alias("vtv_bits")))  # one row each


FORMATS = "SELECT (4 * sum(n_ones) + 4 * max(n_bits))::BIGINT AS hil_bytes, (4 * sum(n_ones))::BIGINT AS vtl_bytes, (count(*) * ((max(n_bits) + 7) // 8))::BIGINT AS vtv_bytes, (4 * sum(rle_words))::BIGINT AS rle_bytes, sum((bits + 7) // 8)::BIGINT AS ctv_bytes FROM c"


@query(dense("order_part") + FORMATS)
def format_sizes(spark, sf_dir):
    return measures.format_sizes(bk.view(spark, sf_dir, "order_part"))


@query(dense("order_tags") + FORMATS)
def format_sizes_dense(spark, sf_dir):
    return measures.format_sizes(bk.view(spark, sf_dir, "order_tags"))


# ---------------------------------------------------------------- the miner

def _mine(name: str, view: str, minsup: float, bits: int = 60000, **options):
    def f(spark, sf_dir):
        return miner.mine(bk.view(spark, sf_dir, view), minsup, **options).frame()

    f.__name__ = name
    query(duck_mined(view, minsup, bits=bits))(f)


_mine("mine_order_tags", "order_tags", 0.01)
_mine("mine_order_tags_low", "order_tags", 0.0025)
_mine("mine_order_tags_truncated", "order_tags", 0.01, max_levels_per_pass=1)
_mine("mine_overlapped_cover", "order_tags", 0.01, cover="overlapped")
_mine("mine_line_attrs", "line_attrs", 0.02)
_mine("mine_order_name", "order_name", 0.0025)
_mine("mine_cust_part", "cust_part", 0.0025, bits=2000)
_mine("mine_doc_words", "doc_word", 0.3)
_mine("mine_order_brand", "order_brand", 0.0025)
_mine("mine_user_day_events", "user_day_events", 0.0025)
_mine("mine_open_orders", "open_order_tags", 0.02)
_mine("mine_small_blocks", "order_brand", 0.01, block_bits=4096, w0=0)
_mine("mine_eager_leaves", "doc_word", 0.35, write_policy="all_leaves")
_mine("mine_eager_tops", "doc_word", 0.35, write_policy="top", repr="list")
_mine("mine_bottom_up", "doc_word", 0.35, write_mode="bottom_up", cover="before")
_mine("mine_frequent_only", "doc_word", 0.35, write_mode="frequent_only", prefer="low")
_mine("mine_truncated", "doc_word", 0.35, max_levels_per_pass=3)
_mine("mine_pairs_by_join", "user_day_events", 0.01, pair_method="join")
_mine("mine_pairs_by_bitmap", "user_day_events", 0.01, pair_method="intersect")


@query(duck_mined("order_tags", 0.02))
def mine_kept_store(spark, sf_dir):
    """Two minSups over one store; the second is reported."""
    store = miner.build_store(bk.view(spark, sf_dir, "order_tags"))
    miner.mine_store(spark, store, 0.05)
    return miner.mine_store(spark, store, 0.02).frame()


@query(duck_frequent("order_tags", 0.01, deepest=1) + "SELECT itemset AS item, support FROM f")
def frequent_items(spark, sf_dir):
    b = bk.view(spark, sf_dir, "order_tags")
    need = bk.threshold(0.01, b.select("tid").distinct().count())
    return b.groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= need)


PAIRS_SQL = duck_frequent("cust_part", 0.0025, deepest=1, bits=20000).replace("WITH RECURSIVE", "WITH RECURSIVE") + """
SELECT a.item || ',' || b.item AS itemset, count(*)::BIGINT AS support FROM v a JOIN v b ON a.tid = b.tid AND a.item < b.item
WHERE a.item IN (SELECT itemset FROM f) AND b.item IN (SELECT itemset FROM f) GROUP BY 1 HAVING count(*) >= (SELECT need FROM d)"""


@query(PAIRS_SQL)
def frequent_pairs(spark, sf_dir):
    r = miner.mine(bk.view(spark, sf_dir, "cust_part"), 0.0025, max_level=2)
    return r.frame().where("level = 2").select("itemset", "support")


@query(duck_frequent("order_tags", 0.02, deepest=2) + ", p AS (SELECT items[1] AS a, items[2] AS b FROM f WHERE level = 2) SELECT x.a || ',' || x.b || ',' || y.b AS itemset FROM p x JOIN p y ON x.a = y.a AND x.b < y.b JOIN p z ON z.a = x.b AND z.b = y.b")
def candidates_level3(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    f2, names = r.itemsets().where("level = 2"), r.names
    ids = spark.createDataFrame([(n, i) for i, n in names.items()], "item string, id int")
    coded = f2.select(F.expr("items[0]").alias("x"), F.expr("items[1]").alias("y")).join(ids.select(F.col("item").alias("x"), F.col("id").alias("i")), "x").join(ids.select(F.col("item").alias("y"), F.col("id").alias("j")), "y")
    return _texts(spark, generate.candidates_frame(coded.select(F.array("i", "j").alias("items"))), names)


def _words(names: dict) -> F.Column:
    return F.create_map(*[F.lit(x) for kv in names.items() for x in kv])


def _texts(spark, frame: DataFrame, names: dict) -> DataFrame:
    words = _words(names)
    return frame.select(F.concat_ws(",", F.transform("items", lambda i: words[i])).alias("itemset"))


FOUR = """, p AS (SELECT items[1] AS a, items[2] AS b FROM f WHERE level = 2),
c4 AS (SELECT x.a AS i, x.b AS j, y.b AS k, u.b AS l FROM p x JOIN p y ON x.a = y.a AND x.b < y.b JOIN p z ON z.a = x.b AND z.b = y.b
       JOIN p u ON u.a = x.a AND u.b > y.b JOIN p s ON s.a = x.b AND s.b = u.b JOIN p w ON w.a = y.b AND w.b = u.b)"""


@query(duck_frequent("order_brand", 0.01, deepest=2) + FOUR + " SELECT concat_ws(',', i, j, k, l) AS itemset FROM c4")
def candidates_level4(spark, sf_dir):
    r = family(spark, sf_dir, "order_brand", 0.01)
    c, _ = generate.levels([s for s in r.frequent if len(s) == 2], 2, 4)
    return spark.createDataFrame([(",".join(r.names[i] for i in s),) for s in c.get(4, [])], "itemset string")


@query(SQL["candidates_level3"])
def apriori_candidates(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    c = generate.apriori([s for s in r.frequent if len(s) == 2])
    return spark.createDataFrame([(",".join(r.names[i] for i in s),) for s in c], "itemset string")


@query(duck_frequent("order_tags", 0.02, deepest=4) + """, k AS (
    SELECT 3 AS level, 3 AS size UNION ALL SELECT 4, 4), p AS (SELECT items[1] AS a, items[2] AS b FROM f WHERE level = 2),
c3 AS (SELECT x.a AS i, x.b AS j, y.b AS k FROM p x JOIN p y ON x.a = y.a AND x.b < y.b JOIN p z ON z.a = x.b AND z.b = y.b),
c4 AS (SELECT a.i, a.j, a.k, b.k AS l FROM c3 a JOIN c3 b ON a.i = b.i AND a.j = b.j AND a.k < b.k JOIN c3 c ON c.i = a.i AND c.j = a.k AND c.k = b.k JOIN c3 e ON e.i = a.j AND e.j = a.k AND e.k = b.k)
SELECT 3 AS level, count(*)::BIGINT AS candidates, (SELECT count(*) FROM f WHERE level = 3)::BIGINT AS frequent FROM c3
UNION ALL SELECT 4, count(*)::BIGINT, (SELECT count(*) FROM f WHERE level = 4)::BIGINT FROM c4""")
def candidate_counts(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    p = next(p for p in r.passes if p.start_level == 2)
    done = r.levels()
    return spark.createDataFrame([(k, int(n), done[k - 1]) for k, n in sorted(p.candidates.items())], "level int, candidates long, frequent long")


TRIPLES = duck_frequent("order_brand", 0.01, deepest=2) + """, p AS (SELECT items[1] AS a, items[2] AS b FROM f WHERE level = 2),
c3 AS (SELECT x.a AS i, x.b AS j, y.b AS k FROM p x JOIN p y ON x.a = y.a AND x.b < y.b JOIN p z ON z.a = x.b AND z.b = y.b)
SELECT concat_ws(',', i, j, k) AS itemset, bit_count(x.b & y.b & z.b)::BIGINT AS support FROM c3 JOIN one x ON x.item = i JOIN one y ON y.item = j JOIN one z ON z.item = k WHERE bit_count(x.b & y.b & z.b) > 0"""


def _triples(spark, sf_dir):
    r = family(spark, sf_dir, "order_brand", 0.01)
    c = generate.classes([s for s in r.frequent if len(s) == 2])
    return r.names, spark.createDataFrame([(list(s),) for s in c], "items array<int>")


def _named(frame: DataFrame, names: dict) -> DataFrame:
    words = _words(names)
    return frame.select(F.concat_ws(",", F.transform("items", lambda i: words[i])).alias("itemset"), F.col("support").cast("long").alias("support"))


@query(TRIPLES)
def support_bitmap(spark, sf_dir):
    names, c = _triples(spark, sf_dir)
    return _named(counter.bitmap_support(layout.to_vtv(_rows(spark, sf_dir, "order_brand")), c), names).where("support > 0")


@query(TRIPLES)
def support_tidjoin(spark, sf_dir):
    names, c = _triples(spark, sf_dir)
    return _named(counter.join_support(_rows(spark, sf_dir, "order_brand"), c), names)


@query(duck_frequent("order_tags", 0.02, deepest=2) + """, p AS (SELECT items[1] AS a, items[2] AS b, support AS s FROM f WHERE level = 2), q AS (SELECT itemset AS a, support AS s FROM f WHERE level = 1)
SELECT x.a || ',' || x.b || ',' || y.b AS itemset, round(least(x.s, y.s, x.s::DOUBLE * y.s / q.s), 6) AS expected
FROM p x JOIN p y ON x.a = y.a AND x.b < y.b JOIN p z ON z.a = x.b AND z.b = y.b JOIN q ON q.a = x.a""")
def estimated_support_level3(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    c = generate.classes([s for s in r.frequent if len(s) == 2])
    est = graph.estimate({3: c}, r.frequent)
    return spark.createDataFrame([(",".join(r.names[i] for i in s), round(float(e), 6)) for s, e in est.items()], "itemset string, expected double")


@query(duck_frequent("order_brand", 0.01, deepest=2) + FOUR + """,
tops AS (SELECT i, j, k, l, x.b & y.b & z.b & w.b AS b FROM c4 JOIN one x ON x.item = i JOIN one y ON y.item = j JOIN one z ON z.item = k JOIN one w ON w.item = l),
uses AS (SELECT i || ',' || j AS leaf, b FROM tops UNION ALL SELECT k || ',' || l, b FROM tops),
u AS (SELECT leaf, bit_count(bit_or(b))::BIGINT AS trimmed FROM uses GROUP BY leaf)
SELECT leaf, trimmed, f.support AS full_size FROM u JOIN f ON f.itemset = u.leaf WHERE trimmed > 0""")
def trimmed_leaf_sizes(spark, sf_dir):
    """Sizes of top-down trimmed leaves, by the unordered cover (its pairs are known in advance)."""
    store = miner.build_store(bk.view(spark, sf_dir, "order_brand"))
    r = miner.mine_store(spark, store, 0.01, miner.Options(max_level=2))
    leaves = sorted(s for s in r.frequent if len(s) == 2)
    c, _ = generate.levels(leaves, 2, 4)
    g = graph.AndGraph(sorted({i for s in leaves for i in s}), leaves, {s: s for s in leaves}, c)
    choice = graph.cover(c[4], 2, r.frequent, method="before")
    keep = sorted({x for p in choice.values() for x in p})
    trimmed: dict = {}
    for t, p in choice.items():
        for x in {*p}:
            trimmed.setdefault(g.node[x], []).append(g.node[t])
    out = counter.run_pass(spark.read.parquet(store.folder), g.plan(), g.stored, {g.node[s]: k for k, s in enumerate(keep)}, trimmed, 256, 1)
    names = spark.createDataFrame([(k, ",".join(r.names[i] for i in s), int(r.frequent[s])) for k, s in enumerate(keep)], "itemset_id long, leaf string, full_size long")
    return out.where("kind = 'ctv'").groupBy("itemset_id").agg(F.sum("n_ones").alias("trimmed")).join(names, "itemset_id").select("leaf", "trimmed", "full_size")


# ---------------------------------------------------------------- baselines

def _baseline(name: str, f, view: str, minsup: float):
    def run(spark, sf_dir):
        p = bl.Prepared(bk.view(spark, sf_dir, view), minsup)
        return p.named(f(p))

    run.__name__ = name
    query(duck_mined(view, minsup))(run)


_baseline("apriori_order_tags", bl.apriori, "order_tags", 0.01)
_baseline("clique_order_tags", bl.clique_tidlist, "order_tags", 0.01)
_baseline("column_wise_order_tags", bl.column_wise, "order_tags", 0.01)
_baseline("bitvector_order_tags", bl.bitvector, "order_tags", 0.01)
_baseline("column_wise_doc_words", bl.column_wise, "doc_word", 0.4)
_baseline("bitvector_order_brand", bl.bitvector, "order_brand", 0.01)
_baseline("fp_growth_order_tags", bl.fp_growth, "order_tags", 0.02)


@query(duck_mined("order_tags", 0.01))
def count_known_itemsets(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.01)
    p = bl.Prepared(bk.view(spark, sf_dir, "order_tags"), 0.01)
    return p.named(bl.count_known(p, r.frequent))


@query(duck_mined("order_tags", 0.01))
def floor_store_order_tags(spark, sf_dir):
    """A floor of 0.5 % asked at 1 %, by the lists of pairs."""
    s = bl.FloorStore(bk.view(spark, sf_dir, "order_tags"), 0.005)
    return s.p.named(s.query(0.01))


@query(duck_mined("order_tags", 0.01))
def floor_classes_order_tags(spark, sf_dir):
    """The same by whole prefix classes, depth first."""
    s = bl.FloorStore(bk.view(spark, sf_dir, "order_tags"), 0.005)
    return s.p.named(s.query_classes(0.01))


METHODS = ("doubling", "kept store", "level-wise", "foreknowledge", "clique")


@query(duck_frequent("order_tags", 0.01) + f"SELECT method, level, count(*)::BIGINT AS itemsets, sum(support)::BIGINT AS support FROM f, (SELECT unnest({list(METHODS)}) AS method) m GROUP BY method, level")
def methods_agree(spark, sf_dir):
    """Sets and supports by level of every compared method at one minSup."""
    found = workloads.compare(bk.view(spark, sf_dir, "order_tags"), 0.01, METHODS)
    rows = [(m, len(s), int(n)) for m, (_, sets) in found.items() for s, n in sets.items()]
    return spark.createDataFrame(rows, "method string, level int, support long").groupBy("method", "level").agg(F.count("*").alias("itemsets"), F.sum("support").alias("support"))


@query("SELECT * FROM (VALUES " + ", ".join(f"('{m}', '{f}', {str(c).lower()}, '{g}', '{n}', '{r}')" for m, f, c, g, n, r in bl.TRAITS) + ") t(method, format, compressed, generator, scans, restriction)")
def baseline_traits(spark, sf_dir):
    return bl.traits(spark)


# ---------------------------------------------------------------- rules and families

@query(duck_frequent("order_tags", 0.02) + """
SELECT a.itemset AS antecedent, c.itemset AS consequent, x.support, round(x.support / a.support, 6) AS confidence, round(x.support / a.support * (SELECT n FROM d) / c.support, 6) AS lift
FROM f x JOIN f a ON a.level < x.level AND list_has_all(x.items, a.items) JOIN f c ON c.itemset = array_to_string(list_filter(x.items, lambda i: NOT list_contains(a.items, i)), ',')
WHERE x.level > 1 AND x.support / a.support >= 0.5""")
def rules_confidence(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    return rules.derive(r.itemsets(), r.total, 0.5)


@query("SELECT * FROM (" + SQL["rules_confidence"] + ") r ORDER BY lift DESC, antecedent, consequent LIMIT 20")
def top_rules(spark, sf_dir):
    return rules_confidence(spark, sf_dir).orderBy(F.desc("lift"), "antecedent", "consequent").limit(20)


@query(duck_frequent("order_tags", 0.02) + "SELECT level, itemset, support FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.level = f.level + 1 AND list_has_all(g.items, f.items))")
def maximal_itemsets(spark, sf_dir):
    return rules.maximal(family(spark, sf_dir, "order_tags", 0.02).itemsets())


@query(duck_frequent("doc_word", 0.35) + "SELECT level, itemset, support FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.level = f.level + 1 AND g.support = f.support AND list_has_all(g.items, f.items))")
def closed_itemsets(spark, sf_dir):
    return rules.closed(family(spark, sf_dir, "doc_word", 0.35).itemsets())


@query(duck_frequent("order_tags", 0.02) + "SELECT level, itemset, support FROM f WHERE level >= 2 ORDER BY support DESC, itemset LIMIT 50")
def top_itemsets(spark, sf_dir):
    return rules.top_k(family(spark, sf_dir, "order_tags", 0.02).itemsets(), 50, 2)


@query(duck_frequent("order_tags", 0.02) + "SELECT level, itemset, support, rank FROM (SELECT level, itemset, support, row_number() OVER (PARTITION BY level ORDER BY support DESC, itemset)::INTEGER AS rank FROM f) x WHERE rank <= 5")
def rank_itemsets(spark, sf_dir):
    return rules.ranked(family(spark, sf_dir, "order_tags", 0.02).itemsets(), 5)


@query(duck_frequent("order_tags", 0.02) + "SELECT level, itemset, support FROM f WHERE list_contains(items, 'Brand#11')")
def itemsets_containing(spark, sf_dir):
    return family(spark, sf_dir, "order_tags", 0.02).itemsets().where(F.array_contains("items", "Brand#11")).select("level", F.concat_ws(",", "items").alias("itemset"), "support")


@query(duck_frequent("order_tags", 0.02) + "SELECT array_to_string(items[1:level - 1], ',') AS prefix, items[level] AS last, support FROM f WHERE level > 1")
def itemset_prefixes(spark, sf_dir):
    x = family(spark, sf_dir, "order_tags", 0.02).itemsets().where("level > 1")
    return x.select(F.concat_ws(",", F.slice("items", F.lit(1), F.col("level") - 1)).alias("prefix"), F.element_at("items", -1).alias("last"), "support")


@query(duck_frequent("user_day_events", 0.01) + "SELECT a.itemset AS small, b.itemset AS large FROM f a JOIN f b ON a.level < b.level AND list_has_all(b.items, a.items)")
def subset_pairs(spark, sf_dir):
    x = family(spark, sf_dir, "user_day_events", 0.01).itemsets()
    a, b = x.select(F.col("level").alias("k"), F.col("items").alias("s")), x.select(F.col("level").alias("n"), F.col("items").alias("t"))
    # Every nonempty proper subset of a set is made from the set itself: no pair is tried in vain.
    grown = b.select("t", "n", F.explode(F.sequence(F.lit(1), F.pow(F.lit(2), F.col("n")).cast("int") - 2)).alias("mask")).where("n > 1")
    parts = grown.select("t", F.expr("transform(filter(sequence(0, n - 1), k -> shiftright(mask, k) & 1 = 1), k -> t[k])").alias("s"))
    return parts.join(a.select("s"), "s", "left_semi").select(F.concat_ws(",", "s").alias("small"), F.concat_ws(",", "t").alias("large"))


@query(duck_frequent("user_day_events", 0.01) + "SELECT a.itemset AS subset, count(*)::BIGINT AS n FROM f a JOIN f b ON list_has_all(b.items, a.items) GROUP BY 1")
def subset_table(spark, sf_dir):
    register.functions(spark)
    x = family(spark, sf_dir, "user_day_events", 0.01).frame()
    return spark.sql("SELECT p.subset, count(*) AS n FROM {x} x, LATERAL powerset(x.itemset) p GROUP BY p.subset", x=x)


@query(duck_frequent("order_tags", 0.02) + "SELECT level, count(*)::BIGINT AS itemsets, sum(support)::BIGINT AS support FROM f GROUP BY level")
def levels_union(spark, sf_dir):
    r = family(spark, sf_dir, "order_tags", 0.02)
    x = r.itemsets()
    parts = [x.where(F.col("level") == k) for k in range(1, len(r.levels()) + 1)]
    u = parts[0]
    for p in parts[1:]:
        u = u.unionByName(p)
    return u.groupBy("level").agg(F.count("*").alias("itemsets"), F.sum("support").alias("support"))


OPEN, ALL = duck_mined("open_order_tags", 0.02), duck_mined("order_tags", 0.02)


@query(f"SELECT itemset FROM ({OPEN}) a EXCEPT SELECT itemset FROM ({ALL}) b")
def itemsets_gained(spark, sf_dir):
    return family(spark, sf_dir, "open_order_tags", 0.02).frame().select("itemset").subtract(family(spark, sf_dir, "order_tags", 0.02).frame().select("itemset"))


@query(f"SELECT itemset FROM ({OPEN}) a INTERSECT SELECT itemset FROM ({ALL}) b")
def itemsets_common(spark, sf_dir):
    return family(spark, sf_dir, "open_order_tags", 0.02).frame().select("itemset").intersect(family(spark, sf_dir, "order_tags", 0.02).frame().select("itemset"))


# ---------------------------------------------------------------- baskets and relational helpers

@query(f"SELECT tid::BIGINT AS tid, item FROM ({bk.duck_view('order_tags')}) v")
def scan_baskets(spark, sf_dir):
    return bk.view(spark, sf_dir, "order_tags")


@query(f"SELECT count(DISTINCT tid)::BIGINT AS n_baskets, count(DISTINCT item)::BIGINT AS n_items, count(*)::BIGINT AS n_pairs, round(count(*) / count(DISTINCT tid), 6) AS mean_length, round(count(DISTINCT item) / count(DISTINCT tid), 6) AS width_ratio FROM ({bk.duck_view('line_attrs')}) v")
def basket_stats(spark, sf_dir):
    return bk.stats(bk.view(spark, sf_dir, "line_attrs"))


@query(" UNION ALL ".join(f"SELECT '{v}' AS view, round(count(DISTINCT item) / count(DISTINCT tid), 6) AS width_ratio FROM ({bk.duck_view(v)}) v" for v in ("doc_head", "cust_part", "order_supp", "order_name", "cust_brand", "doc_word", "conv_word")))
def width_ratio(spark, sf_dir):
    out = None
    for v in ("doc_head", "cust_part", "order_supp", "order_name", "cust_brand", "doc_word", "conv_word"):
        x = bk.stats(bk.view(spark, sf_dir, v)).select(F.lit(v).alias("view"), "width_ratio")
        out = x if out is None else out.unionByName(x)
    return out


@query(duck_frequent("order_part", 0.0025, deepest=1) + "SELECT tid::BIGINT AS tid, item FROM v WHERE item IN (SELECT itemset FROM f)")
def baskets_frequent_only(spark, sf_dir):
    b = bk.view(spark, sf_dir, "order_part")
    need = bk.threshold(0.0025, b.select("tid").distinct().count())
    return b.join(b.groupBy("item").count().where(F.col("count") >= need), "item", "left_semi").select("tid", "item")


@query(f"SELECT tid::BIGINT AS tid, (row_number() OVER (ORDER BY tid) - 1)::INTEGER AS off FROM (SELECT DISTINCT tid FROM ({bk.duck_view('order_brand')}) v) x")
def dense_tids(spark, sf_dir):
    return bk.dense_ids(bk.view(spark, sf_dir, "order_brand").select("tid").distinct(), "tid", "off")


@query(dense("order_tags") + "SELECT item, (last - ones + 1)::INTEGER AS first_off, ones::BIGINT AS ones FROM r WHERE ones >= 5")
def tid_runs(spark, sf_dir):
    rows, _ = _dense_rows(spark, sf_dir, "order_tags")
    x = codec.islands(rows).where("ones >= 5")
    return x.select(F.col("item_id").alias("item"), F.col("first").cast("int").alias("first_off"), "ones")


SLICES = "FROM (SELECT DISTINCT l_orderkey, p_brand, r_name, c_mktsegment FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) x"


def _slices(spark, sf_dir):
    t = {n: _read(spark, sf_dir, n) for n in ("lineitem", "part", "orders", "customer", "nation", "region")}
    x = t["lineitem"].join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
    x = x.join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    return x.select("l_orderkey", "p_brand", "r_name", "c_mktsegment").distinct()


@query(f"SELECT p_brand AS item, r_name AS region, c_mktsegment AS segment, count(*)::BIGINT AS support {SLICES} GROUP BY p_brand, CUBE (r_name, c_mktsegment)")
def support_cube(spark, sf_dir):
    x = _slices(spark, sf_dir).select(F.col("p_brand").alias("item"), F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment"))
    return spark.sql("SELECT item, region, segment, count(*) AS support FROM {x} GROUP BY GROUPING SETS ((item, region, segment), (item, region), (item, segment), (item))", x=x)


@query(f"SELECT r_name AS region, c_mktsegment AS segment, count(*)::BIGINT AS support {SLICES} GROUP BY ROLLUP (r_name, c_mktsegment)")
def support_rollup(spark, sf_dir):
    return _slices(spark, sf_dir).rollup(F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("support"))


@query(f"SELECT tid::BIGINT AS tid, item FROM ({bk.duck_view('doc_word')}) v")
def doc_words(spark, sf_dir):
    return bk.view(spark, sf_dir, "doc_word")


@query(f"SELECT tid::BIGINT AS tid, string_agg(item, ',' ORDER BY item) AS items FROM ({bk.duck_view('user_day_events')}) v GROUP BY tid")
def user_day_baskets(spark, sf_dir):
    return bk.view(spark, sf_dir, "user_day_events").groupBy("tid").agg(F.concat_ws(",", F.array_sort(F.collect_set("item"))).alias("items"))


@query("SELECT k AS item, count(*)::BIGINT AS n, count(DISTINCT user_id)::BIGINT AS users FROM (SELECT user_id, json_extract_string(props, '$.k') AS k FROM events) x WHERE k IS NOT NULL GROUP BY k")
def events_json_items(spark, sf_dir):
    x = _read(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").alias("item")).where("item is not null")
    return x.groupBy("item").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query("SELECT a.event_type AS first_type, b.event_type AS second_type, count(*)::BIGINT AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 600 SECOND GROUP BY 1, 2")
def events_near_pairs(spark, sf_dir):
    """Pairs within ten minutes: users cut into ten-minute buckets, so that a range join is an
    equi-join of a bucket with itself and the next."""
    e = _read(spark, sf_dir, "events").select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    e = e.withColumn("bucket", F.floor(F.unix_timestamp("ts") / 600))
    a = e.select("user_id", F.col("event_type").alias("first_type"), F.col("ts").alias("t1"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    b = e.select("user_id", F.col("event_type").alias("second_type"), F.col("ts").alias("t2"), "bucket")
    near = a.join(b, ["user_id", "bucket"]).where("t2 > t1 and t2 <= t1 + interval 600 second")
    return near.groupBy("first_type", "second_type").agg(F.count("*").alias("n"))


def _windows(name: str, kind: str, sql: str):
    def f(spark, sf_dir):
        return streaming.set_supports(streaming.baskets(_read(spark, sf_dir, "events"), kind))

    f.__name__ = name
    query(sql)(f)


SETS = "SELECT itemset, count(*)::BIGINT AS support FROM (SELECT user_id, w, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS itemset FROM ({}) e GROUP BY user_id, w) x GROUP BY itemset"
_windows("tumbling_event_sets", "tumbling", SETS.format("SELECT user_id, event_type, date_trunc('day', ts) AS w FROM events"))
_windows("sliding_event_sets", "sliding", SETS.format("SELECT user_id, event_type, unnest([epoch(ts)::BIGINT // 43200, epoch(ts)::BIGINT // 43200 - 1]) AS w FROM (SELECT user_id, event_type, date_trunc('second', ts) AS ts FROM events) y"))
_windows("session_event_sets", "session", SETS.format("SELECT user_id, event_type, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS w FROM (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events) y"))


@query()
def pass_statistics(spark, sf_dir):
    return family(spark, sf_dir, "order_tags", 0.01).pass_frame()


@query()
def pruning_extract(spark, sf_dir):
    return workloads.pruning_extract(spark, sf_dir, "order_tags", 0.02)


@query(f"SELECT count(DISTINCT tid)::BIGINT AS n_baskets, count(DISTINCT item)::BIGINT AS n_items, true AS baskets_within, true AS items_within FROM ({bk.duck_view('order_part')}) v")
def planning_estimates(spark, sf_dir):
    """Approximate sizes for planning, and whether they lie within a tenth of the exact ones."""
    x = bk.view(spark, sf_dir, "order_part").agg(F.count_distinct("tid").alias("n_baskets"), F.count_distinct("item").alias("n_items"), F.approx_count_distinct("tid").alias("t"), F.approx_count_distinct("item").alias("i"))
    return x.select("n_baskets", "n_items", (F.abs(F.col("t") - F.col("n_baskets")) <= 0.1 * F.col("n_baskets")).alias("baskets_within"), (F.abs(F.col("i") - F.col("n_items")) <= 0.1 * F.col("n_items")).alias("items_within"))


@query(duck_frequent("order_tags", 0.01) + """, p AS (SELECT CASE WHEN level <= 2 THEN level ELSE 2 + ceil(log2(level / 2.0)) END::INTEGER AS pass, * FROM f)
SELECT pass, min(level) AS lowest, max(level) AS highest, count(*)::BIGINT AS itemsets, sum(support)::BIGINT AS support FROM p GROUP BY pass""")
def itemsets_by_pass(spark, sf_dir):
    """What each pass of the doubling schedule finds."""
    r = family(spark, sf_dir, "order_tags", 0.01)
    of_level = {k: p.number for p in r.passes for k in range(p.start_level + 1, p.top_level + 1)}
    rows = [(of_level[len(s)], len(s), int(n)) for s, n in r.frequent.items()]
    x = spark.createDataFrame(rows, "pass int, level int, support long").groupBy("pass")
    return x.agg(F.min("level").alias("lowest"), F.max("level").alias("highest"), F.count("*").alias("itemsets"), F.sum("support").alias("support"))


@query(duck_frequent("order_tags", 0.01) + """, minsups AS (SELECT unnest([148, 295, 590]) AS need),
k AS (SELECT need, f.* FROM f JOIN minsups m ON f.support >= m.need) SELECT need, level, count(*)::BIGINT AS itemsets FROM k GROUP BY need, level""".replace("[148, 295, 590]", "[(SELECT need FROM d), 2 * (SELECT need FROM d), 4 * (SELECT need FROM d)]"))
def support_sweep(spark, sf_dir):
    """One kept store at three minSups."""
    store = miner.build_store(bk.view(spark, sf_dir, "order_tags"))
    need = bk.threshold(0.01, store.total)
    rows = [(n, k, c) for n in (need, 2 * need, 4 * need) for k, c in enumerate(miner.mine_store(spark, store, n).levels(), 1)]
    return spark.createDataFrame(rows, "need long, level int, itemsets long")


@query()
def synthetic_baskets(spark, sf_dir):
    return bk.stats(workloads.synthesize(spark, n_items=200, length=8, patterns=150, baskets=5000))


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
