"""Benchmark decontamination by spaced-seed hashing, in DataFrame functions only.

Words are lower-cased runs of letters and digits (ASCII's, and all characters beyond it).  A seed is a fixed mask over
consecutive words that hashes the words at its ones and ignores the others, so that a
substituted word leaves the seeds that ignore its place intact.  ``MASKS`` leave no overlap of
``LEAST`` words without a hit, whichever words are substituted or lie beyond the document's
ends; ``SHORT_MASKS`` do so for items of ``SPAN`` to ``LEAST - 1`` words.  Every position of every
document and item gets one hash per mask; equal (mask, hash) are hits.  Around each hit the
document's words are aligned with the whole item and compared position by position: the
overlap counts if a stretch of at least ``LEAST`` words (or the whole item, if shorter) has
``PERCENT`` per cent of its words equal.

The hash, the join and the comparison stay in one generated stage: a document's words are
never shuffled.  An item is cut into segments of ``SEGMENT`` words, each with the next
``LEAST - 1`` words, so that every stretch lies in one of them.  Segments are dealt to the join
in blocks of ``BLOCK_HASHES`` seeds (counted), whose rows (mask, hash, segment, place) and words,
once a segment, are small enough to be broadcast; more or longer items make more blocks, not a
larger broadcast.  Items with fewer than ``SPAN`` words are compared as whole word sequences.
The equal words of an alignment are those in the segments that it hits; an item of up to
``SEGMENT + LEAST - 1`` words is one segment.

Nulls and empty texts give no hit on either side; rows with null ids take no part in the
report (documents with a null id stay in ``clean``).  Repeated rows give one report row.
Only the named columns are read; ``clean`` returns the input's columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrowtext import written

SPAN = 8
#: Ones are hashed, zeros ignored; the ends are ones in all, and a set's masks are
#: of one length.  Chosen by trying all patterns of unequal words that the rule allows.
MASKS = ("11000101", "10100011")
SHORT_MASKS = ("110001", "100101")
LEAST = 12
PERCENT = 75
BLOCK_HASHES = 400_000
SEGMENT = 256
#: Ids that a task holds at once: a hashed table of 32 MB.
FEW_IDS = 1_000_000


def word_array(text) -> F.Column:
    """Lower-case words: runs of ASCII letters and digits and of characters beyond ASCII.  A
    class of ASCII characters is split at by table look-up; empty pieces go at once."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[\x00-/:-@\[-`{-\x7f]+"), "")


def hashed(words) -> F.Column:
    return F.transform(words, lambda x: F.xxhash64(x))


def places(frame: DataFrame, masks: tuple, *keep: str) -> DataFrame:
    """Rows (keep..., w, h, pos, ends): every place of a seed, and the hash of its first and last
    word, which every mask has in common."""
    span = len(masks[0])
    rows = frame.where(F.size("w") >= span).select(*keep, "w", hashed(F.col("w")).alias("h"))
    rows = rows.select(*keep, "w", "h", F.explode(F.sequence(F.lit(0), F.size("h") - span)).alias("pos"))
    return rows.withColumn("ends", F.xxhash64(F.get("h", F.col("pos")), F.get("h", F.col("pos") + (span - 1))))


def seeds_of(rows: DataFrame, masks: tuple, *keep: str) -> DataFrame:
    """Rows (keep..., mask, hash) of the places: one hash per mask."""
    hashes = [F.struct(F.lit(i).alias("mask"), F.xxhash64(*[F.get("h", F.col("pos") + k) for k, one in enumerate(mask) if one == "1"]).alias("hash")) for i, mask in enumerate(masks)]
    return rows.select(*keep, F.inline(F.array(*hashes)))


def overlap(words, item, shift, core) -> F.Column:
    """array(struct(i, sum, best, all)) of one element: ``all`` equal words over the first ``core``
    places, and ``best`` in the best window of LEAST places (or of the whole item)."""
    n = F.size(item)
    hit = F.transform(
        F.sequence(F.lit(0), n - 1),
        lambda i: F.when(F.coalesce(F.get(words, F.when(i + shift >= 0, i + shift).otherwise(F.lit((1 << 31) - 1))), F.lit("")) == F.element_at(item, i + 1), 1).otherwise(0),
    )
    width = F.least(n, F.lit(LEAST))

    def scan(flags):
        def step(a, x):
            total = a["sum"] + x - F.when(a["i"] >= width, F.get(flags, a["i"] - width)).otherwise(0)
            return F.struct((a["i"] + 1).alias("i"), total.alias("sum"), F.greatest(a["best"], total).alias("best"), (a["all"] + F.when(a["i"] < core, x).otherwise(0)).alias("all"))

        return F.aggregate(flags, F.struct(F.lit(0).alias("i"), F.lit(0).alias("sum"), F.lit(0).alias("best"), F.lit(0).alias("all")), step)

    # A lambda's variable is bound once: the flags are made once, not at every step.
    return F.transform(F.array(hit), scan)


def segments(b: DataFrame) -> DataFrame:
    """(item_id, n, start, core, w) of items (item_id, w): their segments, where these start, and
    how many words lie in no later one."""
    n = F.size("w")
    last = F.greatest(F.lit(0), F.floor((n - LEAST) / SEGMENT).cast("int"))
    cut = b.select("item_id", "w", n.alias("n"), F.explode(F.sequence(F.lit(0), last)).alias("k"), last.alias("last"))
    start = F.col("k") * SEGMENT
    width = F.when(F.col("k") == F.col("last"), F.col("n") - start).otherwise(F.lit(SEGMENT + LEAST - 1))
    return cut.select("item_id", "n", start.alias("start"), F.when(F.col("k") == F.col("last"), F.col("n") - start).otherwise(F.lit(SEGMENT)).alias("core"), F.slice("w", start + 1, width).alias("w"))


def hits(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, item_col: str, item_text: str) -> DataFrame:
    """(doc_id, item_id, shift, start, matched, best, n): verified alignments of segments; a row may repeat."""
    d = docs.select(F.col(id_col).cast("long").alias("doc_id"), word_array(F.col(text_col)).alias("w"))
    b = items.select(F.col(item_col).cast("long").alias("item_id"), word_array(F.col(item_text)).alias("w")).where("item_id is not null").distinct()
    found = seeded(d, segments(b.where(F.size("w") >= LEAST)), MASKS)
    few = b.where((F.size("w") >= SPAN) & (F.size("w") < LEAST))
    return found.unionByName(seeded(d, segments(few), SHORT_MASKS)) if few.limit(1).count() else found


def seeded(d: DataFrame, b: DataFrame, masks: tuple) -> DataFrame:
    """The hits of one set of masks.  A segment's key is the hash of its item, place and words."""
    b = b.withColumn("key", F.xxhash64("item_id", "start", "n", "w"))
    at_item = places(b, masks, "key")
    n_blocks = max(1, -(-at_item.count() * len(masks) // BLOCK_HASHES))
    at_doc = places(d.where("doc_id is not null"), masks, "doc_id")
    found = None
    for k in range(n_blocks):
        # A block holds about BLOCK_HASHES seeds (counted above), whatever the tables' sizes.
        here = F.pmod(F.col("key"), F.lit(n_blocks)) == k
        part = at_item.where(here)
        seeds = seeds_of(part.withColumn("at", F.col("pos")), masks, "key", "at")
        # A place without an item's pair of end words has no hit under any mask.
        near = at_doc.join(F.broadcast(part.select("ends").distinct()), "ends", "left_semi")
        got = seeds_of(near, masks, "doc_id", "w", "pos").join(F.broadcast(seeds), ["mask", "hash"])
        got = got.select("doc_id", "key", (F.col("pos") - F.col("at")).alias("shift"), "w")
        got = got.join(F.broadcast(b.where(here).withColumnRenamed("w", "item")), "key")
        got = got.select("doc_id", "item_id", "shift", "start", "n", F.inline(overlap(F.col("w"), F.col("item"), F.col("shift"), F.col("core"))))
        got = got.where(100 * F.col("best") >= PERCENT * F.least("n", F.lit(LEAST)))
        got = got.select("doc_id", "item_id", (F.col("shift") - F.col("start")).alias("shift"), "start", F.col("all").alias("matched"), "best", "n")
        found = got if found is None else found.unionByName(got)
    return found


def short_hits(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, item_col: str, item_text: str) -> DataFrame:
    """Items of fewer than SPAN words: exact occurrences of the whole sequence."""
    b = items.select(F.col(item_col).cast("long").alias("item_id"), word_array(F.col(item_text)).alias("item")).where((F.size("item") > 0) & (F.size("item") < SPAN) & F.col("item_id").isNotNull()).dropDuplicates()
    sizes = [r[0] for r in b.select(F.size("item")).distinct().collect()]  # at most SPAN - 1 values
    found = None
    for n in sorted(sizes):
        part = b.where(F.size("item") == n).select("item_id", F.xxhash64(F.concat_ws(" ", "item")).alias("hash"), "item")
        blocks = max(1, -(-part.count() // BLOCK_HASHES))
        d = docs.select(F.col(id_col).cast("long").alias("doc_id"), word_array(F.col(text_col)).alias("w")).where((F.size("w") >= n) & F.col("doc_id").isNotNull())
        zipped = F.arrays_zip(*[F.slice(F.col("w"), k + 1, F.size("w") - (n - 1)).alias(f"c{k}") for k in range(n)])
        rows = d.select("doc_id", F.posexplode(zipped).alias("shift", "c")).select("doc_id", "shift", F.concat_ws(" ", *[f"c.c{k}" for k in range(n)]).alias("seq"))
        rows = rows.select("doc_id", "shift", "seq", F.xxhash64("seq").alias("hash"))
        for k in range(blocks):
            got = rows.join(F.broadcast(part.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k)), "hash").where(F.concat_ws(" ", "item") == F.col("seq"))
            got = got.select("doc_id", "item_id", "shift", F.lit(0).alias("start"), F.lit(n).alias("matched"), F.lit(n).alias("best"), F.lit(n).alias("n"))
            found = got if found is None else found.unionByName(got)
    return found


def report(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(doc_id, item_id, matched, best, n_words) of every contaminated pair: most equal words of
    one alignment over the item, most in a stretch, and the item's length."""
    found = hits(docs, items, id_col, text_col, item_col, item_text)
    short = short_hits(docs, items, id_col, text_col, item_col, item_text)
    if short is not None:
        found = found.unionByName(short)
    once = found.groupBy("doc_id", "item_id", "n", "shift", "start").agg(F.max("matched").alias("matched"), F.max("best").alias("best"))
    aligned = once.groupBy("doc_id", "item_id", "n", "shift").agg(F.greatest(F.sum("matched"), F.max("best")).alias("matched"), F.max("best").alias("best"))
    return aligned.groupBy("doc_id", "item_id").agg(
        F.max("matched").cast("long").alias("matched"), F.max("best").cast("long").alias("best"), F.max("n").cast("long").alias("n_words"))


def clean(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """The documents without a contaminated pair, with the input's columns.

    Their ids are written first: up to ``FEW_IDS`` of them are broadcast, so that no text is
    shuffled for those that go; more are joined by a shuffle of both sides."""
    gone, _ = written(report(docs, items, id_col, text_col, item_col, item_text).select(F.col("doc_id").alias(id_col)).distinct())
    gone = F.broadcast(gone) if gone.count() <= FEW_IDS else gone.hint("merge")
    return docs.join(gone, id_col, "left_anti").select(*docs.columns)
