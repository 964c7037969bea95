"""Byte-level BPE encoding and decoding by recursive SQL, one DuckDB per worker.

Pre-tokens of the texts of a block that the worker doesn't know yet become rows
(word, position, token).  A recursive query joins neighbouring rows with the merge
table, contracts in every word the leftmost pair of the lowest rank, and goes on with
the words that still changed, until none does (the fixpoint).  The recursion keeps its
turns, so words of more than ``LONG_BYTES`` bytes go to the fixpoint one by one in rounds
that replace their table (``ROUND``) and may spill to disk.  Ordered aggregation then
gives each word's ids and, over the vocabulary's bytes, its decoding.  A document is
the concatenation of its words; two bounded tables of words are kept per worker.

Nulls count as empty texts (no ids).  Any text is handled whole; a pre-token of any
length is contracted in the same way.  Repeated rows give repeated results, an empty
table an empty one.  Only the named columns are read.
"""

from __future__ import annotations

import base64
import hashlib
import re
import tempfile
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

CACHE_WORDS = 200_000
CACHE_BYTES = 32 << 20
ROWS_A_QUERY = 40_000
LONG_BYTES = 1000
KEPT_ROWS = 2_000_000  # at most so many rows of all turns in one recursion

#: Contract until fixpoint.  Positions stay dense and rows in order, so that a word's next
#: token stands in the next row.
CONTRACT = """
WITH RECURSIVE state(turn, word, pos, tok) AS (
    SELECT 0, word, pos, tok FROM start_rows
  UNION ALL
    SELECT s.turn + 1, s.word, CASE WHEN s.pos > b.pos THEN s.pos - 1 ELSE s.pos END,
           CASE WHEN s.pos = b.pos THEN b.tok ELSE s.tok END
    FROM state s JOIN (
        SELECT n.word, min(m.merged::BIGINT * 4294967296 + n.pos) % 4294967296 AS pos,
               min(m.merged::BIGINT * 4294967296 + n.pos) // 4294967296 AS tok
        FROM (SELECT word, pos, tok, {next_row} FROM state) n
        JOIN merges m ON m.pair = n.tok::BIGINT * 1048576 + n.nxt AND n.nxt_word = n.word AND n.nxt_pos = n.pos + 1
        GROUP BY n.word) b ON b.word = s.word
    WHERE s.pos <> b.pos + 1
)
SELECT s.word, s.pos, s.tok
FROM state s JOIN (SELECT word, max(turn) AS turn FROM state GROUP BY word) l USING (word, turn)
"""
ROW_ORDER = "lead(tok) OVER () AS nxt, lead(word) OVER () AS nxt_word, lead(pos) OVER () AS nxt_pos"
SORTED = ROW_ORDER.replace("()", "(PARTITION BY word ORDER BY pos)")
#: Pairs that a fixpoint can't have: any is a sign that the engine changed the rows' order.
LEFT_OVER = """
SELECT count(*) FROM (SELECT tok, lead(tok) OVER (PARTITION BY word ORDER BY pos) AS nxt FROM fixpoint) n
JOIN merges m ON m.pair = n.tok::BIGINT * 1048576 + n.nxt
"""
#: One round on one long word, rows (pos, tok) with dense positions: contracts the pairs of the
#: lowest rank from left to right, up to the first whose token makes a pair of a lower rank with a
#: neighbour (table forward), for that pair comes next.
ROUND = """
WITH ranked AS (
    SELECT r.pos, r.tok, m.merged FROM (SELECT pos, tok, lead(tok) OVER (ORDER BY pos) AS nxt FROM run) r
    LEFT JOIN merges m ON m.pair = r.tok::BIGINT * 1048576 + r.nxt),
low AS (SELECT min(merged) AS low FROM ranked),
flagged AS (SELECT pos, tok, low, merged IS NOT DISTINCT FROM low AS hit FROM ranked, low WHERE low IS NOT NULL),
dealt AS (
    SELECT pos, tok, low, hit AND (pos - coalesce(max(CASE WHEN NOT hit THEN pos END) OVER (ORDER BY pos ROWS UNBOUNDED PRECEDING), -1)) % 2 = 1 AS chosen
    FROM flagged),
beside AS (
    SELECT *, CASE WHEN lag(chosen, 2) OVER (ORDER BY pos) THEN low ELSE lag(tok) OVER (ORDER BY pos) END AS bef, lead(tok, 2) OVER (ORDER BY pos) AS aft FROM dealt),
stop AS (
    SELECT coalesce(min(b.pos), 9223372036854775807) AS stop FROM (
        SELECT pos, low, bef::BIGINT * 1048576 + low AS pair FROM beside WHERE chosen
        UNION ALL SELECT pos, low, low::BIGINT * 1048576 + aft FROM beside WHERE chosen) b
    JOIN forward f ON f.pair = b.pair AND f.merged < b.low),
cut AS (SELECT pos, tok, low, chosen AND pos <= stop AS chosen FROM dealt, stop),
kept AS (SELECT pos, CASE WHEN chosen THEN low ELSE tok END AS tok, coalesce(lag(chosen) OVER (ORDER BY pos), false) AS gone FROM cut)
SELECT row_number() OVER (ORDER BY pos) - 1 AS pos, tok FROM kept WHERE NOT gone
"""
GATHER = """
SELECT f.word, string_agg(f.tok::VARCHAR, ' ' ORDER BY f.pos) AS ids, string_agg(v.hex, '' ORDER BY f.pos) AS hex
FROM fixpoint f JOIN vocabulary v ON v.tok = f.tok GROUP BY f.word
"""


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class RecursiveBpe:
    """Encoder and decoder over one rank file and one pre-token pattern."""

    def __init__(self, rank_file: str, pattern: str):
        import duckdb
        import regex

        self.ranks = read_ranks(rank_file)
        self.bytes_of = {i: b for b, i in self.ranks.items()}
        self.split = regex.compile(pattern).findall
        # The same pre-tokens by the standard engine, for texts of plain characters only:
        # there letters, digits and blanks are the same classes in both engines.
        self.plain_split = None
        if pattern == DEFAULT_PATTERN:
            self.plain_split = re.compile(PLAIN_PATTERN).findall
        self.byte_id = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        pair, merged = [], []
        for token, rank in self.ranks.items():
            for k in range(1, len(token)):
                a, b = self.ranks.get(token[:k]), self.ranks.get(token[k:])
                if a is not None and b is not None:
                    pair.append(a * 1048576 + b)
                    merged.append(rank)
        self.db = duckdb.connect(":memory:", config={"threads": 1, "memory_limit": "300MB", "temp_directory": ""})
        self.db.register("m", pa.table({"pair": pa.array(pair, pa.int64()), "merged": pa.array(merged, pa.int32())}))
        self.db.register("v", pa.table({"tok": pa.array(list(self.bytes_of), pa.int32()), "hex": [b.hex() for b in self.bytes_of.values()]}))
        self.db.execute("CREATE TABLE merges AS SELECT * FROM m")
        self.db.execute("CREATE TABLE vocabulary AS SELECT * FROM v")
        self.db.execute("CREATE TABLE forward AS SELECT * FROM merges WHERE merged < greatest(pair // 1048576, pair % 1048576)")
        self.db.unregister("m")
        self.db.unregister("v")
        # Words by age: those of a full table stay until the next one is full, and move there when met.
        self.known: dict[str, str] = {}  # ids, joined by blanks
        self.older: dict[str, str] = {}
        self.decodings: dict[str, bytes] = {}  # of words whose ids decode to other bytes than the word's
        self.known_bytes = 0
        self.spill = None

    def pieces(self, text: str) -> list[str]:
        if self.plain_split is not None and not _odd(text):
            return self.plain_split(text)
        return self.split(text)

    def _contract(self, words: list[str]) -> None:
        raw = [w.encode("utf-8", "surrogatepass") for w in words]
        lens = np.fromiter(map(len, raw), np.int64, len(raw))
        flat = np.frombuffer(b"".join(raw), np.uint8)
        begin = np.cumsum(lens) - lens
        table = pa.table({
            "word": pa.array(np.repeat(np.arange(len(raw), dtype=np.int32), lens)),
            "pos": pa.array((np.arange(len(flat)) - np.repeat(begin, lens)).astype(np.int64)),
            "tok": pa.array(self.byte_id[flat]),
        })
        self.db.register("start_rows", table)
        self.db.execute("CREATE OR REPLACE TEMP TABLE fixpoint AS " + CONTRACT.format(next_row=ROW_ORDER))
        if self.db.execute(LEFT_OVER).fetchall()[0][0]:
            self.db.execute("CREATE OR REPLACE TEMP TABLE fixpoint AS " + CONTRACT.format(next_row=SORTED))
        self._gather(words)
        self.db.unregister("start_rows")

    def _contract_long(self, word: str) -> None:
        if self.spill is None:
            self.spill = tempfile.TemporaryDirectory(prefix="bpe")
            self.db.execute(f"SET temp_directory = '{self.spill.name}'")
        flat = np.frombuffer(word.encode("utf-8", "surrogatepass"), np.uint8)
        self.db.register("start_rows", pa.table({"pos": pa.array(np.arange(len(flat))), "tok": pa.array(self.byte_id[flat])}))
        self.db.execute("CREATE OR REPLACE TEMP TABLE run AS SELECT * FROM start_rows")
        self.db.unregister("start_rows")
        while True:
            self.db.execute("CREATE OR REPLACE TEMP TABLE next_run AS " + ROUND)
            if not self.db.execute("SELECT count(*) FROM next_run").fetchall()[0][0]:
                break
            self.db.execute("DROP TABLE run")
            self.db.execute("ALTER TABLE next_run RENAME TO run")
        self.db.execute("CREATE OR REPLACE TEMP TABLE fixpoint AS SELECT 0 AS word, pos, tok FROM run")
        self._gather([word])
        for name in ("run", "next_run", "fixpoint"):
            self.db.execute(f"DROP TABLE {name}")

    def _gather(self, words: list[str]) -> None:
        for w, ids, hexed in self.db.execute(GATHER).fetchall():
            word, decoded = words[w], bytes.fromhex(hexed)
            self.known[word] = ids
            if decoded != word.encode("utf-8", "surrogatepass"):
                self.decodings[word] = decoded

    def learn(self, words: set[str]) -> None:
        batch, rows, kept = [], 0, 0
        for w in sorted(words, key=len):
            whole = w.encode("utf-8", "surrogatepass")
            rank = self.ranks.get(whole)
            if rank is not None:  # a pre-token that is a token stays whole
                self.known[w] = str(rank)
                continue
            if len(whole) > LONG_BYTES:
                self._contract_long(w)
                continue
            batch.append(w)
            rows += len(whole)
            kept += len(whole) * (len(whole) + 1) // 2
            if rows >= ROWS_A_QUERY or kept >= KEPT_ROWS:
                self._contract(batch)
                batch, rows, kept = [], 0, 0
        if batch:
            self._contract(batch)

    def encode(self, texts: list[str | None]) -> list[tuple[str, bytes]]:
        """Per text its ids, joined by blanks, and the bytes that they decode to."""
        split = [self.pieces(t) if t else [] for t in texts]
        words = set().union(*split) if split else set()
        if len(self.known) > CACHE_WORDS or self.known_bytes > CACHE_BYTES:
            self.older, self.known, self.known_bytes = self.known, {}, 0
        fresh = words - self.known.keys()
        for w in fresh & self.older.keys():
            self.known[w] = self.older[w]
        fresh -= self.older.keys()
        self.known_bytes += sum(map(len, fresh))
        if fresh:
            self.learn(fresh)
        get = self.known.__getitem__
        return [(" ".join(map(get, s)), self.decoded(s)) for s in split]

    def decoded(self, words: list[str]) -> bytes:
        if self.decodings:
            return b"".join(self.decodings[w] if w in self.decodings else w.encode("utf-8", "surrogatepass") for w in words)
        return "".join(words).encode("utf-8", "surrogatepass")

    def decode(self, ids: list[int]) -> bytes:
        """Bytes of any id list, by ordered aggregation over the vocabulary."""
        if not ids:
            return b""
        self.db.register("given", pa.table({"pos": pa.array(range(len(ids)), pa.int64()), "tok": pa.array(ids, pa.int32())}))
        ((hexed,),) = self.db.execute("SELECT string_agg(v.hex, '' ORDER BY g.pos) FROM given g JOIN vocabulary v USING (tok)").fetchall()
        self.db.unregister("given")
        return bytes.fromhex(hexed or "")


#: The public pre-token pattern, and the same over plain characters.
DEFAULT_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
PLAIN_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?[A-Za-z\xc0-\xd6\xd8-\xf6\xf8-ɏ]+| ?[0-9]+| ?[^\sA-Za-z0-9\xc0-\xd6\xd8-\xf6\xf8-ɏ]+|\s+(?!\S)|\s+"
_odd = re.compile(r"[^\x09-\x0d\x20-\x7e\xc0-\xd6\xd8-\xf6\xf8-ɏ]").search


@lru_cache(maxsize=2)
def codec(rank_file: str, pattern: str) -> RecursiveBpe:
    return RecursiveBpe(rank_file, pattern)


def encode(docs: DataFrame, rank_file: str, pattern: str = DEFAULT_PATTERN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids array<int>, decoded binary: the token ids of each text and their decoding."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def run(batches):
        c = codec(rank_file, pattern)
        for b in at.sub_batches(batches, 256):
            coded = c.encode(b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([
                b.column(0),
                pa.array([list(map(int, ids.split())) for ids, _ in coded], pa.list_(pa.int32())),
                pa.array([raw for _, raw in coded], pa.binary()),
            ], names=["doc_id", "ids", "decoded"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, ids array<int>, decoded binary")


def decode(coded: DataFrame, rank_file: str, pattern: str = DEFAULT_PATTERN, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, decoded binary of any table of id arrays (null: empty)."""
    kept = coded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).alias("ids"))

    def run(batches):
        c = codec(rank_file, pattern)
        for b in at.sub_batches(batches, 256):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x or []) for x in b.column(1).to_pylist()], pa.binary())], names=["doc_id", "decoded"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, decoded binary")


def digests(docs: DataFrame, rank_file: str, pattern: str = DEFAULT_PATTERN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, round_trip (decoding equals the text)."""
    kept = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def run(batches):
        c = codec(rank_file, pattern)
        for b in at.sub_batches(batches, 512):
            texts = b.column(1).to_pylist()
            n, ids, dec, same = [], [], [], []
            for text, (coded, raw) in zip(texts, c.encode(texts)):
                n.append(coded.count(" ") + 1 if coded else 0)
                ids.append(hashlib.sha256(coded.encode()).hexdigest())
                dec.append(hashlib.sha256(raw).hexdigest())
                same.append(raw == (text or "").encode("utf-8", "surrogatepass"))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(dec, pa.string()), pa.array(same, pa.bool_())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "round_trip"])

    return kept.mapInArrow(at.frugal(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, round_trip boolean")
