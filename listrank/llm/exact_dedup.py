"""Exact deduplication by composable polynomial fingerprints.

A text (white-space runs as one blank) is cut into chunks. Each chunk has a polynomial hash in four
bases modulo 2^31 - 1; the hash of a whole is composed from its chunks' by shifting with base^length,
so chunks can be hashed apart and in any order. A text of at most ``SLICE`` bytes is hashed where it is
read. A longer one is cut into slices of that size before any of it is looked at: each slice, with the
byte before it, is a row of its own that any task may normalise and hash, and one sum over a text's
slices composes them. No task holds more than a slice of a text in Python, whatever the text's length.
Rows of equal fingerprint and length are then compared chunk by chunk with the row of least id; rows
that differ after all form a group of their own and are compared again, until no row is left.

Defined results: null text counts as the empty one; of repeated rows (one id, one text) one is kept;
among equal texts a null id counts as larger than any other, and a group of only null ids keeps one
row and has a null keep_id; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, attach, materialise

PRIME = (1 << 31) - 1
BASES = (1_103_515_245, 69_621_177, 1_812_433_253, 377_000_773)
#: 2^8 * 2^31 * CHUNK < 2^53: sums of a chunk are exact in double precision.
CHUNK = 1 << 13
#: Bytes of a text that one row holds and one call hashes; bytes whose numbers stand in memory at once.
SLICE, AT_ONCE = 1 << 18, 1 << 16
#: Bytes of long texts that one partition, and so one Arrow batch, holds on average.
PARTITION = 1 << 25
#: Bytes compared at once, and rows of one group compared by one task.
COMPARED, TOGETHER = 1 << 16, 2_000


def normalise(raw: bytes, before: int | None = None) -> bytes:
    """Each run of ASCII white space as one blank; not trimmed. After a blank ``before`` it, a run at the start is gone."""
    words = raw.split()
    goes_on = before is not None and bytes((before,)).isspace()
    if not words:
        return b" " if raw and not goes_on else b""
    return b" " * (raw[:1].isspace() and not goes_on) + b" ".join(words) + b" " * raw[-1:].isspace()


class Polynomial:
    """Hashes (one number for each base) that compose: of(a + b) == join(of(a), of(b), len(b))."""

    def __init__(self, prime: int = PRIME, bases: tuple[int, ...] = BASES, chunk: int = CHUNK):
        self.prime, self.chunk = prime, chunk
        self.bases = np.array([b % prime for b in bases], np.uint64)
        powers = np.ones((chunk, len(bases)), np.uint64)
        for k in range(1, chunk):
            powers[k] = powers[k - 1] * self.bases % np.uint64(prime)
        self.falling = powers[::-1].astype(np.float64)

    def power(self, n: int) -> np.ndarray:
        return np.array([pow(int(b), n, self.prime) for b in self.bases], np.uint64)

    def join(self, left: np.ndarray, right: np.ndarray, right_length: int) -> np.ndarray:
        return (left * self.power(right_length) + right) % np.uint64(self.prime)

    def of(self, raw: bytes) -> np.ndarray:
        """The hash of ``raw``, ``AT_ONCE`` bytes at a time."""
        whole, mod = np.zeros(len(self.bases), np.uint64), np.uint64(self.prime)
        step = self.power(self.chunk)
        for at in range(0, len(raw), AT_ONCE):
            codes = np.frombuffer(raw, np.uint8, min(AT_ONCE, len(raw) - at), at).astype(np.float64) + 1
            rest = len(codes) % self.chunk
            if len(codes) > rest:
                for row in (codes[: len(codes) - rest].reshape(-1, self.chunk) @ self.falling).astype(np.uint64) % mod:
                    whole = (whole * step + row) % mod
            if rest:
                whole = self.join(whole, (codes[len(codes) - rest :] @ self.falling[self.chunk - rest :]).astype(np.uint64) % mod, rest)
        return whole


_made: dict[tuple, Polynomial] = {}


def polynomial(prime: int = PRIME, bases: tuple[int, ...] = BASES) -> Polynomial:
    if (prime, bases) not in _made:
        _made[prime, bases] = Polynomial(prime, bases)
    return _made[prime, bases]


def once(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def _hash_rows(rows: DataFrame, prime: int, bases: tuple[int, ...], digest: bool) -> DataFrame:
    """(id, raw_hash, slice_no, n_bytes, h, shift[, text_sha256]) of (id, raw_hash, slice_no, before, raw): hashes in four bases, and what shifts by the length."""
    kind = rows.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        poly = polynomial(prime, bases)
        for batch in batches:
            hashes, shifts, sizes, digests = [], [], [], []
            for before, raw in zip(batch.column(3).to_pylist(), batch.column(4), strict=True):
                flat = normalise(raw.as_py(), before)
                hashes.append(poly.of(flat).tolist())
                shifts.append(None if digest else poly.power(len(flat)).tolist())
                sizes.append(len(flat))
                digests.append(hashlib.sha256(flat).hexdigest() if digest else None)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:3], pa.array(sizes, pa.int64()), pa.array(hashes, pa.list_(pa.int64())), pa.array(shifts, pa.list_(pa.int64())), pa.array(digests, pa.string())],
                ["id", "raw_hash", "slice_no", "n_bytes", "h", "shift", "text_sha256"],
            )

    return rows.mapInArrow(run, f"id {kind}, raw_hash bigint, slice_no int, n_bytes bigint, h array<bigint>, shift array<bigint>, text_sha256 string")


def _digests(rows: DataFrame) -> DataFrame:
    """(id, raw_hash, text_sha256) of (id, raw_hash, text): long texts, read from the batch slice by slice."""
    kind = rows.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for cell in batch.column(2):
                view, sha, before = memoryview(cell.as_buffer()), hashlib.sha256(), None
                for at in range(0, len(view), SLICE):
                    raw = bytes(view[at : at + SLICE])
                    sha.update(normalise(raw, before))
                    before = raw[-1]
                out.append(sha.hexdigest())
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(out, pa.string())], ["id", "raw_hash", "text_sha256"])

    return rows.mapInArrow(run, f"id {kind}, raw_hash bigint, text_sha256 string")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prime: int = PRIME, bases: tuple[int, ...] = BASES, digest: bool = True) -> DataFrame:
    """(id, raw_hash, fp_a, fp_b, n_bytes, text_sha256, row_no) for every row; row_no is unique once stored. Without ``digest`` the last but one is null."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    picked = docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("raw_hash"), text.cast("binary").alias("text"))
    is_long = F.octet_length("text") > SLICE
    short = picked.where(~is_long).select("id", "raw_hash", F.lit(0).alias("slice_no"), F.lit(None).cast("int").alias("before"), "text")
    fp = lambda k: (F.shiftleft(F.get("h", F.lit(k)), 31).bitwiseOR(F.get("h", F.lit(k + 1)))).alias(f"fp_{'ab'[k // 2]}")
    done = _hash_rows(short, prime, bases, True).select("id", "raw_hash", fp(0), fp(2), "n_bytes", "text_sha256")
    done = done.withColumn("row_no", F.monotonically_increasing_id())
    held = picked.where(is_long).agg(F.sum(F.octet_length("text").cast("bigint"))).first()[0]
    if not held:
        return done
    tasks = -(-held // PARTITION)
    long = picked.where(is_long)
    # a long text is cut where it is read; its slices go wherever there is room
    def cut(body: Column) -> Column:
        before = lambda i: F.when(i > 0, F.conv(F.hex(F.substring(body, i * SLICE, F.lit(1))), 16, 10).cast("int"))
        starts = F.sequence(F.lit(0), F.floor((F.octet_length(body) - 1) / SLICE).cast("int"))
        return F.transform(starts, lambda i: F.struct(i.alias("slice_no"), before(i).alias("before"), F.substring(body, i * SLICE + 1, F.lit(SLICE)).alias("raw")))

    slices = long.select("id", "raw_hash", F.explode(once(F.col("text"), cut)).alias("s")).select("id", "raw_hash", "s.*").repartition(tasks, "id", "raw_hash", "slice_no")
    parts = _hash_rows(slices, prime, bases, False).groupBy("id", "raw_hash", "slice_no").agg(F.max(F.struct("n_bytes", "h", "shift")).alias("s"))
    whole = parts.groupBy("id", "raw_hash").agg(F.array_sort(F.collect_list(F.struct("slice_no", "s.n_bytes", "s.h", "s.shift"))).alias("all"))
    none = F.array(*[F.lit(0).cast("bigint") for _ in bases])
    compose = lambda a, s: F.zip_with(F.zip_with(a, s["shift"], lambda x, y: x * y), s["h"], lambda x, y: (x + y) % prime)
    whole = whole.select(F.col("id").alias("w_id"), F.col("raw_hash").alias("w_hash"), F.aggregate("all", none, compose).alias("h"), F.aggregate("all", F.lit(0).cast("bigint"), lambda a, s: a + s["n_bytes"]).alias("n_bytes"))
    rows = _digests(long.repartition(tasks, "id", "raw_hash")) if digest else long.select("id", "raw_hash", F.lit(None).cast("string").alias("text_sha256"))
    composed = rows.join(whole, F.col("id").eqNullSafe(F.col("w_id")) & (F.col("raw_hash") == F.col("w_hash"))).select("id", "raw_hash", fp(0), fp(2), "n_bytes", "text_sha256")
    # numbers of both parts stay apart: these go down from -1
    return done.unionByName(composed.withColumn("row_no", -1 - F.monotonically_increasing_id()))


KEY = ["fp_a", "fp_b", "n_bytes", "part"]


def _led(rows: DataFrame) -> DataFrame:
    """``rows`` with their group's size and its first row, by id (nulls last), then raw text hash, then row number."""
    order = F.struct(F.col("id").isNull().alias("no_id"), "id", "raw_hash", "row_no")
    return attach(rows, KEY, {"n": F.count(F.lit(1)), "least": F.min(order)}, {"size": F.sum("n"), "lead": F.min("least")})


def _differing(rows: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, raw_hash) of those rows whose text differs from that of their group's first row."""
    grouped = materialise(_led(rows).where("size > 1 and not (id <=> lead.id and raw_hash = lead.raw_hash)"))
    ask = grouped.select("id", "raw_hash", F.col("lead.id").alias("lead_id"), F.col("lead.raw_hash").alias("lead_hash"), "size").distinct()
    needed = ask.select("id", "raw_hash").union(ask.select("lead_id", "lead_hash")).distinct()
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    bodies = docs.select(F.col(id_col).alias("t_id"), F.xxhash64(text).alias("t_hash"), text.alias("body"))
    # sorted and merged at every size: what is asked for grows with the corpus and is no side to broadcast
    texts = needed.hint("merge").join(bodies, F.col("id").eqNullSafe(F.col("t_id")) & (F.col("raw_hash") == F.col("t_hash"))).select("id", "raw_hash", "body").dropDuplicates(["id", "raw_hash"])
    def chunks(flat: Column) -> Column:
        last = F.greatest(F.floor((F.octet_length(flat) - 1) / COMPARED).cast("int"), F.lit(0))
        return F.transform(F.sequence(F.lit(0), last), lambda i: F.substring(flat, i * COMPARED + 1, F.lit(COMPARED)))

    cut = materialise(texts.select("id", "raw_hash", F.posexplode(once(F.regexp_replace("body", SPACE, " ").cast("binary"), chunks)).alias("chunk_no", "chunk")))
    salts = F.floor((F.col("size") - 1) / TOGETHER).cast("int") + 1
    asked = ask.withColumn("salt", F.pmod(F.xxhash64("id", "raw_hash"), salts))
    led = ask.select("lead_id", "lead_hash", F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt")).distinct()
    led = led.join(cut, F.col("lead_id").eqNullSafe(F.col("id")) & (F.col("lead_hash") == F.col("raw_hash"))).select("lead_id", "lead_hash", "salt", "chunk_no", F.col("chunk").alias("lead_chunk"))
    mine = asked.join(cut.withColumnsRenamed({"id": "c_id", "raw_hash": "c_hash"}), F.col("id").eqNullSafe(F.col("c_id")) & (F.col("raw_hash") == F.col("c_hash"))).drop("c_id", "c_hash")
    same = (mine["lead_hash"] == led["lead_hash"]) & mine["lead_id"].eqNullSafe(led["lead_id"]) & (mine["salt"] == led["salt"]) & (mine["chunk_no"] == led["chunk_no"])
    compared = mine.join(led, same, "left").select(mine["id"], mine["raw_hash"], F.coalesce(F.col("chunk") == F.col("lead_chunk"), F.lit(False)).alias("equal"))
    return compared.where("not equal").select("id", "raw_hash").distinct()


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prime: int = PRIME, bases: tuple[int, ...] = BASES, digest: bool = True) -> DataFrame:
    """(id, raw_hash, keep_id, group_size, kept, text_sha256, row_no) for every row of ``docs``."""
    rows = materialise(fingerprints(docs, id_col, text_col, prime, bases, digest).withColumn("part", F.lit(0)))
    part = 0
    done = None
    pending = rows
    while True:
        apart = materialise(_differing(pending, docs, id_col, text_col))
        if apart.isEmpty():
            settled = pending
        else:
            part += 1
            tag = apart.select(F.col("id").alias("a_id"), F.col("raw_hash").alias("a_hash"), F.lit(True).alias("apart"))
            split = materialise(pending.join(tag, F.col("id").eqNullSafe(F.col("a_id")) & (F.col("raw_hash") == F.col("a_hash")), "left").drop("a_id", "a_hash"))
            settled = split.where("apart is null").drop("apart")
            pending = split.where("apart").drop("apart").withColumn("part", F.lit(part))
        done = settled if done is None else done.unionByName(settled)
        if apart.isEmpty():
            break
    return _led(done).select(
        "id", "raw_hash", F.col("lead.id").alias("keep_id"), F.col("size").alias("group_size"), (F.col("row_no") == F.col("lead.row_no")).alias("kept"), "text_sha256", "row_no"
    )


def verdicts(docs: DataFrame) -> DataFrame:
    """The contract's row per document."""
    return groups(docs).select(F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", "text_sha256")


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    kept = materialise(groups(docs, id_col, text_col, digest=False).where("kept").select("id", "raw_hash"))
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("d_id"), F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("d_hash"))
    out = rows.join(kept, F.col("d_id").eqNullSafe(F.col("id")) & (F.col("d_hash") == F.col("raw_hash")), "left_semi")
    if not rows.groupBy("d_id", "d_hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
        out = out.dropDuplicates(["d_id", "d_hash"])
    return out.select("row.*")


def oracle() -> str:
    """The same verdicts in DuckDB's SQL (ids are unique there)."""
    return r"""
WITH flat AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS body FROM documents)
SELECT doc_id, min(doc_id) OVER (PARTITION BY body) AS keep_id, count(*) OVER (PARTITION BY body) AS group_size,
  doc_id = min(doc_id) OVER (PARTITION BY body) AS kept, sha256(body) AS text_sha256
FROM flat"""
