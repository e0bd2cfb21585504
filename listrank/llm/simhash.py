"""SimHash near-duplicate classes by multi-index hashing.

A fingerprint has two segments of 32 bits. Two fingerprints that differ in at most three bits differ
in at most one bit in one of them, so each segment is looked up in a table of segments by a ball of
radius one. Of two segments one bit apart exactly one has that bit set: it is enough that each
fingerprint asks for its own segment and for those with one set bit cleared. Every fetched match is
verified by its complete distance.

Families of near copies share segments. A first pass therefore compares each member of a bucket only
with the bucket's least fingerprint and merges what links. Where a bucket still holds several classes,
the other segment is indexed in turn: of its four bytes at least one is equal in a pair that differs
in three bits at most, so members meet within (bucket, byte) cells only, first each with its cell's
least fingerprint, then, in cells that still hold several classes, one with another. No link is lost: a
pair that is not compared is in one class already, or too far apart. No pass puts a bucket or a cell
that holds many rows into one task: facts of a key meet its rows in pieces, and pairs of a large cell
are dealt over as many tasks as it has pieces.

Defined results: null or blank texts have fingerprint zero and link like any other; texts of fewer
than three words are hashed as a whole; repeated rows share class and fingerprint; rows with a null
doc_id take part, and a class of only such rows has a null component_id; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import attach, keep_least, materialise
from .components import components

WORDS, SEED, RADIUS = 3, 42, 3
#: Shingles whose bits are counted at once.
BLOCK = 1 << 16
#: Rows of a cell that one task compares with the whole cell.
TOGETHER = 2_000
#: Fingerprints whose balls one task writes out (some 35 rows each).
IN_TASK = 20_000


def fingerprint(text: bytes, words: int = WORDS, seed: int = SEED) -> int:
    """Signed 64-bit fingerprint of a text in UTF-8."""
    import xxhash

    parts = text.lower().split()
    if not parts:
        return 0
    digest = xxhash.xxh64_intdigest
    whole = b" ".join(parts)
    if len(parts) < words:
        hashes = [digest(whole, seed)]
    else:
        sizes = np.fromiter(map(len, parts), np.int64, len(parts))
        ends = np.cumsum(sizes + 1) - 1
        starts = (ends - sizes).tolist()
        hashes = [digest(whole[a:b], seed) for a, b in zip(starts, ends[words - 1 :].tolist(), strict=False)]
    column = np.array(hashes, "<u8").view(np.uint8).reshape(-1, 8)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(column), BLOCK):
        ones += np.unpackbits(column[at : at + BLOCK], axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, seed: int = SEED) -> DataFrame:
    """(id, fp BIGINT) for every row."""
    picked = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("text"))
    kind = picked.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            marks = [fingerprint(t, words, seed) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(marks, pa.int64())], ["id", "fp"])

    return picked.mapInArrow(run, f"id {kind}, fp bigint").withColumnRenamed("id", id_col)


def _segments():
    """The two segments of ``fp`` as (number, bits)."""
    low = F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF))
    return F.array(
        F.struct(F.lit(0).alias("seg"), low.alias("bits")),
        F.struct(F.lit(1).alias("seg"), F.shiftrightunsigned("fp", 32).alias("bits")),
    )


def near(left: str, right: str, radius: int = RADIUS):
    return F.bit_count(F.col(left).bitwiseXOR(F.col(right))) <= radius


def link_classes(marks: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(fp, root) for the distinct fingerprints of ``marks`` (column fp) that have a link; ``radius`` up to 3."""
    if not 0 <= radius <= 3:
        raise ValueError("balls of radius one in two segments cover distances up to 3")
    fps = materialise(marks.select("fp").distinct())
    own = fps.repartition(1 + fps.count() // IN_TASK, "fp").select("fp", F.explode(_segments()).alias("s")).select("fp", "s.seg", F.col("s.bits").alias("key"))
    bits = F.filter(F.sequence(F.lit(0), F.lit(31)), lambda b: F.getbit("key", b) == 1)
    ball = own.select(
        "fp", "seg", F.explode(F.concat(F.array("key"), F.transform(bits, lambda b: F.col("key") - F.call_function("shiftleft", F.lit(1).cast("bigint"), b)))).alias("ask"), "key"
    ).select("fp", "seg", F.col("ask").alias("key"), (F.col("ask") == F.col("key")).alias("own"))
    hub = F.min(F.when(F.col("own"), F.col("fp")))
    led = attach(materialise(ball), ["seg", "key"], {"least": hub}, {"hub": F.min("least")})
    hits = materialise(led.where("hub is not null and not (own and fp = hub)"))
    first = materialise(components(hits.where(near("fp", "hub", radius)).select(F.col("fp").alias("a"), F.col("hub").alias("b"))))
    # the hub belongs to its bucket as well
    members = hits.select("seg", "key", "fp", "own").union(hits.select("seg", "key", F.col("hub").alias("fp"), F.lit(True)).distinct())
    other = F.when(F.col("seg") == 0, F.shiftrightunsigned("fp", 32)).otherwise(F.col("fp"))
    parts = F.array(*[F.struct(F.lit(n).alias("part"), F.shiftright(other, 8 * n).bitwiseAND(F.lit(255)).cast("int").alias("byte")) for n in range(4)])
    cell = ["seg", "key", "part", "byte"]

    def mixed(rows: DataFrame, key: list[str], known: DataFrame) -> DataFrame:
        """Rows of keys with several classes, with their class and the key's size."""
        placed = rows.join(known.select(F.col("node").alias("fp"), F.col("root").alias("of")), "fp", "left").withColumn("root", F.coalesce("of", "fp")).drop("of")
        facts = attach(materialise(placed), key, {"a": F.min("root"), "b": F.max("root"), "c": F.count(F.lit(1)), "d": hub}, {"lo": F.min("a"), "hi": F.max("b"), "n": F.sum("c"), "hub": F.min("d")})
        return materialise(facts.where("lo <> hi").drop("lo", "hi"))

    def merged(known: DataFrame, links: DataFrame) -> DataFrame:
        return materialise(components(known.select(F.col("node").alias("a"), F.col("root").alias("b")).union(links)))

    open_ = mixed(members, ["seg", "key"], first).select("seg", "key", "fp", "own", F.explode(parts).alias("p")).select("seg", "key", "p.part", "p.byte", "fp", "own")
    cells = mixed(open_, cell, first)
    second = merged(first, cells.where("hub is not null").where(near("fp", "hub", radius)).select(F.col("fp").alias("a"), F.col("hub").alias("b")))
    left = mixed(cells.select(*cell, "fp", "own"), cell, second).withColumn("pieces", F.floor((F.col("n") - 1) / TOGETHER).cast("int") + 1)
    x = left.where("own").select(*cell, F.col("fp").alias("x"), F.col("root").alias("x_root"), F.pmod(F.xxhash64("fp"), F.col("pieces")).cast("int").alias("piece"))
    y = left.select(*cell, F.col("fp").alias("y"), F.col("root").alias("y_root"), F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)).alias("piece"))
    pairs = x.join(y, [*cell, "piece"]).where((F.col("x_root") != F.col("y_root")) & near("x", "y", radius)).select(F.col("x_root").alias("a"), F.col("y_root").alias("b"))
    return merged(second, pairs.distinct()).select(F.col("node").alias("fp"), "root")


def _classes(docs: DataFrame, id_col: str, text_col: str, radius: int) -> DataFrame:
    """(id, fp, root, component_id) for every row of ``docs``."""
    marks = materialise(fingerprints(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "id", "text"))
    by_mark = marks.groupBy("fp").agg(F.min("id").alias("least"))
    placed = by_mark.join(link_classes(marks, radius), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    return marks.join(placed.join(least, "root").select("fp", "root", "component_id"), "fp")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """(id, fingerprint, component_id) for every row of ``docs``."""
    return _classes(docs, id_col, text_col, radius).select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """The rows of ``docs`` without near copies: of each class one row of least id stays, of a class without any id one row.

    Rows are known by id and text, as an id may come with texts of several classes.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.struct(F.col(id_col).alias("id"), F.xxhash64(text).alias("h")).alias("key"), text.alias("text"))
    return keep_least(docs, _classes(rows, "key", "text", radius).select("id.id", "id.h", "root"), id_col, text_col)
