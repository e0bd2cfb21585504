"""Near copies: texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Candidates come from min-hash signatures of ``BANDS`` bands of ``ROWS`` values: texts of similarity s
share a band with probability 1 - (1 - s ** ROWS) ** BANDS, which is 0.9999 at 0.8 and more above it;
classes that another method finds (``also``: the pipeline gives those of SimHash) are buckets beside the bands.
Every candidate pair is verified by the similarity of its complete shingle sets, so no text goes that
is less similar than the bound to all others of its class.

Members of a bucket are first compared with the bucket's leader alone, in the first turn the member
that shares most buckets (the one with the fewest words of its own), then one drawn for the bucket, and
what links is merged. Members of buckets that still hold several classes are open, and their pairs are found by an
exact index instead of bucket by bucket: texts of similarity t share one of the rarest (1 - t) of their
shingles, far enough up in both orders to leave room for the overlap. Texts with many words of their own
share none, so they meet nobody, however many there are in a bucket. A pair that is not compared is in one
class already, or too far apart.

Defined results: words are split at ASCII white space and lowered as in ``simhash``; texts of fewer words than a
shingle have one shingle, null or blank texts the empty one, so they are copies of each other.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import attach, forget, keep_least, materialise
from .components import components

WORDS, SIMILARITY, SEED = 5, 0.8, 42
BANDS, ROWS = 30, 6
#: Turns of leaders before the exact index; shingles that are permuted at once; rows of a shingle that one task compares with all of them.
LEADERS, BLOCK, TOGETHER = 2, 2048, 2_000

_rng = np.random.default_rng(SEED)
_TIMES, _PLUS = (_rng.integers(0, 2**63, (BANDS * ROWS, 1), dtype=np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2))
_FOLD = _rng.integers(0, 2**63, (BANDS, ROWS), dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingles(text: bytes, words: int = WORDS, seed: int = SEED) -> np.ndarray:
    """Hashes of the different shingles of a text in UTF-8, ascending."""
    import xxhash

    parts = text.lower().split()
    whole = b" ".join(parts)
    if len(parts) < words:
        hashes = [xxhash.xxh64_intdigest(whole, seed)]
    else:
        sizes = np.fromiter(map(len, parts), np.int64, len(parts))
        ends = np.cumsum(sizes + 1) - 1
        starts = (ends - sizes).tolist()
        hashes = [xxhash.xxh64_intdigest(whole[a:b], seed) for a, b in zip(starts, ends[words - 1 :].tolist(), strict=False)]
    return np.unique(np.array(hashes, np.uint64))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band of the signature."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), BLOCK):
        np.minimum(least, (hashes[at : at + BLOCK] * _TIMES + _PLUS).min(1), out=least)
    least ^= least >> np.uint64(29)
    return ((least.reshape(BANDS, ROWS) * _FOLD).sum(1, dtype=np.uint64) ^ np.arange(BANDS, dtype=np.uint64)).view(np.int64)


def marked(rows: DataFrame, words: int) -> DataFrame:
    """(id, h, mark, size, keys) of (id, h, text); equal sets of shingles have equal marks."""
    kind = rows.schema["id"].dataType.simpleString()
    picked = rows.select("id", "h", F.col("text").cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in batches:
            marks, sizes, keys = [], [], []
            for raw in batch.column(2).to_pylist():
                own = shingles(raw, words)
                marks.append(xxhash.xxh64_intdigest(own.tobytes(), SEED))
                sizes.append(len(own))
                keys.append(band_keys(own))
            flat = pa.array(np.concatenate(keys)) if keys else pa.array([], pa.int64())
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * BANDS), flat)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.array(marks, np.uint64).view(np.int64)), pa.array(sizes, pa.int64()), lists], ["id", "h", "mark", "size", "keys"])

    return picked.mapInArrow(run, f"id {kind}, h bigint, mark bigint, size bigint, keys array<bigint>")


def sets_of(rows: DataFrame, nodes: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """(mark, held) with the shingles of every mark of ``wanted``."""
    texts = rows.select("h", "text").join(nodes.join(wanted, "mark", "left_semi").select("mark", "h"), "h").groupBy("mark").agg(F.max("text").cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = [shingles(raw, words).view(np.int64) for raw in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(held, pa.list_(pa.int64()))], ["mark", "held"])

    return texts.select("mark", "text").mapInArrow(run, "mark bigint, held array<bigint>")


def verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Of ``pairs`` (x, y) those whose ``sets`` are similar enough."""
    of = lambda name: sets.select(F.col("mark").alias(name), F.col("held").alias(f"{name}_held"))
    common = F.size(F.array_intersect("x_held", "y_held"))
    return pairs.join(of("x"), "x").join(of("y"), "y").where(common >= similarity * (F.size("x_held") + F.size("y_held") - common)).select("x", "y")


def index_pairs(sets: DataFrame, placed: DataFrame, similarity: float) -> DataFrame:
    """Pairs (x, y) of marks in different classes of ``placed`` (mark, root) that can be similar enough; none that is gets lost.

    All orders of shingles are the same, by how many sets hold them, so two sets that share ``need`` shingles
    meet at one from which on both still have that many.
    """
    tokens = materialise(sets.select("mark", F.explode("held").alias("s")))
    counted = attach(tokens, ["s"], {"c": F.count(F.lit(1))}, {"n": F.sum("c")})
    ordered = counted.groupBy("mark").agg(F.sort_array(F.collect_list(F.struct("n", "s"))).alias("held")).withColumn("size", F.size("held"))
    reach = (F.col("size") - F.ceil(similarity * F.col("size") - 1e-6)).cast("int") + 1
    rare = ordered.select("mark", "size", F.posexplode(F.slice("held", 1, reach)).alias("pos", "e")).where("e.n > 1").select("mark", "size", "pos", F.col("e.s").alias("s"))
    # of the classes that meet at a shingle the commonest is not paired with itself; any choice gives the same pairs
    facts = {"c": F.count(F.lit(1)), "a": F.min("root"), "b": F.max("root"), "m": F.mode("root")}
    met = attach(materialise(rare.join(placed, "mark")), ["s"], facts, {"n": F.sum("c"), "lo": F.min("a"), "hi": F.max("b"), "main": F.mode("m")})
    met = materialise(met.where("lo <> hi").withColumn("pieces", F.floor((F.col("n") - 1) / TOGETHER).cast("int") + 1))
    side = lambda n: [F.col(c).alias(f"{n}_{c}") for c in ("size", "pos", "root")]
    x = met.where("root <> main").select("s", F.col("mark").alias("x"), *side("x"), F.pmod(F.xxhash64("mark"), F.col("pieces")).cast("int").alias("piece"))
    y = met.select("s", F.col("mark").alias("y"), *side("y"), "main", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)).alias("piece"))
    need = F.ceil(similarity / (1 + similarity) * (F.col("x_size") + F.col("y_size")) - 1e-6)
    left = F.least(F.col("x_size") - F.col("x_pos"), F.col("y_size") - F.col("y_pos"))
    once = (F.col("y_root") == F.col("main")) | (F.col("x") < F.col("y"))
    return x.join(y, ["s", "piece"]).where((F.col("x_root") != F.col("y_root")) & once & (left >= need)).select("x", "y").distinct()


def link_classes(marks: DataFrame, rows: DataFrame, words: int = WORDS, similarity: float = SIMILARITY, more: DataFrame | None = None) -> DataFrame:
    """(mark, root) of every mark that has a link; ``more`` (mark, size, key) are buckets besides those of the bands."""
    nodes = materialise(marks.groupBy("mark").agg(F.min("h").alias("h"), F.first("size").alias("size"), F.first("keys").alias("keys")))
    members = nodes.select("mark", "size", F.explode("keys").alias("key"))
    members = members if more is None else materialise(members.union(more))
    full = members.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    members = materialise(members.join(full, "key"))
    # sets of very different sizes cannot be similar
    fits = lambda a, b: F.least(a, b) >= similarity * F.greatest(a, b)
    roots = materialise(members.select(F.col("mark").alias("node"), F.col("mark").alias("root")).limit(0))

    def placed() -> DataFrame:
        return members.join(roots.withColumnRenamed("node", "mark"), "mark", "left").withColumn("root", F.coalesce("root", "mark"))

    def mixed(now: DataFrame) -> DataFrame:
        return now.join(now.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("key"), "key")

    def merge(found: DataFrame) -> DataFrame:
        return materialise(components(found.select(F.col("x").alias("a"), F.col("y").alias("b")).union(roots.select(F.col("node").alias("a"), F.col("root").alias("b")))))

    for turn in range(LEADERS):
        now = materialise(mixed(placed()))
        if turn:
            led = now.groupBy("key").agg(F.min_by(F.struct("mark", "size", "root"), F.xxhash64(F.lit(turn), "mark", "key")).alias("leader"))
        else:
            shared = now.groupBy("mark").agg(F.sum("n").alias("shared"))
            led = now.join(shared, "mark").groupBy("key").agg(F.max_by(F.struct("mark", "size", "root"), F.struct("shared", "mark")).alias("leader"))
        pairs = materialise(now.join(led, "key").where((F.col("root") != F.col("leader.root")) & fits(F.col("size"), F.col("leader.size"))).select(F.col("mark").alias("x"), F.col("leader.mark").alias("y")).distinct())
        wanted = pairs.select(F.col("x").alias("mark")).union(pairs.select("y")).distinct()
        sets = materialise(sets_of(rows, nodes, wanted, words))
        linked = merge(verified(pairs, sets, similarity))
        for done in (now, pairs, sets, roots):
            forget(done)
        roots = linked
    open_ = materialise(mixed(placed()).select("mark", "root").distinct())
    sets = materialise(sets_of(rows, nodes, open_, words))
    return merge(verified(materialise(index_pairs(sets, open_, similarity)), sets, similarity)).select(F.col("node").alias("mark"), "root")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, similarity: float = SIMILARITY, also: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """The rows of ``docs`` without near copies: of each class one row of least id stays.

    ``also`` takes (h, text) and gives (h, of): texts that another method puts into one class. Such a
    class is one more bucket, whose pairs are verified like those of the bands.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("h"), text.alias("text"))
    marks = materialise(marked(rows, words))
    more = None
    if also is not None:
        more = marks.select("h", "mark", "size").join(also(rows.select("h", "text")), "h").select("mark", "size", F.xxhash64("of").alias("key")).distinct()
    classes = marks.select("id", "h", "mark").join(link_classes(marks, rows, words, similarity, more), "mark", "left").select("id", "h", F.coalesce("root", "mark").alias("root"))
    return keep_least(docs, classes, id_col, text_col)
