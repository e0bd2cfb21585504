"""What the training-data operators share: reading, materialising and small helpers."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as the contracts name it.
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given Parquet table of a scale folder (any path that Spark can open)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The shared checkpoint folder of the session; one of our own only where none is set and every task runs on this machine."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    jvm_dir = spark.sparkContext._jsc.sc().getCheckpointDir()
    if jvm_dir.isDefined():
        return jvm_dir.get()
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    made = "file://" + tempfile.mkdtemp(prefix="listrank-")
    spark.sparkContext.setCheckpointDir(made)
    return made


#: With this a query's shuffle files go when it ends, and not when the driver next happens to collect its garbage.
RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def released(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the queries that run inside do not outlive them: a stage of many short steps holds one step's at a time."""
    before = spark.conf.get(RELEASE, None)
    spark.conf.set(RELEASE, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(RELEASE)
        else:
            spark.conf.set(RELEASE, before)


def materialise(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it back.

    This cuts the lineage with a replicated copy: a lost executor costs a re-read
    and never a re-run of the Python stages before it. Void columns are not written.
    """
    path = f"{shared_dir(df.sparkSession)}/listrank/{uuid.uuid4().hex}"
    with released(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._listrank_path = path
    return out


def forget(df: DataFrame) -> None:
    """Delete a table made by ``materialise`` that no later plan reads."""
    path = getattr(df, "_listrank_path", None)
    if path:
        spark = df.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def keep_least(docs: DataFrame, classes: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of ``docs`` for each root of ``classes`` (id, h, root): the least id that is not null, then the least text hash h.

    Rows are known by id and text hash together, as an id may come with several texts; of equal rows one stays.
    """
    classes = materialise(classes)
    least = classes.groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "h")).alias("least"))
    kept = materialise(least.select("least.id", "least.h"))
    match = lambda a, b: (a["h"] == b["h"]) & a["id"].eqNullSafe(b["id"])
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("id"), F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("h"))
    out = rows.join(kept, match(rows, kept), "left_semi")
    held = classes.join(kept, match(classes, kept), "left_semi")
    with released(docs.sparkSession):
        repeated = not held.groupBy("id", "h").count().where("count > 1").isEmpty()
    if repeated:
        out = out.dropDuplicates(["id", "h"])
    return out.select("row.*")


def crc_mod(column: str, mod: int):
    """crc32 of the id as text, modulo ``mod``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % mod


#: Pieces that the rows of one key are dealt over.
SALTS = 1_024


def attach(rows: DataFrame, key: list[str], first: dict[str, Column], then: dict[str, Column], salts: int = SALTS) -> DataFrame:
    """``rows`` with aggregates over their key (columns that are never null), without a task that holds all rows of a key.

    ``first`` aggregates the rows of a piece of a key, ``then`` these aggregates. A key has at most ``salts``
    pieces, so its facts meet its pieces, and each piece's rows meet the piece's facts. ``rows`` should be stored.
    """
    dealt = rows.withColumn("_salt", F.pmod(F.xxhash64(*rows.columns), F.lit(salts)))
    pieces = dealt.groupBy(*key, "_salt").agg(*[c.alias(n) for n, c in first.items()])
    facts = pieces.groupBy(*key).agg(*[c.alias(n) for n, c in then.items()])
    return dealt.join(pieces.select(*key, "_salt").join(facts, key), [*key, "_salt"]).drop("_salt")
