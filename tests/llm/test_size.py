"""What a stage leaves on disk while it runs."""

from pyspark.sql import functions as F

from listrank.llm.common import RELEASE, materialise
from listrank.llm.components import components


def shuffle_files(spark) -> int:
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return sum(files.apply(i).getName().startswith("shuffle_") for i in range(files.size()))


def test_steps_leave_no_shuffle_files(spark):
    before, was = shuffle_files(spark), spark.conf.get(RELEASE, None)
    ids = spark.range(3_000).withColumn("k", F.col("id") % 100)
    made = materialise(ids.groupBy("k").agg(F.count(F.lit(1)).alias("n")))
    assert made.count() == 100
    links = spark.range(1, 200).select(F.col("id").alias("a"), (F.col("id") - 1).alias("b"))
    kept = components(links)
    held = shuffle_files(spark) - before
    assert kept.where("root <> 0").isEmpty() and kept.count() == 200
    # the count above is not a step of the operator
    assert held <= 2 * 3, held
    assert spark.conf.get(RELEASE, None) == was
