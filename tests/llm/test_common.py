from pyspark.sql import functions as F

from plantrace.llm.common import bounded_sample


def test_bounded_sample(spark):
    df = spark.range(20_000).withColumn("k", F.col("id") % 7_000)
    got = bounded_sample(df, F.col("id"), 1_000)
    assert 800 <= got.count() <= 1_000 and sorted(got.collect()) == sorted(bounded_sample(df, F.col("id"), 1_000).collect())
    assert bounded_sample(df, F.col("id"), 50_000).count() == 20_000
    assert bounded_sample(df, F.lit(1), 100).count() == 0  # one key has more rows than allowed
