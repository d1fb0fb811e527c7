"""Written stages."""

from pyspark.sql import functions as F

from tempagg.runtime import _CLEANUP, materialize_bucketed


def test_bucketed_rows_join_without_an_exchange_of_their_own(spark):
    rows = spark.range(500).select(F.col("id").alias("k"), F.when(F.col("id") % 7 > 0, F.col("id").cast("string")).alias("v"))
    before = spark.conf.get(_CLEANUP)
    wide = materialize_bucketed(rows, "k", "wide")
    assert spark.conf.get(_CLEANUP) == before
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("wide_")]
    assert sorted(wide.collect(), key=str) == sorted(rows.collect(), key=str)
    few = spark.range(0, 500, 5).select(F.col("id").alias("k"), F.lit(1).alias("one"))
    both = wide.join(few.hint("merge"), "k")
    assert both.count() == 100
    assert both._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1


def test_bucketed_empty_table(spark):
    assert materialize_bucketed(spark.range(0).withColumnRenamed("id", "k"), "k", "none").count() == 0
