"""What streams give is stored by the executors; the driver keeps no rows."""

import pytest
from pyspark.sql import functions as F

from ptree_spark.streaming import queries as streams


@pytest.mark.parametrize("mode", ["complete", "update"])
def test_results_of_streams_stay_off_the_driver(spark, sf, mode):
    s = streams.event_stream(spark, sf).groupBy("user_id").agg(F.count("*").alias("n"))
    d = streams.finished(s, mode)
    assert "MemoryPlan" not in d._jdf.queryExecution().optimizedPlan().toString() and d.inputFiles()
    want = spark.read.parquet(f"{sf}/events.parquet").groupBy("user_id").count()
    assert sorted(d.groupBy("user_id").agg(F.max("n")).collect()) == sorted(want.collect())
