"""The data source by itself checks guessed starts: a wrong one gives an error or the full pass, never other rows."""

import json

import pytest
from pyspark.errors import PySparkException

from ptree_spark import api
from ptree_spark.errors import SpeculationError
from ptree_spark.functions.walker import Counters
from ptree_spark.sources.json_source import job_rows, local_job

O = {"rangebytes": "1500", "headbytes": "1000", "samplerecords": "5"}


@pytest.fixture
def shifted(tmp_path):
    """A key that moves to another depth behind the head."""
    head = [{"id": i, "mark": "m" * 20} for i in range(40)]
    tail = [{"id": i, "deep": [{"deeper": {"mark": "m" * 20, "x": [1, 2]}}]} for i in range(200)]
    p = tmp_path / "shift.json"
    p.write_text(json.dumps({"rows": head + tail}))
    return str(p)


def rows(job):
    return [x for r in job.plan for x in job_rows(job, r, Counters())]


def test_wrong_guess_is_an_error_or_a_full_pass(shifted):
    whole = rows(local_job([shifted], "$.rows[*]", O | {"partitioner": "none"}))
    assert len(whole) == 240
    with pytest.raises(SpeculationError):
        rows(local_job([shifted], "$.rows[*]", O))
    for how in ("full", "auto"):
        job = local_job([shifted], "$.rows[*]", O | {"partitioner": how})
        assert len(job.plan) > 5 and rows(job) == whole


def test_verify_false_and_right_guesses(tmp_path, shifted):
    assert all(r.ends is None for r in local_job([shifted], "$.rows[*]", O | {"verify": "false"}).plan)
    p = tmp_path / "even.json"
    p.write_text(json.dumps({"rows": [{"id": i, "mark": "m" * 20} for i in range(300)]}))
    for how in ("speculative", "auto", "full"):
        job = local_job([str(p)], "$.rows[*]", O | {"partitioner": how})
        assert len(job.plan) > 5 and len(rows(job)) == 300


def test_batch_and_stream_fail_loudly(spark, tmp_path, shifted):
    api.install(spark)
    read = spark.read.format("ptree_json").options(queries="$.rows[*]", rangeBytes="1500", headBytes="1000", sampleRecords="5")
    with pytest.raises((PySparkException, SpeculationError), match="guessed"):
        read.load(shifted).count()
    assert read.option("partitioner", "auto").load(shifted).count() == 240
    stream = spark.readStream.format("ptree_json").schema("id long").options(path=shifted, queries="$.rows[*]", rangeBytes="1500", headBytes="1000", sampleRecords="1").load()
    with pytest.raises(PySparkException, match="guessed"):
        stream.writeStream.format("memory").queryName("starts").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "state")).start().awaitTermination()
