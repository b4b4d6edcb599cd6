"""Extensions that SQL can't check: hashes by other libraries, shares of a random sample, errors of a table function."""

import zlib

import pytest
import xxhash
from pyspark.errors import PySparkException

from evalpipe.plans.catalogue import QUERIES

SF = "/root/testdata/sf0.001"


def test_hashes_are_those_of_other_libraries(spark, duck):
    texts = dict(duck.sql("SELECT doc_id, text FROM documents").fetchall())
    got = QUERIES["op_fn_hash64"](spark, SF).collect()
    assert len(got) == len(texts)
    for x in got:
        if texts[x["doc_id"]] is not None:
            b = texts[x["doc_id"]].encode()
            assert x["c"] == zlib.crc32(b)
            assert x["x"] % 2**64 == xxhash.xxh64_intdigest(b, 42)


def test_sample_by_takes_about_its_share(spark):
    sf = "/root/testdata/sf0.1"
    n = spark.read.parquet(f"{sf}/documents.parquet").where("lang IS NOT NULL").count()
    got = QUERIES["query_sample_by"](spark, sf)
    assert got.count() == got.distinct().count()
    assert abs(got.count() / n - 0.25) < 5 * (0.25 * 0.75 / n) ** 0.5


def test_batches_refuse_a_size_below_one(spark):
    QUERIES["op_udtf_batches"](spark, SF)  # registers the function
    with pytest.raises(PySparkException, match="at least 1"):
        spark.sql("SELECT * FROM make_batches(TABLE(SELECT 1 AS x) PARTITION BY (x), 0)").collect()


def test_batches_hold_every_request_once(spark, duck):
    got = QUERIES["op_udtf_batches"](spark, SF).toPandas()
    assert got["request_id"].is_unique and len(got) == duck.sql("SELECT count(*) FROM events").fetchall()[0][0]
    assert got.groupby(["requester_id", "batch"]).size().max() <= 8


def test_schedules_are_those_of_the_tables_tasks(spark, duck):
    """A row an attempt of every request of the events, up to the eighth."""
    got = QUERIES["backoff_schedule"](spark, SF)
    assert got.select("request_id").distinct().count() == duck.sql("SELECT count(*) FROM events").fetchall()[0][0]
    assert {r[0]: r[1:] for r in got.select("attempt", "delay_s", "waited_s").distinct().collect()} == {i: (min(30.0 * 2**i, 1800.0), sum(min(30.0 * 2**j, 1800.0) for j in range(i + 1))) for i in range(8)}


def test_chains_hold_every_task_of_the_table(spark, duck):
    got = QUERIES["op_recursive"](spark, SF).toPandas()
    assert (got.groupby("i")["tasks"].sum() == duck.sql("SELECT count(*) FROM lineitem").fetchall()[0][0]).all() and sorted(set(got["i"])) == list(range(10))


def test_the_rate_source_lets_every_request_in(spark, duck):
    got = QUERIES["op_stream_rate"](spark, SF).toPandas()
    assert sorted(got["request_id"]) == [r[0] for r in duck.sql("SELECT event_id FROM events ORDER BY 1").fetchall()]
    assert got["tick"].min() == 0 and got["tick"].max() == 30 * 24 - 1
