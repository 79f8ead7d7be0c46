import pytest
from pyspark.sql import functions as F

from tuplesieve.operators import bloom
from tuplesieve.operators.bloom import BloomPlan
from tuplesieve.sources.pages import IndexedPages, write_pages
from tuplesieve.streaming import filters


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("stream") / "rows")
    df = spark.range(3000).select(F.col("id"), (F.col("id") % 700).cast("string").alias("key"), F.timestamp_seconds(F.lit(1_700_000_000) + F.col("id") * 60).alias("ts"))
    for k in range(3):
        df.filter(F.col("id") % 3 == k).coalesce(1).write.mode("append").parquet(path)
    return path, df


def _stream(spark, path, df):
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def test_inserts_equal_the_batch(spark, folder, tmp_path):
    path, df = folder
    plan = BloomPlan.of(700, 0.01)
    for _ in range(2):  # the second run replays nothing
        filters.insert(_stream(spark, path, df), "key", plan, str(tmp_path / "v"), str(tmp_path / "c")).awaitTermination()
    got = {r["bucket"]: bytes(r["bits"]) for r in filters.latest(spark, str(tmp_path / "v"), plan).segments.collect()}
    assert got == {r["bucket"]: bytes(r["bits"]) for r in bloom.build(df, "key", plan).segments.collect()}


def test_windows_of_streams(spark, folder, tmp_path):
    path, df = folder
    made = filters.windowed_filters(_stream(spark, path, df), "ts", "key", "6 hours", watermark="1 day")
    q = made.writeStream.format("memory").queryName("windows").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    batch = filters.windowed_filters(df, "ts", "key", "6 hours")
    rows = lambda t: {(r["start"], bytes(r["bits"])) for r in t.collect()}
    assert rows(spark.table("windows")) == rows(batch)
    assert filters.windowed_filters(df, "ts", "key", "6 hours", slide="3 hours").count() > batch.count()


def test_probing_a_stream(spark, folder):
    path, df = folder
    table = bloom.build(df.filter("key < '3'"), "key", BloomPlan.of(300, 0.01))
    q = filters.probe(_stream(spark, path, df), "key", table).filter("maybe").writeStream.format("memory").queryName("probed").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("probed").count() == bloom.probe(df, "key", table).filter("maybe").count()


def test_late_rows_go_aside(spark, folder, tmp_path):
    path, df = folder
    seen = {"on": 0, "late": 0}
    q = filters.split_late(_stream(spark, path, df), "ts", 600, lambda b, n: seen.update(on=seen["on"] + b.count()), lambda b, n: seen.update(late=seen["late"] + b.count()), str(tmp_path / "c"))
    q.awaitTermination()
    assert seen["on"] + seen["late"] == 3000 and seen["late"] > 1000
    # The edge is beside the checkpoint, so a restart knows it: rows from before it are late from the first batch on.
    before = dict(seen)
    df.filter("id < 50").coalesce(1).write.mode("append").parquet(path)
    filters.split_late(_stream(spark, path, df), "ts", 600, lambda b, n: seen.update(on=seen["on"] + b.count()), lambda b, n: seen.update(late=seen["late"] + b.count()), str(tmp_path / "c")).awaitTermination()
    assert seen["on"] == before["on"] and seen["late"] == before["late"] + 50


def test_refresh(spark):
    plan = BloomPlan.of(50, 0.01, "flat")
    few = bloom.build(spark.range(50).select(F.col("id").cast("string").alias("k")), "k", plan)
    many = bloom.build(spark.range(500).select(F.col("id").cast("string").alias("k")), "k", plan)
    assert not filters.refresh_due(few, 3) and filters.refresh_due(many, 3)


def test_pages_are_skipped(spark, tmp_path):
    path = str(tmp_path / "pages")
    write_pages(path, {f"p{k}": [{"value": f"v{k}_{i}", "n": i} for i in range(20)] for k in range(8)}, "value")
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(IndexedPages)
    df = spark.read.format("tuple_pages").schema("value string, n int").option("path", path).option("column", "value").option("schema", "value string, n int").load()
    assert df.count() == 160
    one = df.filter("value = 'v3_7'")
    assert [r["n"] for r in one.collect()] == [7]
    assert one.rdd.getNumPartitions() < 4


def test_approximate_deduplication(spark, folder):
    path, df = folder
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    q = filters.approx_dedupe(_stream(spark, path, df), "key", shards=4).writeStream.format("memory").queryName("fresh").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    fresh = [r["key"] for r in spark.table("fresh").collect()]
    assert len(fresh) == len(set(fresh)) and 680 <= len(fresh) <= 700


def test_pages_for_a_range_and_versions(spark):
    from tuplesieve.operators import pruning

    pages = spark.createDataFrame([(0, 1, 5), (1, 6, 9), (2, 8, 20)], "page int, lo int, hi int")
    assert {r["page"] for r in pruning.pages_for_range(pages, 9, 10).collect()} == {1, 2}
