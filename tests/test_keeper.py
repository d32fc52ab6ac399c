"""The keeper: versions, retries, deletions, updates, streams."""

import pytest
from pyspark.sql import functions as F

from sample_upkeep.api import Every, SampleKeeper, WhenFinal
from sample_upkeep.functions.udx import register
from sample_upkeep.operators import changes, estimate
from sample_upkeep.sources import feeds, store
from sample_upkeep.streaming import online

EVENTS = "/root/testdata/sf0.001/events.parquet"


@pytest.fixture()
def events(spark):
    return spark.read.parquet(EVENTS)


def make(spark, tmp_path, events, **options):
    return SampleKeeper.create(spark, f"file://{tmp_path}/keeper", events.where("event_id < 200"), 50, 7, ["event_id"], "event_id", **options)


def keys(df):
    return sorted(r.event_id for r in df.select("event_id").collect())


def test_batches_refresh_and_retry(spark, tmp_path, events):
    keeper = make(spark, tmp_path, events)
    before = keys(keeper.read())
    keeper.insert(events.where("event_id between 200 and 599"), 1)
    keeper.insert(events.where("event_id between 600 and 999"), 2)
    again = SampleKeeper(spark, f"file://{tmp_path}/keeper")
    again.insert(events.where("event_id between 600 and 999"), 2)  # a retry
    assert again.state["rows_seen"] == 1000
    sample = again.read()
    assert sample.count() == 50 and sample.select("slot").distinct().count() == 50 and len(set(keys(sample))) == 50
    assert keys(again.read(0)) == before and again.state["pending"] == 0
    assert all(r.pos == r.event_id + 1 for r in sample.collect())
    assert again.subsample(10, 3).count() == 10
    with pytest.raises(ValueError):
        again.insert(events.select("event_id", "ts"))
    with pytest.raises(ValueError):
        again.refresh(deletes=events.where("event_id < 3").select("event_id"))
    with pytest.raises(FileExistsError):
        make(spark, tmp_path, events)


@pytest.mark.parametrize("log", ["candidate", "full", "immediate"])
def test_logs_keep_the_size(spark, tmp_path, events, log):
    keeper = make(spark, tmp_path, events, log=log, schedule=Every(400))
    keeper.insert(events.where("event_id between 200 and 699"))
    assert keeper.state["version"] == 1 and keeper.read().count() == 50
    keeper.insert(events.limit(0))
    assert keeper.read().count() == 50


def test_filling(spark, tmp_path, events):
    keeper = SampleKeeper.create(spark, f"file://{tmp_path}/keeper", events.where("event_id < 20"), 50, 7, ["event_id"], "event_id")
    keeper.insert(events.where("event_id between 20 and 39"))
    assert keys(keeper.read()) == list(range(40))
    keeper.insert(events.where("event_id between 40 and 299"))
    assert keeper.read().count() == 50


def test_deletes_and_updates(spark, tmp_path, events):
    keeper = make(spark, tmp_path, events, log="full")
    held = keys(keeper.read())
    keeper.insert(events.where("event_id between 200 and 399"))
    gone = events.where(F.col("event_id").isin(held[:7])).select("event_id")
    late = events.select("event_id", F.lit(1).alias("seq"), F.lit("seen").alias("event_type"))
    keeper.refresh(deletes=gone, updates=late, columns=["event_type"])
    sample = keeper.read()
    assert sample.count() == 43 and not set(keys(sample)) & set(held[:7])
    assert keeper.state["rows_seen"] == 393 and {r.event_type for r in sample.collect()} == {"seen"}
    with pytest.raises(ValueError):
        changes.assert_disjoint(events, events.where("event_id = 5"), "event_id")


def test_logged_changes(spark, tmp_path, events):
    keeper = make(spark, tmp_path, events, log="full")
    held = keys(keeper.read())
    keeper.insert(events.where("event_id between 200 and 399"))
    gone = events.where(F.col("event_id").isin([*held[:7], 250, 251, 9999])).select("event_id")
    keeper.delete(gone.unionByName(gone), 1)  # keys count once
    keeper.delete(gone, 1)  # a retry
    for seq, value in ((2, "late"), (1, "early")):
        keeper.update(events.select("event_id", F.lit(seq).alias("seq"), F.lit(value).alias("event_type")), ["event_type"])
    with pytest.raises(ValueError):
        keeper.refresh()  # 250 and 251 are inserted and deleted in one period
    keeper.refresh(net=True, known=events.where("event_id < 400"))
    sample = keeper.read()
    assert keeper.state["rows_seen"] == 391 and keeper.state["generation"] == 1
    assert sample.count() == 43 and not set(keys(sample)) & {*held[:7], 250, 251}
    # batches apply in the order they were recorded
    assert {r.event_type for r in sample.collect()} == {"early"} and keeper.state["updates"] == []
    keeper.insert(events.where("event_id between 400 and 599"))
    assert keeper.read().count() == 43 and keeper.state["rows_seen"] == 591


def test_batches_without_ids_are_new_ones(spark, tmp_path, events):
    keeper = make(spark, tmp_path, events)
    keeper.insert(events.where("event_id between 200 and 399"), 1)
    keeper.insert(events.where("event_id between 400 and 599"))
    keeper.insert(events.where("event_id between 600 and 699"), 0, origin="other stream")
    assert keeper.state["rows_seen"] == 700


def test_null_and_tied_order_values(spark, tmp_path):
    schema = "event_id long, ts timestamp, v string"
    base = spark.createDataFrame([(i, None, "b") for i in range(60)], schema)
    keeper = SampleKeeper.create(spark, f"file://{tmp_path}/k", base, 40, 7, ["ts"], "event_id", log="full")
    batch = spark.range(100, 300).selectExpr("id AS event_id", "IF(id % 2 = 0, NULL, TIMESTAMP'2024-01-01 00:00:00') AS ts", "'x' AS v")
    keeper.insert(batch.repartition(5))
    log = keeper._log().selectExpr("pos", "row.event_id AS e").orderBy("pos").collect()
    assert [r.pos for r in log] == list(range(61, 261))
    assert [r.e for r in log] == [*range(100, 300, 2), *range(101, 300, 2)]
    assert keeper.read().count() == 40 and keeper.state["rows_seen"] == 260


@pytest.mark.parametrize("log", ["candidate", "full"])
def test_refresh_when_survivors_are_expected(spark, tmp_path, events, log):
    keeper = make(spark, tmp_path, events, log=log, schedule=WhenFinal(30))
    keeper.insert(events.where("event_id between 200 and 219"))
    assert keeper.state["version"] == 0
    keeper.insert(events.where("event_id between 220 and 899"))
    assert keeper.state["version"] == 1
    keeper.state["size"] = 0
    assert not keeper.schedule.due(keeper.state, 0)


def test_everything_deleted(spark, tmp_path, events):
    keeper = make(spark, tmp_path, events, log="full")
    keeper.delete(events.where("event_id < 200").select("event_id"))
    assert keeper.read().count() == 0 and keeper.state["rows_seen"] == 0
    keeper.insert(events.where("event_id between 200 and 299"))
    assert keeper.read().count() == 0  # the sample does not grow back


def test_writes_leave_other_buckets_alone(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(store, "BUCKET_SLOTS", 10)
    feed = spark.range(4000).withColumn("v", F.col("id") * 2)
    keeper = SampleKeeper.create(spark, f"file://{tmp_path}/k", feed.where("id < 2000"), 200, 7, ["id"], "id")
    assert keeper.state["buckets"] == 20
    plain = SampleKeeper.create(spark, f"file://{tmp_path}/p", feed.where("id < 2000"), 200, 7, ["id"], "id")
    monkeypatch.setattr(plain.store, "write_refresh", lambda writes, state, version, n: plain.store.write_whole(store.merged(plain.store.read_sample(state), writes), state, version))
    hows = set()
    for a, b in ((2000, 2050), (2050, 2450), (2450, 2480), (2480, 4000)):
        before = keeper.state["pieces"]
        for k in (keeper, plain):
            k.insert(feed.where(f"id >= {a} AND id < {b}"))
        got, want = (sorted(map(tuple, k.read().collect())) for k in (keeper, plain))
        assert got == want and len(got) == 200
        same = sum(before[x] == v for x, v in keeper.state["pieces"].items())
        hows.add("patch" if same == 20 else "all" if same == 0 else "buckets")
    assert hows == {"patch", "all", "buckets"}
    assert len(keeper.store._numbers()) <= keeper.keep + 1
    with pytest.raises(ValueError):
        keeper.read(0)


def test_export(spark, tmp_path, events):
    rows = events.where("event_id < 20").withColumn("more", F.struct("event_id", "user_id"))
    for kind in ("parquet", "orc", "json", "csv"):
        feeds.export(rows.drop("ts"), f"file://{tmp_path}/{kind}", kind, ["event_type"])
        back = spark.read.format(kind).option("header", True).load(f"file://{tmp_path}/{kind}")
        assert back.count() == 20 and "event_type" in back.columns


def test_strata_are_numbered_on_a_stream(spark, tmp_path, events):
    folder = f"{tmp_path}/files"
    for i in range(2):
        events.where(F.col("event_id").between(100 * i, 100 * i + 99)).coalesce(1).write.mode("append").parquet(folder)
    stream = feeds.open_stream(spark, folder, events.schema).select("event_id", "event_type")
    out = online.strata_counts(stream, "event_type").writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/check")
    out.trigger(availableNow=True).start().awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out").groupBy("event_type").agg(F.count("*"), F.max("stratum_pos"), F.countDistinct("stratum_pos")).collect()
    assert sum(r[1] for r in got) == 200 and all(r[1] == r[2] == r[3] for r in got)


def test_stream_equals_batches(spark, tmp_path, events):
    folder = f"{tmp_path}/files"
    for i in range(3):
        events.where(F.col("event_id").between(200 + 200 * i, 399 + 200 * i)).coalesce(1).write.mode("append").parquet(folder)
    one, two = make(spark, tmp_path / "a", events), make(spark, tmp_path / "b", events)
    stream = feeds.open_stream(spark, folder, events.schema)
    online.attach(one, online.deduplicated(stream, "event_id", "ts", "3650 days"), f"{tmp_path}/check").awaitTermination()
    one.state = one.store.manifest()
    online.attach(one, online.deduplicated(stream, "event_id", "ts", "3650 days"), f"{tmp_path}/check").awaitTermination()  # a restart without news
    two.insert(events.where("event_id between 200 and 799"))
    assert one.store.manifest()["rows_seen"] == 800
    assert keys(SampleKeeper(spark, f"file://{tmp_path}/a/keeper").read()) == keys(two.read())


def test_estimates_cover_the_truth(spark):
    orders = spark.read.parquet("/root/testdata/sf0.01/orders.parquet")
    value = F.col("o_totalprice").cast("decimal(18,2)")
    truth, n = orders.agg(F.sum(value).cast("double"), F.count("*")).first()
    inside = 0
    for seed in range(8):
        sample = orders.where(F.pmod(F.xxhash64(F.lit(seed), "o_orderkey"), F.lit(15)) == 0)
        r = estimate.est_total(sample, value, n).first()
        inside += r.low <= truth <= r.high
    assert inside >= 6
    assert estimate.est_quantile(orders, "o_totalprice", 0.5).first()[0] > 0


def test_sql_surface(spark):
    register(spark)
    got = spark.sql("SELECT rank, idx FROM sample_plan(5, 11, 3) ORDER BY rank").collect()
    assert got[-1].idx == 11 and [r.rank for r in got] == list(range(1, len(got) + 1))
    assert spark.sql("SELECT chi_square(a, b) AS x FROM VALUES (3D, 2D), (1D, 2D) t(a, b)").first().x == pytest.approx(1.0)


def test_feeds(spark):
    lines = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet")
    order = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice"]
    got = feeds.by_order(lines, order, block=100).orderBy("pos").toPandas()
    assert got["pos"].tolist() == list(range(1, len(got) + 1)) and got["l_orderkey"].is_monotonic_increasing
    by_file = feeds.by_file_order(spark, "/root/testdata/sf0.001/lineitem.parquet")
    assert by_file.agg(F.min("pos"), F.max("pos"), F.countDistinct("pos")).first() == (1, len(got), len(got))
