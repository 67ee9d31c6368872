from pyspark.sql import functions as F

from topojoin.operators import exchange, reduce
from topojoin.plans import metrics
from topojoin.streaming import enrich


def test_stream_enrichment(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet").withColumn("user_key", F.expr("CASE WHEN event_id%10<6 THEN 7 ELSE user_id END"))
    src = str(tmp_path / "in")
    events.select("event_id", "user_key", "ts").repartition(3).write.parquet(src)
    people = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_name")
    hot = spark.createDataFrame([(7,)], "user_key bigint")
    stream = spark.readStream.schema("event_id bigint, user_key bigint, ts timestamp").parquet(src)
    out = enrich.enrich(stream, people, [("user_key", "c_custkey")], hot, "left", 4)
    q = out.writeStream.format("memory").queryName("enriched").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    q.awaitTermination(120)
    got = spark.table("enriched")
    want = events.join(people, events.user_key == people.c_custkey, "left")
    assert got.count() == want.count()
    assert got.where("c_name IS NOT NULL").count() == want.where("c_name IS NOT NULL").count()


def test_refresh_by_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", F.lit(7).cast("bigint").alias("c_custkey"), "ts")
    events.write.parquet(str(tmp_path / "in"))
    people = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_name")
    seen = []
    stream = spark.readStream.schema("event_id bigint, c_custkey bigint, ts timestamp").parquet(str(tmp_path / "in"))
    find = lambda b: b.groupBy("c_custkey").count().where("count > 100").select("c_custkey")
    q = enrich.refreshed(stream, people, "c_custkey", find, lambda df, i: seen.append(df.count())).option("checkpointLocation", str(tmp_path / "c"))
    q.trigger(availableNow=True).start().awaitTermination(120)
    assert sum(seen) == events.count()


def test_windows(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    assert enrich.hot_keys(events, ["user_id"], window="1 day", threshold=0).agg(F.sum("m")).first()[0] == events.count()
    assert enrich.hot_keys(events, ["user_id"], window="1 day", slide="12 hours", threshold=0).agg(F.sum("m")).first()[0] == 2 * events.count()
    assert enrich.sessions(events, ["user_id"]).agg(F.sum("m")).first()[0] == events.count()


def test_reducers_keep_every_partner(spark, sf):
    a = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_quantity")
    b = spark.read.parquet(f"{sf}/orders.parquet").where("o_orderkey % 10 = 0").select("o_orderkey")
    on = [("l_orderkey", "o_orderkey")]
    exact, rough = reduce.semi_join(a, b, on).count(), reduce.bloom(a, b, on, bits=1 << 14).count()
    assert exact <= rough < a.count() / 2
    assert abs(metrics.selectivity(a, b, on) - exact / a.count()) < 1e-9


def test_exchanges(spark):
    df = spark.range(1000).select((F.col("id") % 10).alias("k"), "id")
    parts = lambda d: d.select(F.spark_partition_id()).distinct().count()
    assert parts(exchange.partition(df, "random", n=5)) == 5 and parts(exchange.initial(df, 3)) == 3
    assert parts(exchange.full_merge(df)) == 1 and parts(exchange.partial_merge(exchange.initial(df, 8), 2)) == 2
    assert exchange.replicate(df, 3).count() == 3000 and exchange.distribute(df, 4).select("_shard").distinct().count() == 4
    assert parts(exchange.partition(df, "custom", n=4, custom=F.col("k"))) == 4
    ordered = exchange.merge(df, "sort_merge", ["id"], 3).select(F.spark_partition_id().alias("p"), "id").collect()
    assert all(a.id < b.id for a, b in zip(ordered, ordered[1:]) if a.p == b.p)


def test_run_metrics(spark, sf):
    a = spark.read.parquet(f"{sf}/lineitem.parquet")
    r = metrics.run(a.groupBy("l_partkey").count())
    assert r.completed and r.latency_s > 0 and r.shuffle_bytes > 0 and r.stages >= 2
    assert r.speedup(r) == 1 and r.overhead(r) == 0
