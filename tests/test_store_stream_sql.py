import pytest
from pyspark.sql import functions as F

from twin import SF
from joinsize.functions.hashing import PolyHash, choose_hash, draw_hash
from joinsize.operators import correlated, exact, heavy, sketch
from joinsize.plans import advice, sqlsurface
from joinsize.plans.graph import GraphError, GraphMismatch, JoinGraph, UnsupportedByMethod, plan_probabilities
from joinsize.plans.q_sampling import CHAIN, STAR, TWO, samples, tables
from joinsize.operators.threshold import ftc_sample
from joinsize.sources.store import SynopsisSchemaError, SynopsisStore, read_table
from joinsize.streaming import streams


def test_store(spark, tmp_path):
    store = SynopsisStore(spark, str(tmp_path / "synopses"))
    t = tables(spark, SF, TWO)
    assert store.list() == []
    e = store.build("orders", t["orders"], TWO, 0.3, 5, ("o_totalprice",))
    store.build("customer", t["customer"], TWO, 0.3, 5, ("c_nationkey",))
    assert e.rows_in == t["orders"].count() and 0 < e.rows_kept < e.rows_in and e.passes == 1
    got = store.estimate(TWO, {"customer": "c_nationkey < 13"}).collect()[0]
    h = {"k0": choose_hash("bigint", 5, "k0")}
    direct = {n: correlated.correlated_sample(df, TWO, n, 0.3, h) for n, df in t.items()}
    assert got["estimate"] == correlated.estimate_correlated(TWO, direct, {"orders": 0.3, "customer": 0.3}, {"customer": "c_nationkey < 13"}).collect()[0]["estimate"]
    assert store.estimate(TWO, with_interval=True).collect()[0]["hi"] > 0
    with pytest.raises(GraphMismatch):
        store.lookup(JoinGraph.of("orders.o_orderkey = customer.c_custkey"))
    store.drop(e.spec_id)
    with pytest.raises(GraphMismatch):
        store.lookup(TWO)
    with pytest.raises(SynopsisSchemaError):
        store.build("orders", t["orders"].drop("o_custkey"), TWO, 0.3)
    store.build("orders", t["orders"], TWO, 0.5, method="bern", rid="o_orderkey")
    store.build("customer", t["customer"], TWO, 0.5, method="bern", rid="c_custkey")
    assert store.estimate(TWO, method="bern").collect()[0]["estimate"] > 0


def test_sources(spark, tmp_path):
    df = spark.read.parquet(f"{SF}/nation.parquet")
    for kind in ("csv", "json", "orc", "parquet"):
        df.write.format(kind).option("header", "true").save(str(tmp_path / f"n.{kind}"))
        assert read_table(spark, str(tmp_path / f"n.{kind}")).count() == df.count()
    df.createOrReplaceTempView("nations")
    assert read_table(spark, "nations").count() == read_table(spark, "select * from nations").count() == df.count()


def test_sql_functions(spark):
    sqlsurface.register_functions(spark)
    h = PolyHash(1111111111, 2222222, 333333333, 444444444)
    orders = spark.read.parquet("/root/testdata/sf0.01/orders.parquet")
    orders.createOrReplaceTempView("o")
    got = spark.sql("select sum(js_bucket(o_custkey, 1111111111, 2222222, 333333333, 444444444)) b, min(js_sign(o_custkey, 1, 2, 3, 4)) s from o").collect()[0]
    assert got["b"] == 16221821489011 == orders.agg(F.sum(h.bucket(F.col("o_custkey")))).collect()[0][0] and got["s"] == -1


def test_estimates_for_sql(spark):
    p = {"orders": 0.5, "customer": 0.5}
    s = samples(spark, SF, TWO, p)
    sql = "SELECT count(*) FROM orders JOIN customer ON orders.o_custkey = customer.c_custkey WHERE customer.c_nationkey BETWEEN 1 AND 12 AND orders.o_orderpriority LIKE '%and%' OR_"
    with pytest.raises(GraphError):
        sqlsurface.estimate_sql(spark, "select 1", s, p)
    sql = "select count(*) from orders join customer on orders.o_custkey = customer.c_custkey where customer.c_nationkey between 1 and 12 and orders.o_totalprice > 100"
    got = sqlsurface.estimate_sql(spark, sql, s, p).collect()[0]["estimate"]
    assert got == correlated.estimate_correlated(TWO, s, p, {"customer": "c_nationkey between 1 and 12", "orders": "o_totalprice > 100"}).collect()[0]["estimate"]
    residual = sqlsurface.estimate_sql(spark, "select count(*) from orders, customer where orders.o_custkey = customer.c_custkey and orders.o_totalprice < customer.c_acctbal * 20", s, p)
    assert residual.collect()[0]["estimate"] == correlated.estimate_residual(TWO, s, p, F.expr("o_totalprice < c_acctbal * 20")).collect()[0]["estimate"]


def test_advice(spark):
    p = plan_probabilities(STAR, "lineitem", 1.0)
    t = tables(spark, SF, STAR)
    steps = advice.advise(STAR, t, p, {"supplier": "s_suppkey = 1"})
    assert steps[0].tables == ("lineitem", "supplier")
    assert advice.join_as_advised(STAR, t, steps).count() == exact.exact_join_size(STAR, t).collect()[0][0]


def test_streamed_sample_is_the_batch_sample(spark, tmp_path):
    g = JoinGraph.of("events.user_id = customer.c_custkey")
    h = {"k0": draw_hash(3, "k0")}
    stream = streams.file_stream(spark, f"{SF}/events.parquet")
    seen = []
    streams.write_sample(streams.sampled(stream, g, "events", 0.4, h), str(tmp_path / "s"), str(tmp_path / "c"), lambda _, n: seen.append(n)).awaitTermination()
    batch = correlated.correlated_sample(spark.read.parquet(f"{SF}/events.parquet"), g, "events", 0.4, h)
    assert seen and sorted(r["event_id"] for r in spark.read.parquet(str(tmp_path / "s")).collect()) == sorted(r["event_id"] for r in batch.collect())
    with pytest.raises(UnsupportedByMethod):
        ftc_sample(stream, "user_id", 3, h["k0"])


def test_streamed_sketch_and_windows(spark, tmp_path):
    a = sketch.atoms(spark, 8, 2, ["k0"])
    stream = streams.file_stream(spark, f"{SF}/events.parquet")
    q = streams.stream_sketch(stream, {"k0": F.col("user_id")}, a).writeStream.outputMode("complete").format("memory").queryName("sk").trigger(availableNow=True).start()
    q.awaitTermination()
    batch = sketch.sign_sketch(spark.read.parquet(f"{SF}/events.parquet"), {"k0": F.col("user_id")}, a)
    assert sorted(map(tuple, spark.table("sk").collect())) == sorted(map(tuple, batch.collect()))
    timed = streams.event_time(streams.file_stream(spark, f"{SF}/events.parquet"))
    q = streams.windowed_counts(timed, "user_id").writeStream.outputMode("complete").format("memory").queryName("win").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("win").agg(F.sum("n")).collect()[0][0] == 1000


def test_streamed_frequent_values(spark, tmp_path):
    stream = streams.file_stream(spark, f"{SF}/events.parquet")
    streams.frequent_values_of_batches(stream, "user_id", str(tmp_path / "f"), str(tmp_path / "fc"), 50, 64).awaitTermination()
    true = {r["user_id"]: r["count"] for r in spark.read.parquet(f"{SF}/events.parquet").groupBy("user_id").count().collect()}
    rows = streams.read_frequent(spark, str(tmp_path / "f"), 50).collect()
    assert rows and all(r["est"] - r["err"] <= true[r["v"]] <= r["est"] for r in rows)
    q = streams.frequent_values_by_shard(streams.file_stream(spark, f"{SF}/events.parquet"), "user_id", 2, 30, 64).writeStream.outputMode("update").format("memory").queryName("shards").option("checkpointLocation", str(tmp_path / "sc")).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.table("shards").collect()
    assert rows and all(r["est"] - r["err"] <= true[r["v"]] <= r["est"] for r in rows)


def test_sketches_add_up(spark):
    a = sketch.atoms(spark, 6, 2, ["k0"])
    orders = spark.read.parquet(f"{SF}/orders.parquet")
    cols = {"k0": F.col("o_custkey")}
    parts = [sketch.sign_sketch(orders.where(c), cols, a) for c in ("o_orderkey % 2 = 0", "o_orderkey % 2 <> 0")]
    assert sorted(map(tuple, sketch.add(*parts).collect())) == sorted(map(tuple, sketch.sign_sketch(orders, cols, a).collect()))


def test_streams_joined_within_an_interval(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    batch = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    a, b = batch.select(F.col("user_id").alias("u"), F.col("ts").alias("x")), batch.select(F.col("user_id").alias("w"), F.col("ts").alias("y"))
    want = a.join(b, (F.col("u") == F.col("w")) & (F.col("y") >= F.col("x")) & (F.col("y") <= F.col("x") + F.expr("interval 6 hours"))).count()
    left, right = (streams.event_time(streams.file_stream(spark, f"{SF}/events.parquet")) for _ in range(2))
    q = streams.stream_join(left, right, "user_id", within="6 hours").writeStream.outputMode("append").format("memory").queryName("near").option("checkpointLocation", str(tmp_path / "j")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("near").count() == want > 1000


def test_session_windows(spark):
    timed = streams.event_time(streams.file_stream(spark, f"{SF}/events.parquet"))
    q = streams.session_counts(timed, "user_id", gap="2 hours").writeStream.outputMode("complete").format("memory").queryName("sessions").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("sessions").agg(F.sum("n")).collect()[0][0] == 1000
