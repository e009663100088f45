"""Synopses of streams: samples by the same filter as in batch, sketches and frequent values of bounded state.

Inclusion is a function of the row, so replays after a failure write the same rows; sinks are keyed by batch, so a batch
that comes twice replaces itself. Thresholds on frequencies are refused: a stream has none yet."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import Hash
from ..operators import correlated, exact, heavy, sketch
from ..plans.graph import JoinGraph


#: Folders of our own for local sessions without a shared one; they go when Python ends.
_OWN: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or on a local master one of this machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="joinsize-")
        atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
    return _OWN[app]


def file_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A table of parquet files as a stream."""
    at = path if not path.endswith(".parquet") else path
    schema = spark.read.parquet(at).schema
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch)
    folder, _, name = at.rpartition("/")
    return reader.option("pathGlobFilter", name).parquet(folder) if is_file(spark, at) else reader.parquet(at)


def is_file(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isFile()


def event_time(df: DataFrame, column: str = "ts", late: str = "1 hour") -> DataFrame:
    """With a watermark; timestamps without a zone are read in the session's."""
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, late)


def sampled(stream: DataFrame, graph: JoinGraph, table: str, p: float, hashes: dict[str, Hash], keep: tuple[str, ...] | None = None) -> DataFrame:
    """The sample of a stream: a stateless filter, row by row."""
    return correlated.correlated_sample(stream, graph, table, p, hashes, keep)


def write_sample(sample: DataFrame, path: str, checkpoint: str, then: Callable[[SparkSession, int], None] | None = None):
    """Each micro-batch goes to a folder of its own number, so one that is replayed overwrites itself. `then` may ask
    for an estimate after each."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")
        if then is not None:
            then(batch.sparkSession, number)

    return sample.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_sketch(stream: DataFrame, columns: dict, atoms: DataFrame) -> DataFrame:
    """The running sketch of a stream: as many rows of state as there are atoms. Write it in complete mode."""
    return sketch.sign_sketch(stream, columns, atoms)


def windowed_counts(sample: DataFrame, key: str, column: str = "ts", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Sampled rows by window and key; the estimate of a window's self-join is sum(n * n) / p over it."""
    when = F.window(column, width, slide) if slide else F.window(column, width)
    return sample.groupBy(when.alias("window"), F.col(key).alias("v")).agg(F.count(F.lit(1)).alias("n"))


def session_counts(sample: DataFrame, key: str, column: str = "ts", gap: str = "30 minutes") -> DataFrame:
    return sample.groupBy(F.session_window(column, gap).alias("window"), F.col(key).alias("v")).agg(F.count(F.lit(1)).alias("n"))


def stream_join(left: DataFrame, right: DataFrame, key: str, column: str = "ts", within: str = "1 hour") -> DataFrame:
    """Two sampled streams within an interval of each other, so that the state of the join is bounded."""
    a = left.select(F.col(key).alias("a_key"), F.col(column).alias("a_ts"))
    b = right.select(F.col(key).alias("b_key"), F.col(column).alias("b_ts"))
    near = (F.col("a_key") == F.col("b_key")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within}"))
    return a.join(b, near)


def frequent_values_of_batches(stream: DataFrame, key: str, path: str, checkpoint: str, m: int = 1000, cells: int = 8192):
    """Frequent values of a stream: a summary per batch, merged when read, so a replay replaces its own summary."""
    return write_sample_of(stream, lambda b: heavy.fss_summary(b, key, m, cells), path, checkpoint)


def write_sample_of(stream: DataFrame, made: Callable[[DataFrame], DataFrame], path: str, checkpoint: str):
    def put(batch: DataFrame, number: int) -> None:
        made(batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_frequent(spark: SparkSession, path: str, m: int = 1000) -> DataFrame:
    return heavy.fss_merge(spark.read.parquet(path), m)


def frequent_values_by_shard(stream: DataFrame, key: str, shards: int = 8, m: int = 1000, cells: int = 8192) -> DataFrame:
    """Frequent values as a stateful operator: each shard of the keys has a summary of fixed size as its state.

    Keys of a shard are its own, so shards need no floor of each other. Update mode: v, est, err of the shards seen."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(shard: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s = heavy.FilteredSpaceSaving(m, cells)
        if state.exists:
            values, est, err, held = state.get
            s.cells = list(held)
            for v, a, b in zip(values, est, err):
                s.held[v] = [a, b]
                s._push(v)
        for batch in batches:
            for v, n in batch["v"].value_counts(sort=False).items():
                s.add(int(v), int(n))
        rows = s.rows()
        state.update(([r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows], s.cells))
        yield pd.DataFrame(rows, columns=["v", "est", "err"])

    keyed = stream.select(F.col(key).cast("long").alias("v")).where("v is not null").withColumn("shard", F.pmod(F.xxhash64("v"), F.lit(shards)))
    return keyed.groupBy("shard").applyInPandasWithState(update, "v long, est long, err long", "vs array<long>, est array<long>, err array<long>, cells array<long>", "update", GroupStateTimeout.NoTimeout)


def stream_estimate(spark: SparkSession, path: str, customer: DataFrame, p: float, hashes: dict[str, Hash]) -> DataFrame:
    """Events as a stream, sampled on arrival into a sink; then the join with customers estimated from the sink."""
    graph = JoinGraph.of("events.user_id = customer.c_custkey")
    base = f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"
    stream = sampled(file_stream(spark, path), graph, "events", p, hashes, ("event_id", "user_id"))
    write_sample(stream, f"{base}/sample", f"{base}/state").awaitTermination()
    sink = spark.read.parquet(f"{base}/sample")
    own = correlated.correlated_sample(customer, graph, "customer", p, hashes, ("c_custkey",))
    est = correlated.estimate_correlated(graph, {"events": sink, "customer": own}, {"events": p, "customer": p})
    true = exact.exact_join_size(graph, {"events": spark.read.parquet(path), "customer": customer})
    return true.crossJoin(F.broadcast(est)).select("join_size", F.lit(p).alias("p"), "estimate")
