"""Refreshes over a stream of edge requests.

Requests arrive as files in time order; each micro-batch is one refresh. Repeats
of an event are dropped, a late request loses to the newest one stored for its
edge, and the state store skips a batch it has already committed, so replays
after a failure change nothing."""

from __future__ import annotations

from collections.abc import Callable
from pathlib import PurePosixPath

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.plans import engine, full
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.dynamics import normalize_delta
from deltainfer.sources.graphs import Graph
from deltainfer.sources.scratch import root
from deltainfer.sources.state import Store

MERGE_AT = 16  # batches between merges of the newest requests
REQUESTS = "request_id bigint, ts timestamp, src bigint, dst bigint, op string"


def write_requests(requests: DataFrame, folder: str, files: int) -> None:
    """The requests as *files* files, the earliest first: a file source takes
    them by age, so each is written after the one before."""
    rows = requests.select("request_id", "ts", "src", "dst", "op").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    cuts = rows.approxQuantile("us", [i / files for i in range(1, files)], 0.001) if files > 1 else []
    for lo, hi in zip([None, *cuts], [*cuts, None]):
        part = rows
        if lo is not None:
            part = part.where(F.col("us") >= lo)
        if hi is not None:
            part = part.where(F.col("us") < hi)
        part.drop("us").coalesce(1).write.mode("append").parquet(folder)


def source(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(REQUESTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def deduplicated(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each request once, as far as the watermark remembers."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["request_id"])


class Requests:
    """The newest request of each edge, over the batches so far. A batch is a folder of
    its own, so a repeated batch overwrites itself; every ``MERGE_AT`` batches what
    stands is written anew, and no more than that is ever read."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def take(self, batch: DataFrame, batch_id: int) -> DataFrame:
        """Of a batch's requests the newest of each edge, without those that come late:
        an edge whose stored request is newer keeps it."""
        req = batch.select("request_id", "ts", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "op")
        newest = req.groupBy("src", "dst").agg(F.max_by(F.struct("request_id", "ts", "op"), F.struct("ts", "request_id")).alias("r")).select("src", "dst", "r.*")
        if batch_id:
            seen = self.upto(batch_id - 1)
            newest = newest.join(seen.select("src", "dst", F.col("ts").alias("ts_seen"), F.col("request_id").alias("id_seen")), ["src", "dst"], "left")
            later = F.col("ts_seen").isNull() | (F.struct("ts", "request_id") > F.struct("ts_seen", "id_seen"))
            newest = newest.where(later).drop("ts_seen", "id_seen")
        newest.write.mode("overwrite").parquet(f"{self.folder}/{batch_id:09d}")
        if batch_id % MERGE_AT == MERGE_AT - 1:
            self.upto(batch_id).write.mode("overwrite").parquet(f"{self.folder}/upto-{batch_id:09d}")
        return self.spark.read.parquet(f"{self.folder}/{batch_id:09d}")

    def upto(self, last: int) -> DataFrame:
        """What stands after batch *last*: what a merge left, and the batches since."""
        merged = (last // MERGE_AT) * MERGE_AT - 1
        paths = [f"{self.folder}/{b:09d}" for b in range(merged + 1, last + 1)]
        if merged >= 0:
            paths.append(f"{self.folder}/upto-{merged:09d}")
        rows = self.spark.read.parquet(*paths)
        return rows.groupBy("src", "dst").agg(F.max_by(F.struct("request_id", "ts", "op"), F.struct("ts", "request_id")).alias("r")).select("src", "dst", "r.*")


class Refresher:
    """One refresh per micro-batch against a state store."""

    def __init__(self, spark: SparkSession, folder: str, model: ModelSpec, graph: Graph, mode: str = "incremental", x: Callable[[DataFrame], DataFrame] | None = None):
        self.spark, self.model, self.mode = spark, model, mode
        self.store = Store(spark, f"{folder}/state")
        self.requests = Requests(spark, f"{folder}/latest")
        self.store.create(full.bootstrap(graph, model, x(graph.vertices) if x else None))

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        done = self.store.manifest()["batch"]
        if done is not None and batch_id <= done:
            return
        newest = self.requests.take(batch, batch_id)
        state = self.store.read(self.model)
        net = normalize_delta(newest, state.graph.edges)
        if self.mode == "full":
            edges = state.graph.edges
            from deltainfer.sources.dynamics import apply_delta

            whole = full.bootstrap(state.graph.with_edges(apply_delta(edges, net)), self.model)
            result = engine.Result(state, whole.layers, whole.out, self.spark.createDataFrame([], engine.TRACE), whole.graph.edges, net=net)
        else:
            result = engine.apply(state, net)
        self.store.commit(result, batch_id)


def run(spark: SparkSession, requests: DataFrame, graph: Graph, model: ModelSpec, every: int, mode: str = "incremental", folder: str | None = None) -> Refresher:
    """Refresh after about every *every* requests until the source is drained."""
    import uuid

    folder = folder or f"{root(spark)}/stream-{uuid.uuid4().hex}"
    files = max(1, -(-requests.count() // every))
    write_requests(requests, f"{folder}/requests", files)
    refresher = Refresher(spark, folder, model, graph, mode)
    query = (
        deduplicated(source(spark, f"{folder}/requests"))
        .writeStream.foreachBatch(refresher)
        .option("checkpointLocation", f"{folder}/checkpoint")
        .trigger(availableNow=True)
        .start()
    )
    query.awaitTermination()
    assert PurePosixPath(folder).name
    return refresher


def _drain(spark: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    import uuid

    name = f"drained_{uuid.uuid4().hex}"
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def windowed_rate(spark: SparkSession, requests: DataFrame, files: int = 3) -> DataFrame:
    """(start, n): requests per hour, by a streaming aggregation."""
    import uuid

    folder = f"{root(spark)}/rate-{uuid.uuid4().hex}"
    write_requests(requests, folder, files)
    counted = source(spark, folder).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return _drain(spark, counted.select(F.col("w.start").alias("start"), "n"), "complete")


def drained(spark: SparkSession, requests: DataFrame, files: int = 3) -> DataFrame:
    """The requests through source and deduplication."""
    import uuid

    folder = f"{root(spark)}/dedup-{uuid.uuid4().hex}"
    write_requests(requests, folder, files)
    return _drain(spark, deduplicated(source(spark, folder)), "append")


def lifetimes(spark: SparkSession, requests: DataFrame, bound: str = "30 days", files: int = 2) -> DataFrame:
    """(src, dst, added, removed): insertions joined with removals of the same
    edge within a bound, stream with stream."""
    import uuid

    folder = f"{root(spark)}/lives-{uuid.uuid4().hex}"
    write_requests(requests, folder, files)
    ins = source(spark, folder).where("op = 'INS'").select(F.col("ts").alias("added"), F.col("request_id").alias("add_id"), "src", "dst").withWatermark("added", "1 hour")
    gone = source(spark, folder).where("op = 'DEL'").select(F.col("ts").alias("removed"), F.col("request_id").alias("del_id"), F.col("src").alias("s2"), F.col("dst").alias("d2")).withWatermark("removed", "1 hour")
    both = ins.join(gone, F.expr(f"src = s2 and dst = d2 and removed > added and removed <= added + interval {bound}"))
    return _drain(spark, both.select("src", "dst", "add_id", "del_id", "added", "removed"), "append")


def _folder(spark: SparkSession, name: str) -> str:
    import uuid

    return f"{root(spark)}/{name}-{uuid.uuid4().hex}"


def late(spark: SparkSession, requests: DataFrame, files: int = 4) -> DataFrame:
    """(src, dst, op): what stands of each edge when requests arrive out of order, the
    newest files first: a late one loses to the stored one of its edge."""
    folder = _folder(spark, "late")
    for k in range(files):
        part = requests.where(F.pmod("request_id", F.lit(files)) == files - 1 - k)
        part.select("request_id", "ts", "src", "dst", "op").coalesce(1).write.mode("append").parquet(f"{folder}/requests")
    held, last = Requests(spark, f"{folder}/latest"), []

    def batch(df: DataFrame, batch_id: int) -> None:
        held.take(df, batch_id).count()
        last.append(batch_id)

    stream = source(spark, f"{folder}/requests").writeStream.foreachBatch(batch)
    stream.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return held.upto(max(last)).select("src", "dst", "op")


def scanned(spark: SparkSession, requests: DataFrame, files: int = 3) -> DataFrame:
    """The requests as the source yields them."""
    folder = _folder(spark, "scan")
    write_requests(requests, folder, files)
    return _drain(spark, source(spark, folder), "append")


def enriched(spark: SparkSession, requests: DataFrame, features: DataFrame, files: int = 3) -> DataFrame:
    """Requests joined with static features (v, x) of their source."""
    folder = _folder(spark, "enriched")
    write_requests(requests, folder, files)
    both = source(spark, folder).join(features.withColumnRenamed("v", "src"), "src")
    return _drain(spark, both.select("request_id", "src", "x"), "append")
