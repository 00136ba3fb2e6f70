"""Stored state: messages, aggregates and outputs before and after aggregation.

A snapshot is a base, one table per layer clustered into buckets of vertices,
plus the deltas of the refreshes since: changed rows, and changed edges, never
more. Reading lays the newest delta over the base; the rows of a delta are counted
as it is written, so few of them are broadcast to the base instead of shuffling it. A manifest names the files of every snapshot and is renamed into place, so
a refresh is visible as a whole or not at all; it also names the batch that made
it, so a repeated batch changes nothing. Compaction rewrites the base when the
deltas have grown.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from deltainfer.operators.events import maybe_broadcast
from deltainfer.plans.engine import Result
from deltainfer.plans.full import State
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.graphs import Graph

LAYER = "v bigint, m array<double>, s array<double>, deg bigint, a array<double>"
COMPACT_AT = 8


@dataclass
class Store:
    spark: SparkSession
    root: str
    buckets: int = 8

    def _fs(self):
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.root)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), jvm.org.apache.hadoop.fs.Path

    def manifest(self, snapshot: int | None = None) -> dict:
        """The newest manifest, or that of an earlier snapshot."""
        fs, path = self._fs()
        folder = path(f"{self.root}/manifest")
        if not fs.exists(folder):
            return {"snapshot": -1, "parts": [], "batch": None}
        names = [f.getPath().getName() for f in fs.listStatus(folder) if f.getPath().getName().endswith(".json")]
        ids = sorted(int(n.split(".")[0]) for n in names)
        pick = ids[-1] if snapshot is None else snapshot
        text = self.spark.read.text(f"{self.root}/manifest/{pick:09d}.json", wholetext=True).first()[0]
        return json.loads(text)

    def _publish(self, manifest: dict) -> None:
        fs, path = self._fs()
        name = f"{self.root}/manifest/{manifest['snapshot']:09d}"
        out = fs.create(path(f"{name}.tmp"), True)
        out.write(bytearray(json.dumps(manifest).encode()))
        out.close()
        if not fs.rename(path(f"{name}.tmp"), path(f"{name}.json")):
            raise RuntimeError(f"snapshot {manifest['snapshot']} exists already")

    def _write(self, df: DataFrame, path: str) -> int:
        """Rows by vertex bucket, sorted inside, so that lookups skip row groups.
        Returns how many there are."""
        b, seen = F.pmod(F.col("v"), F.lit(self.buckets)).cast("int"), Observation()
        rows = df.withColumn("bucket", b).repartition(self.buckets, "bucket").sortWithinPartitions("bucket", "v")
        rows.observe(seen, F.count(F.lit(1)).alias("n")).write.mode("overwrite").partitionBy("bucket").parquet(path)
        return seen.get["n"]

    def create(self, state: State) -> None:
        part = f"{self.root}/base-0"
        for l, df in state.layers.items():
            self._write(df.select("v", "m", "s", "deg", "a"), f"{part}/layer{l}")
        self._write(state.out.select("v", "h"), f"{part}/out")
        state.graph.edges.select("src", "dst").write.mode("overwrite").parquet(f"{part}/edges")
        self._publish({"snapshot": 0, "parts": [part], "rows": [0], "batch": None})

    def _edges(self, m: dict) -> DataFrame:
        """The base's edges with the changes since; the last change of an edge holds."""
        base = self.spark.read.schema("src bigint, dst bigint").parquet(f"{m['parts'][0]}/edges")
        new = None
        for i, p in enumerate(m["parts"][1:]):
            one = self.spark.read.schema("src bigint, dst bigint, op string").parquet(f"{p}/edges").withColumn("_n", F.lit(i))
            new = one if new is None else new.unionByName(one)
        if new is None:
            return base
        last = new.groupBy("src", "dst").agg(F.max_by("op", "_n").alias("op"))
        kept = base.join(maybe_broadcast(last.select("src", "dst"), sum(m["rows"])), ["src", "dst"], "left_anti")
        return kept.unionByName(last.where("op = 'INS'").select("src", "dst"))

    def _overlay(self, m: dict, name: str, schema: str, only: list[int] | None = None) -> DataFrame:
        """The newest rows of a table; of the buckets *only*, if given."""
        parts = m["parts"]

        def read(p: str) -> DataFrame:
            rows = self.spark.read.schema(f"{schema}, bucket int").parquet(f"{p}/{name}")
            return (rows if only is None else rows.where(F.col("bucket").isin(only))).drop("bucket")

        base = read(parts[0])
        if len(parts) == 1:
            return base
        new = None
        for i, p in enumerate(parts[1:]):
            one = read(p).withColumn("_n", F.lit(i))
            new = one if new is None else new.unionByName(one)
        row = F.struct(*[c for c in base.columns])
        newest = new.groupBy("v").agg(F.max_by(row, "_n").alias("r")).select("r.*")
        return base.join(maybe_broadcast(newest.select("v"), sum(m["rows"])), "v", "left_anti").unionByName(newest)

    def read(self, model: ModelSpec, snapshot: int | None = None) -> State:
        m = self.manifest(snapshot)
        layers = {l: self._overlay(m, f"layer{l}", LAYER) for l in range(1, model.k + 1)}
        out = self._overlay(m, "out", "v bigint, h array<double>")
        at = lambda l, ids: self._overlay(m, f"layer{l}", LAYER, sorted({i % self.buckets for i in ids}))
        return State(model, Graph(out.select("v"), self._edges(m)), layers, out, at=at)

    def lookup(self, name: str, schema: str, ids: list[int], snapshot: int | None = None) -> DataFrame:
        """Rows of a few vertices: only their buckets are read."""
        m = self.manifest(snapshot)
        some = sorted({i % self.buckets for i in ids})
        parts = [self.spark.read.schema(f"{schema}, bucket int").parquet(f"{p}/{name}").where(F.col("bucket").isin(some) & F.col("v").isin(ids)).withColumn("_n", F.lit(i)) for i, p in enumerate(m["parts"])]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        cols = [c for c in out.columns if c not in ("bucket", "_n")]
        return out.groupBy("v").agg(F.max_by(F.struct(*cols), "_n").alias("r")).select("r.*")

    def commit(self, result: Result, batch: int | None = None) -> int:
        """Write what changed as a delta and publish it; a batch already there is
        left alone. Returns the snapshot."""
        m = self.manifest()
        if batch is not None and m["batch"] is not None and batch <= m["batch"]:
            return m["snapshot"]
        n = m["snapshot"] + 1
        part = f"{self.root}/delta-{n}"
        rows = [self._write(df.select("v", "m", "s", "deg", "a"), f"{part}/layer{l}") for l, df in result.layers.items()]
        rows.append(self._write(result.out.select("v", "h"), f"{part}/out"))
        seen = Observation()
        result.net.select("src", "dst", "op").observe(seen, F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{part}/edges")
        self._publish({"snapshot": n, "parts": [*m["parts"], part], "rows": [*m["rows"], max(*rows, seen.get["n"])], "batch": batch})
        if len(m["parts"]) + 1 > COMPACT_AT:
            return self.compact(result.state.model)
        return n

    def compact(self, model: ModelSpec) -> int:
        """A new base with all deltas in it."""
        m = self.manifest()
        n = m["snapshot"] + 1
        part = f"{self.root}/base-{n}"
        for l in range(1, model.k + 1):
            self._write(self._overlay(m, f"layer{l}", LAYER), f"{part}/layer{l}")
        self._write(self._overlay(m, "out", "v bigint, h array<double>"), f"{part}/out")
        self._edges(m).write.mode("overwrite").parquet(f"{part}/edges")
        self._publish({"snapshot": n, "parts": [part], "rows": [0], "batch": m["batch"]})
        return n


def bucketed_layer(state: State, layer: int, name: str, buckets: int = 8) -> tuple[str, str]:
    """A layer's messages and the adjacency as bucketed tables: their join along
    the edges then needs no exchange. Returns the tables' names."""
    spark = state.out.sparkSession
    for t in (f"{name}_msg", f"{name}_adj"):
        spark.sql(f"DROP TABLE IF EXISTS {t}")
    state.layers[layer].select("v", "m").write.bucketBy(buckets, "v").sortBy("v").saveAsTable(f"{name}_msg")
    state.graph.both().select("src", "dst").write.bucketBy(buckets, "src").sortBy("src").saveAsTable(f"{name}_adj")
    return f"{name}_msg", f"{name}_adj"
