"""Accuracy under frozen against exact normalisation, on documents that share lines.

A two-layer network with a normalisation after each layer and fixed weights
feeds a linear head; a share of the vertices is removed, and the head's accuracy
is compared under exact statistics and under those frozen beforehand."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.operators import norm
from deltainfer.operators.aggregate import neighbors
from deltainfer.operators.transform import _arrow
from deltainfer.plans.models import matrix
from deltainfer.sources import graphs
from deltainfer.sources.scratch import cut, remove, root
from deltainfer.sources.tables import read

WIDTH = 32


def shuffled(df: DataFrame) -> DataFrame:
    """*df*, which no join broadcasts. Spark goes by the size of the files, and equal
    vectors take a hundredth of what they take on the driver: 2 MB were 300."""
    return df.hint("merge")


def text_features(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(v, x): counts of hashed word prefixes, relative to the text's words."""
    words = F.split(F.lower(F.coalesce("text", F.lit(""))), r"\s+")
    bins = F.transform(words, lambda w: F.pmod(F.crc32(F.substring(w, 1, 3).cast("binary")), F.lit(width)))
    x = F.array(*[F.size(F.filter("b", lambda b, i=i: b == i)) / F.greatest(F.size("b"), F.lit(1)) for i in range(width)])
    return docs.select(graphs.vid("document", "doc_id").alias("v"), bins.alias("b")).select("v", x.alias("x"))


def embed(edges: DataFrame, x: DataFrame, stats: list[DataFrame] | None) -> tuple[DataFrame, list[DataFrame]]:
    """(v, h) after two normalised layers: own part plus the neighbours' mean."""
    used, h = [], x.withColumnRenamed("x", "h")
    for l in (1, 2):
        near = neighbors(edges, shuffled(h.withColumnRenamed("h", "m")), "mean", WIDTH)
        both = h.join(shuffled(near), "v", "left").select("v", F.coalesce(F.zip_with("h", F.transform("s", lambda c: c / F.col("deg")), lambda p, q: p + q), "h").alias("a"))
        wide = _arrow(both.select("v", F.transform("a", lambda c: c * 64).alias("a")), [("linear", matrix(l, 0, WIDTH, WIDTH))], "h", ["v"])
        wide, _ = cut(wide, "norm")
        s = stats[l - 1] if stats else cut(norm.statistics(wide, WIDTH), "stats")[0]
        used.append(s)
        h = norm.frozen(wide, s).select("v", F.transform("h", lambda c: F.greatest(c, F.lit(0.0)) / 16).alias("h"))
        h, _ = cut(h, "norm")
    return h, used


def head(rows: DataFrame):
    """A fitted linear head (y, features) without its training summary. That of two
    classes refers to the session, which can't go to a task once anything in it was
    observed; a stored model has none."""
    from pyspark.ml.classification import LogisticRegression, LogisticRegressionModel

    path = f"{root(rows.sparkSession)}/head-{uuid.uuid4().hex}"
    LogisticRegression(labelCol="y", maxIter=30, regParam=1e-4).fit(rows).save(path)
    model = LogisticRegressionModel.load(path)
    remove(rows.sparkSession, path)
    return model


def run(spark: SparkSession, sf_dir: str, percents: tuple[float, ...] = (0.5, 1, 5, 20)) -> DataFrame:
    """(label, change, pct, exact_accuracy, frozen_accuracy, difference): a share of the
    vertices leaves after the training, or comes."""
    from pyspark.ml.functions import array_to_vector

    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    edges, _ = cut(graphs.doc_line(spark, sf_dir).select("src", "dst"), "edges")
    lines = edges.select(F.col("dst").alias("v")).distinct().select("v", F.array(*[F.lit(0.0)] * WIDTH).alias("x"))
    x, _ = cut(text_features(docs).unionByName(lines), "x")
    quality = read(spark, sf_dir, "labels").where("quality is not null").select("doc_id", F.col("quality").cast("string").alias("label"))
    truth = {"lang": docs.where("lang is not null").select("doc_id", F.col("lang").alias("label")), "quality": quality}
    ready = {}
    for name, y in truth.items():
        classes = sorted(r[0] for r in y.select("label").distinct().collect())  # a handful of classes
        number = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col("label")) - 1
        ready[name], _ = cut(y.select(graphs.vid("document", "doc_id").alias("v"), number.cast("double").alias("y")), "label")
    rows = lambda h, name: h.join(shuffled(ready[name]), "v").select("v", "y", array_to_vector("h").alias("features"))
    whole, frozen = embed(graphs.both_ways(edges), x, None)
    heads = {name: head(rows(whole, name).where("(v * 7919) % 10 < 7")) for name in ready}

    def score(h: DataFrame, name: str) -> float:
        held_out = rows(h, name).where("(v * 7919) % 10 >= 7")
        return heads[name].transform(held_out).agg(F.avg((F.col("prediction") == F.col("y")).cast("double"))).first()[0]

    out = []
    for p in percents:
        most = int(p * 10)
        kept = edges.where(f"(src * 31) % 1000 >= {most} and (dst * 31) % 1000 >= {most}")
        part = x.where(f"(v * 31) % 1000 >= {most}")
        less, own = embed(graphs.both_ways(kept), part, None)
        removed = embed(graphs.both_ways(kept), part, frozen)[0]
        added = embed(graphs.both_ways(edges), x, own)[0]
        for name in ready:
            for change, exact, approximate in (("remove", less, removed), ("add", whole, added)):
                a, b = score(exact, name), score(approximate, name)
                out.append((name, change, float(p), a, b, a - b))
    return spark.createDataFrame(out, "label string, change string, pct double, exact_accuracy double, frozen_accuracy double, difference double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(spark, sf_dir, (1, 20))
