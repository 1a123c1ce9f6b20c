"""Cost and exactness measures over answers and counters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def speedups(measures: DataFrame, baseline: str, by: list[str], cost: str = "ms") -> DataFrame:
    """Each method's cost and how many times cheaper than the baseline it is: (by..., method, cost, speedup)."""
    base = measures.where(F.col("method") == baseline).select(*by, F.col(cost).alias("base"))
    return measures.join(base, by).select(*by, "method", cost, (F.col("base") / F.col(cost)).alias("speedup"))


def by_method(measures: DataFrame, by: list[str], methods: list[str], cost: str) -> DataFrame:
    """One row for each ``by``, one column a method, holding its ``cost``."""
    return measures.groupBy(*by).pivot("method", methods).agg(F.first(cost))


def spark_work(spark) -> dict[str, int]:
    """Totals of the session's finished stages: shuffle bytes written and read, spilled bytes, stages."""
    jvm = spark.sparkContext._jvm
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), None)
    total = {"shuffle_written": 0, "shuffle_read": 0, "spilled": 0, "stages": stages.size()}
    for i in range(stages.size()):
        s = stages.apply(i)
        total["shuffle_written"] += s.shuffleWriteBytes()
        total["shuffle_read"] += s.shuffleReadBytes()
        total["spilled"] += s.diskBytesSpilled()
    return total


def tightness(floors: DataFrame, best: DataFrame) -> DataFrame:
    """(sid, floor, length, share): how much of the true best length each slice's floor reaches."""
    return floors.select("qid", "sid", "floor").join(best.select("qid", "sid", F.col("found.length").alias("length")), ["qid", "sid"]).withColumn("share", F.when(F.col("length") > 0, F.col("floor") / F.col("length")).otherwise(1.0))


def exactness(routes: DataFrame, edges: DataFrame) -> DataFrame:
    """One row a query: whether its routes are loop-free, in canonical order, made of edges, and of the stated length."""
    steps = routes.select("qid", "rank", "path", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("path") - 1))).alias("i"))
    hop = steps.select("qid", "rank", F.get("path", F.col("i") - 1).alias("src"), F.get("path", F.col("i")).alias("dst")).where("dst is not null")
    real = hop.join(edges, ["src", "dst"], "left").groupBy("qid", "rank").agg(F.sum("w").alias("sum"), F.count("w").alias("found"))
    order = Window.partitionBy("qid").orderBy("rank")
    key = F.struct("length", "hops", "path")
    judged = routes.withColumn("before", F.lag(key).over(order)).join(real, ["qid", "rank"], "left").select(
        "qid",
        (F.size(F.array_distinct("path")) == F.size("path")).alias("simple"),
        F.coalesce(F.col("before") < key, F.lit(True)).alias("ordered"),
        (F.coalesce("sum", F.lit(0)) == F.col("length")).alias("length_right"),
        (F.coalesce("found", F.lit(0)) == F.col("hops")).alias("edges_right"),
    )
    names = ("simple", "ordered", "length_right", "edges_right")
    return judged.groupBy("qid").agg(*(F.bool_and(c).alias(c) for c in names))
