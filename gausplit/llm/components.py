"""Connected components of an edge table, without collecting anything."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit.llm.common import cut, drop, scope


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, label): the smallest node that ``edges`` (a long, b long) reach, for every node in an edge.

    A round takes the smallest label among neighbours, then follows labels twice, so a path of
    length n needs about log n rounds. Every round ends in a written table. Hubs only meet
    aggregates with map-side parts and joins that Spark can split.
    """
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a != b").distinct()
    spark = edges.sparkSession
    with scope() as base:
        both = cut(both, "cc-edges")
    with scope() as before:
        labels = cut(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("label")), "cc-labels")
    for _ in range(max_rounds):
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy("a").agg(F.min("label").alias("m"))
        step = labels.join(near.withColumnRenamed("a", "node"), "node").select("node", F.col("label").alias("old"), F.least("label", "m").alias("label"))
        with scope() as halfway:
            step = cut(step, "cc-step")
        jump = step.select(F.col("node").alias("label"), F.col("label").alias("further"))
        moved = step.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("further", "label")).alias("label"))
        with scope() as after:
            moved = cut(moved, "cc-labels")
        drop(spark, before + halfway)
        before = after
        labels = moved.select("node", "label")
        if moved.where("label != old").isEmpty():
            drop(spark, base)
            return labels
    raise RuntimeError("components did not settle")
