"""Counted costs of a run and the bounds they are held against.

lg is the logarithm to base 2, 0 for numbers up to 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.graph import DataGraph


def lg(c: Column) -> Column:
    return F.when(c > 1, F.log2(c)).otherwise(F.lit(0.0))


def sizes(log: DataFrame, g: DataGraph) -> DataFrame:
    """round, active, size: active vertices, and these with their edges."""
    return log.join(g.degrees(), "v").groupBy("round").agg(F.count("*").alias("active"), F.sum(1 + F.col("deg")).alias("size"))


def totals(log: DataFrame, g: DataGraph) -> DataFrame:
    """rounds, updates, work: all updates with their edges."""
    return sizes(log, g).agg(F.count("*").alias("rounds"), F.sum("active").alias("updates"), F.sum("size").alias("work"))


def run_bounds(log: DataFrame, g: DataGraph, chi: int, workers: int, per_worker: bool = True) -> DataFrame:
    """work, span, parallelism and the bounds on the time of ``workers``: counted work, and the modelled span of steps and fan-out.

    ``per_worker``: with the terms that grow with the workers, of the unordered run.
    """
    top = g.degrees().agg(F.max("deg").alias("delta"))
    steps = log.groupBy("round", "step").agg(F.count("*").alias("n"))
    spans = steps.crossJoin(F.broadcast(top)).groupBy("round").agg(F.sum(1 + lg(F.col("n")) + lg(F.col("delta"))).alias("s"))
    extra = lg(F.lit(float(workers))) if per_worker else F.lit(0.0)
    span = spans.agg(F.sum(F.col("s") + extra).alias("span"))
    work = totals(log, g).select("rounds", "updates", (F.col("work") + (F.col("rounds") * workers if per_worker else 0)).alias("work"))
    both = work.crossJoin(span)
    return both.select("rounds", "updates", "work", F.round("span", 6).alias("span"), F.round(F.col("work") / F.col("span"), 6).alias("parallelism"), F.round(F.greatest(F.col("work") / workers, F.col("span")), 6).alias("at_least"), F.round(F.col("work") / workers + F.col("span"), 6).alias("at_most"), (F.col("work") / F.col("span") >= 10 * workers).alias("enough"))


def container_costs(log: DataFrame, g: DataGraph, chi: int, workers: int) -> DataFrame:
    """round and what draining costs by container: parts, colours and workers for bags; a scan of all vertices, once or for each colour, for flags; a visit of all queues."""
    n = g.vertices.count()
    parts = log.select("round", "step", F.pmod("v", F.lit(workers)).alias("p")).distinct().groupBy("round").agg(F.count("*").alias("m"), F.max("step").alias("top"))
    return parts.select("round", (F.col("m") + F.col("top") + 1 + workers).alias("bags"), F.lit(n).alias("flags_by_color"), F.lit(n * chi).alias("flags_flat"), F.lit(workers * chi).alias("queues"))


def lock_costs(log: DataFrame, g: DataGraph) -> DataFrame:
    """round, locks: each update takes its own and all its neighbours' locks; steps: how many parts the round needs."""
    return log.join(g.degrees(), "v").groupBy("round").agg(F.sum(1 + F.col("deg")).alias("locks"), F.countDistinct("step").alias("steps"))


def geomean(times: DataFrame, over: str, under: str) -> DataFrame:
    """Geometric mean of the ratios of two columns."""
    return times.agg(F.round(F.exp(F.avg(F.log(F.col(over) / F.col(under)))), 6).alias("geomean"))


def activation_outcomes(log: DataFrame, g: DataGraph) -> DataFrame:
    """round, sent, absorbed, queued, duplicates of a run whose updates name all neighbours: what a flag on each vertex keeps out of the bags."""
    sent = log.select("round", "step", "v").join(g.edges.select(F.col("src").alias("v"), "dst"), "v")
    waiting = log.select("round", F.col("v").alias("dst"), F.col("step").alias("own"))
    both = sent.join(waiting, ["round", "dst"], "left").withColumn("absorbed", F.coalesce(F.col("own") > F.col("step"), F.lit(False)))
    rows = both.groupBy("round").agg(F.count("*").alias("sent"), F.sum(F.col("absorbed").cast("long")).alias("absorbed"), F.countDistinct(F.when(~F.col("absorbed"), F.col("dst"))).alias("queued"))
    return rows.withColumn("duplicates", F.col("sent") - F.col("absorbed") - F.col("queued"))


def round_bounds(log: DataFrame, g: DataGraph, workers: int) -> DataFrame:
    """round, gathered, work, bound: neighbours read, counted work, and active vertices with their edges plus the workers."""
    rows = sizes(log, g)
    return rows.select("round", (F.col("size") - F.col("active")).alias("gathered"), F.col("size").alias("work"), (F.col("size") + workers).alias("bound"))
