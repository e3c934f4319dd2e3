"""Accuracy and cost of a run, over the miner's history.

Repeated rules of ``truth`` count once; a share with nothing to count is null; an empty history gives no rows.
``history`` may hold several runs; a run is the protocol's name.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def recall_precision(history: DataFrame, truth: DataFrame, resources: DataFrame) -> DataFrame:
    """(run, step, resource, hits, found, correct, recall, precision); null where a share has nothing to count."""
    size = truth.select("rule_id").distinct()
    total = size.agg(F.count("*").alias("correct"))  # one row
    claimed = history.select("run", "step", "rule_id", F.explode("accepted").alias("resource")).join(size.withColumn("hit", F.lit(1)), "rule_id", "left")
    # Resources that claim nothing count as well.
    steps = history.select("run", "step").distinct()
    silent = steps.join(resources.select("resource").where("resource IS NOT NULL").distinct()).select("run", "step", "resource", F.lit(None).cast("int").alias("hit"), F.lit(0).alias("claim"))
    every = claimed.select("run", "step", "resource", "hit", F.lit(1).alias("claim")).unionByName(silent)
    counted = every.groupBy("run", "step", "resource").agg(F.count("hit").alias("hits"), F.sum("claim").alias("found")).join(F.broadcast(total))
    share = lambda a, b: F.col(a) / F.nullif(F.col(b), F.lit(0))
    return counted.withColumns({"recall": share("hits", "correct"), "precision": share("hits", "found")})


def curve(measured: DataFrame) -> DataFrame:
    """(run, step, recall, precision): means over resources."""
    return measured.groupBy("run", "step").agg(F.avg("recall").alias("recall"), F.avg("precision").alias("precision"))


def mean_recall(epoch: DataFrame, truth: DataFrame, resources: int) -> DataFrame:
    """(run, recall) of one epoch, from the sizes of its arrays alone."""
    size = truth.select("rule_id").distinct()
    correct = size.agg(F.count("*").alias("correct"))  # one row
    hits = epoch.join(size, "rule_id", "left_semi").groupBy("run").agg(F.sum(F.size("accepted")).alias("hits"))
    runs = epoch.select("run").distinct()
    return runs.join(hits, "run", "left").join(F.broadcast(correct)).select("run", (F.coalesce("hits", F.lit(0)) / F.nullif(F.col("correct") * resources, F.lit(0))).alias("recall"))


def steps_to(curves: DataFrame, share: float = 0.9, steps_a_scan: int = 100) -> DataFrame:
    """(run, steps, scans): the first step with mean recall of ``share``, null if there is none, and the scans that is."""
    reached = curves.groupBy("run").agg(F.min(F.when(F.col("recall") >= share, F.col("step"))).alias("steps"))
    return reached.withColumn("scans", F.col("steps") / steps_a_scan)


def steps_by_size(runs: DataFrame) -> DataFrame:
    """``runs(significance, resources, steps)`` with the steps of the next smaller number of resources: flat means local."""
    return runs.withColumn("before", F.lag("steps").over(Window.partitionBy("significance").orderBy("resources")))


def k_fit(runs: DataFrame) -> DataFrame:
    """(slope, intercept, r2) of steps on log2 k over ``runs(k, steps)``."""
    x = F.log2("k")
    return runs.agg(F.regr_slope("steps", x).alias("slope"), F.regr_intercept("steps", x).alias("intercept"), F.regr_r2("steps", x).alias("r2"))


def candidate_ratio(history: DataFrame, candidates: DataFrame) -> DataFrame:
    """(run, step, ratio): known candidates, as a mean over resources that know any, by those of the exact closure; 1 is minimal."""
    total = candidates.select("rule_id").distinct().agg(F.count("*").alias("n"))  # one row
    known = history.select("run", "step", F.explode("known").alias("resource")).groupBy("run", "step", "resource").agg(F.count("*").alias("known"))
    return known.join(F.broadcast(total)).groupBy("run", "step").agg((F.avg("known") / F.nullif(F.first("n"), F.lit(0))).alias("ratio"))


def cost_log(history: DataFrame) -> DataFrame:
    """(run, step, messages, requests, rules)"""
    return history.groupBy("run", "step").agg(F.sum("messages").alias("messages"), F.sum("requests").alias("requests"), F.count("*").alias("rules"))


def alerts_of(history: DataFrame) -> DataFrame:
    """(run, rule_id, step, detector, accused, kind) of every report."""
    return history.where("alert IS NOT NULL").select("run", "rule_id", F.col("alert.step").alias("step"), F.col("alert.detector").alias("detector"), F.col("alert.accused").alias("accused"), F.col("alert.kind").alias("kind")).distinct()


def detection(alerts: DataFrame, injected: DataFrame) -> DataFrame:
    """(resource, kind, delay, false_alerts): steps from ``injected(step, resource, kind)`` to the first of ``alerts(step, detector)``, and reports before it."""
    joined = injected.join(alerts.select(F.col("detector").alias("resource"), F.col("step").alias("reported")), "resource", "left")
    after = F.when(F.col("reported") >= F.col("step"), F.col("reported") - F.col("step"))
    return joined.groupBy("resource", "kind").agg(F.min(after).alias("delay"), F.count_if(F.col("reported") < F.col("step")).alias("false_alerts"))
