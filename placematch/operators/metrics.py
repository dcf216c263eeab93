"""Accuracy measures as aggregates and windows. Equal scores are one point of a curve."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def ratio(a: Column, b: Column) -> Column:
    return F.when(b > 0, a / b).otherwise(0.0)


def f1(precision: Column, recall: Column) -> Column:
    return F.when(precision + recall > 0, 2 * precision * recall / (precision + recall)).otherwise(0.0)


def pr_curve(scored: DataFrame, group: list[str] | None = None, score: str = "score", label: str = "label") -> DataFrame:
    """(group..., threshold, tp, fp, precision, recall, f): what is accepted at score >= threshold. Scores are first
    counted by value, so the window runs over distinct scores; it is partitioned by the groups alone."""
    group = group or []
    points = scored.groupBy(*group, F.col(score).alias("threshold")).agg(F.sum(F.col(label).cast("long")).alias("pos"), F.count("*").alias("n"))
    by = Window.partitionBy(*group).orderBy(F.desc("threshold"))
    total = scored.groupBy(*group).agg(F.sum(F.col(label).cast("long")).alias("all_pos"))
    points = points.withColumns({"tp": F.sum("pos").over(by), "seen": F.sum("n").over(by)})
    points = points.join(F.broadcast(total), group) if group else points.crossJoin(F.broadcast(total))
    p, r = ratio(F.col("tp"), F.col("seen")), ratio(F.col("tp"), F.col("all_pos"))
    return points.select(*group, "threshold", "tp", (F.col("seen") - F.col("tp")).alias("fp"), p.alias("precision"), r.alias("recall"), f1(p, r).alias("f"))


def pr(predicted: DataFrame, group: list[str] | None = None, predicted_column: str = "predicted", label: str = "label", weight: str | None = None) -> DataFrame:
    """(group..., tp, fp, fn, tn, precision, recall, f) of yes-or-no predictions. weight: how many a row stands for."""
    yes, true = F.col(predicted_column), F.col(label)
    count = lambda c: F.sum(c.cast("long") * F.col(weight) if weight else c.cast("long"))
    out = predicted.groupBy(*(group or [])).agg(count(yes & true).alias("tp"), count(yes & ~true).alias("fp"), count(~yes & true).alias("fn"), count(~yes & ~true).alias("tn"))
    p, r = ratio(F.col("tp"), F.col("tp") + F.col("fp")), ratio(F.col("tp"), F.col("tp") + F.col("fn"))
    return out.withColumns({"precision": p, "recall": r, "f": f1(p, r)})


def recall_at(curve: DataFrame, precision: float = 0.9, group: list[str] | None = None) -> DataFrame:
    """(group..., recall): the highest recall among points of at least that precision, 0 if none."""
    return curve.groupBy(*(group or [])).agg(F.coalesce(F.max(F.when(F.col("precision") >= precision, F.col("recall"))), F.lit(0.0)).alias("recall"))


def core_accuracy(chosen: DataFrame, truth: DataFrame) -> DataFrame:
    """(names, correct, accuracy): a name counts as right if the chosen core is exactly its true core word."""
    rows = truth.select("place_id", "core").join(chosen.select("place_id", F.col("core").alias("chosen")), "place_id", "left")
    right = F.coalesce((F.size("chosen") == 1) & (F.element_at("chosen", 1) == F.col("core")), F.lit(False))
    return rows.withColumn("right", F.when(F.size("chosen") == 1, right).otherwise(False)).agg(F.count("*").alias("names"), F.sum(F.col("right").cast("long")).alias("correct")).withColumn("accuracy", ratio(F.col("correct"), F.col("names")))


def sweep_alpha(words: DataFrame, labels: DataFrame, alphas, prob) -> DataFrame:
    """(alpha, positive, ...): word classification at p >= 1/2 for each alpha, with either class as the positive one.
    prob(alpha column) gives p from the columns of words."""
    grid = words.sparkSession.createDataFrame([(float(a),) for a in alphas], "alpha double")
    rows = words.join(labels, "word").crossJoin(F.broadcast(grid)).withColumn("is_core", prob(F.col("alpha")) >= 0.5)
    both = rows.select("alpha", F.explode(F.array(
        F.struct(F.lit("core").alias("positive"), F.col("is_core").alias("predicted"), F.col("core").alias("label")),
        F.struct(F.lit("descriptive").alias("positive"), (~F.col("is_core")).alias("predicted"), (~F.col("core")).alias("label")))).alias("x")).select("alpha", "x.*")
    return pr(both, ["alpha", "positive"])


def cost(spark, work) -> dict:
    """Seconds, jobs, stages and tasks that work() takes, from Spark's status tracker."""
    import time

    group = f"cost-{time.time_ns()}"
    spark.sparkContext.setJobGroup(group, "cost")
    start = time.time()
    result = work()
    took, tracker = time.time() - start, spark.sparkContext.statusTracker()
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    tasks = sum(i.numTasks for s in stages if (i := tracker.getStageInfo(s)))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return {"seconds": took, "jobs": len(jobs), "stages": len(stages), "tasks": tasks, "result": result}
