"""The second stage: itemsets and rules that enough samples hold, with estimates and intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from votemine.functions.itemsets import shortest_interval
from votemine.operators.transactions import containing


def _bounds(best: Column, half: float, clip: bool) -> tuple[Column, Column, Column]:
    a, b = best["a"], best["b"]
    lo, hi = a - F.lit(half), b + F.lit(half)
    if clip:
        lo, hi = F.greatest(lo, F.lit(0.0)), F.least(hi, F.lit(1.0))
    return (a + b) / 2, lo, hi


def vote(local: DataFrame, plan) -> DataFrame:
    """items, votes, freqs (sorted) of the itemsets that at least min_votes samples hold."""
    votes = local.select("items", (F.col("cnt") / F.col("rows")).alias("freq")).groupBy("items")
    return votes.agg(F.count("*").cast("int").alias("votes"), F.sort_array(F.collect_list("freq")).alias("freqs")).where(F.col("votes") >= plan.min_votes)


def estimate(voted: DataFrame, plan, clip: bool = False) -> DataFrame:
    """items, freq_est, lo, hi, votes from the shortest interval that holds window_votes of the votes.

    Frequencies are rounded to 12 places and spreads to 9, so equal spreads tie in any engine.
    """
    even = F.transform("freqs", lambda f: F.round(f, 12))
    made = voted.withColumn("best", shortest_interval(even, plan.window_votes))
    est, lo, hi = _bounds(F.col("best"), plan.eps / 2, clip)
    return made.select("items", est.alias("freq_est"), lo.alias("lo"), hi.alias("hi"), "votes")


def estimate_by_lead(local: DataFrame, plan) -> DataFrame:
    """The relational twin of vote and estimate: lead over the sorted votes, then the least spread."""
    over = Window.partitionBy("items").orderBy("freq")
    rows = local.select("items", F.round(F.col("cnt") / F.col("rows"), 12).alias("freq"))
    rows = rows.withColumn("votes", F.count("*").over(Window.partitionBy("items"))).where(F.col("votes") >= plan.min_votes)
    rows = rows.withColumn("b", F.lead("freq", plan.window_votes - 1).over(over)).where("b is not null")
    best = rows.groupBy("items").agg(F.max("votes").cast("int").alias("votes"), F.min(F.struct(F.round(F.col("b") - F.col("freq"), 9).alias("width"), F.col("freq").alias("a"), "b")).alias("best"))
    est, lo, hi = _bounds(F.col("best"), plan.eps / 2, False)
    return best.select("items", est.alias("freq_est"), lo.alias("lo"), hi.alias("hi"), "votes")


def vote_rules(local: DataFrame, plan, clip: bool = False) -> DataFrame:
    """Rules that enough samples hold; frequency and confidence each get their own shortest interval."""
    pairs = local.select("antecedent", "consequent", F.round(F.col("cnt") / F.col("rows"), 12).alias("freq"), F.round("conf", 12).alias("conf"))
    voted = (
        pairs.groupBy("antecedent", "consequent")
        .agg(F.count("*").cast("int").alias("votes"), F.sort_array(F.collect_list("freq")).alias("freqs"), F.sort_array(F.collect_list("conf")).alias("confs"))
        .where(F.col("votes") >= plan.min_votes)
    )
    made = voted.withColumn("f", shortest_interval(F.col("freqs"), plan.window_votes)).withColumn("c", shortest_interval(F.col("confs"), plan.window_votes))
    f_est, f_lo, f_hi = _bounds(F.col("f"), plan.eps / 2, clip)
    c_est, c_lo, c_hi = _bounds(F.col("c"), plan.eps / 2, clip)
    return made.select("antecedent", "consequent", f_est.alias("freq_est"), f_lo.alias("f_lo"), f_hi.alias("f_hi"), c_est.alias("conf_est"), c_lo.alias("c_lo"), c_hi.alias("c_hi"), "votes")


def recount(samples: DataFrame, voted: DataFrame, plan) -> DataFrame:
    """Votes of every kept itemset in all samples: missing votes are counted, so intervals rest on N values."""
    rows = samples.select(F.col("sample_id").alias("grp"), "items", "mult")
    counted = containing(rows, voted).withColumnRenamed("grp", "sample_id")
    return counted.select("sample_id", "items", "cnt", F.lit(plan.sample_rows).cast("long").alias("rows"))
