"""Cost measures: runtimes, stage segments, rows moved, replication, memory need."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine import api
from votemine.operators import exact, miners, sampling, vote
from votemine.operators.transactions import profile
from votemine.plans.params import plan_min_transfer
from votemine.session import stored


def seconds(make: Callable[[], DataFrame]) -> float:
    """Wall time of building a frame and running it into nothing."""
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def shuffled(mined: api.Mined) -> DataFrame:
    """One row: sample rows asked for, rows after merging repeats, local itemsets that the second stage moves."""
    s = mined.samples.agg(F.count("*").alias("distinct_rows"), F.sum("mult").cast("long").alias("sample_rows"))
    c = mined.local.agg(F.count("*").alias("local_itemsets"), F.count_distinct("items").alias("keys"))
    return s.crossJoin(c).withColumn("planned_rows", F.lit(mined.plan.rows_shuffled).cast("long"))  # one row each


def keys_per_reducer(local: DataFrame, reducers: int) -> DataFrame:
    """Reducer and how many itemsets it settles: the partition that a shuffle by items into so many parts gives a key."""
    return local.select("items").distinct().groupBy(F.pmod(F.hash("items"), F.lit(reducers)).alias("reducer")).agg(F.count("*").alias("keys"))


def patterns_by_size(spark: SparkSession, tables: dict[int, DataFrame], theta: float) -> DataFrame:
    """n, itemsets, longest: the number of frequent itemsets of tables of growing size, which decides the time of mining and does not follow n.

    All transactions are read and counted; equal ones are merged before mining, so that it does not read them one by one.
    """
    out = [exact.levelwise_exact(tx, theta, merged=True).agg(F.lit(n).cast("long").alias("n"), F.count("*").alias("itemsets"), F.max(F.size("items")).alias("longest")) for n, tx in sorted(tables.items())]
    return reduce(DataFrame.unionByName, out)


class StageLog:
    """Stages that Spark runs, with its own metrics, from the session's status store (local or driver side, no event log needed)."""

    def __init__(self, spark: SparkSession):
        self._store = spark.sparkContext._jsc.sc().statusStore()
        self._seen = self._last()

    def _stages(self) -> list:
        every = self._store.stageList(None, False, False, getattr(self._store, "stageList$default$4")(), None)
        return [every.apply(i) for i in range(every.size())]

    def _last(self) -> int:
        return max((s.stageId() for s in self._stages()), default=-1)

    def since(self) -> list[dict]:
        """Stages that have run since the last call, in order."""
        new = sorted((s for s in self._stages() if s.stageId() > self._seen and str(s.status()) == "COMPLETE"), key=lambda s: s.stageId())
        self._seen = self._last()
        return [
            {"stage": s.stageId(), "tasks": s.numCompleteTasks(), "seconds": s.executorRunTime() / 1000, "rows_in": s.inputRecords() + s.shuffleReadRecords(),
             "read_mb": s.shuffleReadBytes() / 1e6, "written_mb": s.shuffleWriteBytes() / 1e6, "moving_s": s.shuffleFetchWaitTime() / 1000 + s.shuffleWriteTime() / 1e9}
            for s in new
        ]


#: The parts of a run, in order.
SEGMENTS = ["profile", "stage1_map", "stage1_shuffle", "stage1_reduce", "stage2_shuffle", "stage2_reduce"]


def segments(tx: DataFrame, theta: float, eps: float = 0.05, delta: float = 0.01, seed: int = 1, miner: str = "vertical") -> list[dict]:
    """segment, seconds (of all tasks), mb, rows of one run, from the metrics of the stages it ran.

    The profile is the scan that the plan needs. Stages that read the input and write drawn rows are the map of stage 1; the
    seconds that tasks spend on writing and waiting for shuffled data are the shuffles; trimming and mining samples is the reduce
    of stage 1; gathering votes that of stage 2.
    """
    spark, log = tx.sparkSession, StageLog(tx.sparkSession)
    seen = profile(tx)
    rows = {"profile": log.since()}
    plan = plan_min_transfer(eps, delta, max(1, seen.d), theta=theta)
    samples = sampling.draw_samples(tx, plan, seed, "onepass", seen.rows)
    drawn = log.since()
    local = stored(miners.mine_samples(samples, plan, theta - eps / 2, miner))
    mined = log.since()
    vote.estimate(vote.vote(local, plan), plan).write.format("noop").mode("overwrite").save()
    voted = log.since()
    made = [s for s in drawn if s["written_mb"] > 0]
    rows |= {"stage1_map": made, "stage1_reduce": [s for s in drawn if s not in made] + mined, "stage2_reduce": voted}
    took = {name: sum(s["seconds"] - s["moving_s"] for s in stages) for name, stages in rows.items()}
    took |= {"stage1_shuffle": sum(s["moving_s"] for s in drawn + mined), "stage2_shuffle": sum(s["moving_s"] for s in voted)}
    moved = {"stage1_shuffle": sum(s["written_mb"] for s in drawn), "stage2_shuffle": sum(s["written_mb"] for s in voted)}
    return [{"segment": name, "seconds": round(max(0.0, took[name]), 3), "mb": round(moved.get(name, 0.0), 3), "rows": sum(s["rows_in"] for s in rows.get(name, []))} for name in SEGMENTS]


def memory_need(plan) -> dict:
    """Rows one worker must hold, against what it may hold."""
    return {"sample_rows": plan.sample_rows, "mem_rows": plan.mem_rows, "share": plan.sample_rows / plan.mem_rows}


def relative_gain(ours: float, theirs: float) -> float:
    """Share of the other method's time that ours saves."""
    return (theirs - ours) / theirs


def scan_share(segment_rows: list[dict]) -> float:
    """Share of the whole that grows with the data: profile and sampling."""
    total = sum(r["seconds"] for r in segment_rows)
    return sum(r["seconds"] for r in segment_rows if r["segment"] in ("profile", "stage1_map")) / total if total else 0.0


#: The methods of the runtime comparisons.
METHODS = ("vote_miner", "sharded_growth", "library_growth", "powerset_counter")


def compare_runtimes(tx: DataFrame, theta: float, times: int = 1, methods: tuple[str, ...] = METHODS, **options) -> list[tuple[str, float | None]]:
    """Method and median seconds of `times` runs on the same transactions; None where subset counting would blow up."""
    run = {
        "vote_miner": lambda: api.mine_itemsets(tx, theta, **options).result,
        "library_growth": lambda: exact.growth_library(tx, theta),
        "sharded_growth": lambda: exact.growth_sharded(tx, theta),
        "powerset_counter": lambda: exact.powerset_count(tx, theta),
    }
    rows = []
    for name in methods:
        try:
            rows.append((name, round(median(seconds(run[name]) for _ in range(times)), 3)))
        except exact.BlowUp:
            rows.append((name, None))
    return rows
