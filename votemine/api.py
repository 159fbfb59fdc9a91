"""Front door: vote-mined itemsets, top-K and rules."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.operators import miners, sampling, vote
from votemine.operators.transactions import d_of, profile
from votemine.plans.params import VotePlan, plan_min_transfer, plan_single
from votemine.session import cut


@dataclass(frozen=True)
class Mined:
    """The answer with the plan that made it and the tables in between."""

    result: DataFrame
    plan: VotePlan
    samples: DataFrame
    local: DataFrame


def _plan(kind: str, tx: DataFrame, strategy: str, d_upper: int | None, universe: int | None, eps: float, delta: float, n_slots: int, mem_rows: int, **rest) -> tuple[VotePlan, int]:
    """One small aggregate gives rows and d, unless the caller knows both (any upper bound of d is safe)."""
    if d_upper is None or universe is None:
        seen = profile(tx)
        d, rows = d_upper or max(1, seen.d), universe or seen.rows
    else:
        d, rows = d_upper, universe
    if strategy == "single":
        return plan_single(eps, delta, d, mem_rows, kind, **rest), rows
    return plan_min_transfer(eps, delta, d, n_slots, mem_rows, kind, **rest), rows


def mine_itemsets(tx: DataFrame, theta: float, eps: float = 0.05, delta: float = 0.01, n_slots: int = 64, mem_rows: int = 10**9, seed: int = 1, mode: str = "onepass", miner: str = "vertical",
                  strategy: str = "vote", d_upper: int | None = None, universe: int | None = None, recount: bool = False, clip: bool = False) -> Mined:
    """An eps-approximation of the itemsets with frequency theta or more, with probability 1 - delta."""
    if not eps / 2 < theta <= 1:
        raise ValueError("theta must be above eps/2 and at most 1")
    plan, rows = _plan("itemsets", tx, strategy, d_upper, universe, eps, delta, n_slots, mem_rows, theta=theta)
    samples = sampling.draw_samples(tx, plan, seed, mode, rows)
    local = miners.mine_samples(samples, plan, theta - eps / 2, miner)
    if recount:
        samples = cut(samples)
        local = miners.mine_samples(samples, plan, theta - eps / 2, miner)
        local = vote.recount(samples, vote.vote(local, plan), plan)
    return Mined(vote.estimate(vote.vote(local, plan), plan, clip), plan, samples, local)


def mine_lines(lines: DataFrame, tid: str, item: str, theta: float, eps: float = 0.05, delta: float = 0.01, n_slots: int = 64, mem_rows: int = 10**9, seed: int = 1, mode: str = "onepass", miner: str = "vertical",
               d_upper: int | None = None, ids: DataFrame | None = None, clip: bool = False) -> Mined:
    """As mine_itemsets for long rows (a row for each item of a transaction), without grouping those of transactions that are not drawn.

    `ids(tid)` lists the transactions; without it, they are the distinct ids of `lines`. Without `d_upper`, one aggregate counts items by id.
    """
    if not eps / 2 < theta <= 1:
        raise ValueError("theta must be above eps/2 and at most 1")
    ids = ids if ids is not None else lines.select(F.col(tid).alias("tid")).distinct()
    if d_upper is None:
        sizes = lines.where(F.col(item).isNotNull()).groupBy(tid).agg(F.count_distinct(item).alias("len")).groupBy("len").agg(F.count("*").alias("n"))
        d_upper = max(1, d_of((r["len"], r["n"]) for r in sizes.collect()))  # one row a length
    plan = plan_min_transfer(eps, delta, d_upper, n_slots, mem_rows, "itemsets", theta=theta)
    samples = sampling.draw_then_build(lines, tid, item, ids, plan, seed, mode=mode)
    local = miners.mine_samples(samples, plan, theta - eps / 2, miner)
    return Mined(vote.estimate(vote.vote(local, plan), plan, clip), plan, samples, local)


def mine_single(tx: DataFrame, theta: float, eps: float = 0.05, delta: float = 0.01, mem_rows: int = 10**9, seed: int = 1, **options) -> Mined:
    """One sample, mined once: an (eps, eps/2)-approximation."""
    return mine_itemsets(tx, theta, eps, delta, 1, mem_rows, seed, strategy="single", **options)


def mine_topk(tx: DataFrame, k: int, eps: float = 0.05, delta: float = 0.01, n_slots: int = 64, mem_rows: int = 10**9, seed: int = 1, mode: str = "onepass", miner: str = "vertical",
              strategy: str = "vote", d_upper: int | None = None, universe: int | None = None, clip: bool = False) -> Mined:
    """An eps-approximation of the k best itemsets: holds all of them, and more within the band."""
    plan, rows = _plan("topk", tx, strategy, d_upper, universe, eps, delta, n_slots, mem_rows, k=k)
    samples = sampling.draw_samples(tx, plan, seed, mode, rows)
    local = miners.mine_samples_topk(samples, plan, k, miner)
    return Mined(vote.estimate(vote.vote(local, plan), plan, clip), plan, samples, local)


def best_k(mined: Mined, k: int) -> DataFrame:
    """The k best of an answer by estimate: handy, but without the guarantee that all true ones are there."""
    from pyspark.sql import Window

    return mined.result.withColumn("place", F.rank().over(Window.orderBy(F.desc("freq_est")))).where(F.col("place") <= k)


def mine_rules(tx: DataFrame, theta: float, gamma: float, eps: float = 0.05, delta: float = 0.01, c: float = 4.0, n_slots: int = 64, mem_rows: int = 10**9, seed: int = 1, mode: str = "onepass", miner: str = "vertical",
               strategy: str = "vote", d_upper: int | None = None, universe: int | None = None, clip: bool = False) -> Mined:
    """An eps-approximation of the rules with frequency theta and confidence gamma; rules are made on the workers."""
    plan, rows = _plan("rules", tx, strategy, d_upper, universe, eps, delta, n_slots, mem_rows, theta=theta, gamma=gamma, c=c)
    samples = sampling.draw_samples(tx, plan, seed, mode, rows)
    local = miners.mine_samples_rules(samples, plan, miner)
    return Mined(vote.vote_rules(local, plan, clip), plan, samples, local)
