"""The experiments as sweeps: runtimes, breakdowns, speedup, accuracy, guarantee runs, plan tables."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine import api
from votemine.operators import costs, exact, miners, quality, sampling, vote
from votemine.operators.transactions import profile
from votemine.plans import params
from votemine.session import cut, stored
from votemine.sources.baskets import basket
from votemine.sources.synth import LONG, SHORT, synth_baskets

THETAS = (0.06, 0.09, 0.12, 0.15)


def union(frames: Iterable[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def repeated(tx: DataFrame, times: int) -> DataFrame:
    """The transactions `times` over with new ids: frequencies stay, size grows."""
    return tx.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).select((F.col("tid") * times + F.col("_copy")).alias("tid"), "items")


def growing(spark: SparkSession, sf_dir: str, source: str, size: int) -> DataFrame:
    """Stored transactions: `synth_short` and `synth_long` with `size` rows of the two published generator settings, a view `size` times over."""
    if source.startswith("synth_"):
        return stored(synthetic(spark, size, long=source == "synth_long"))
    return stored(repeated(basket(spark, sf_dir, source), size))


def runtime_vs_size(spark: SparkSession, sf_dir: str, source: str = "order_mixed", theta: float = 0.1, sizes: tuple[int, ...] = (1, 5, 10), times: int = 3, methods: tuple[str, ...] = costs.METHODS, **options) -> DataFrame:
    """rows, method, seconds (the median of `times` runs, null where subset counting is refused) for growing data at eps 0.05, delta 0.01."""
    out = []
    for size in sizes:
        tx = growing(spark, sf_dir, source, size)
        out += [(tx.count(), *row) for row in costs.compare_runtimes(tx, theta, times, methods, **options)]
    return spark.createDataFrame(out, "rows long, method string, seconds double")


def patterns_vs_size(spark: SparkSession, sf_dir: str, source: str = "order_mixed", sizes: tuple[int, ...] = (1, 5, 10), theta: float = 0.1) -> DataFrame:
    tables = [growing(spark, sf_dir, source, size) for size in sizes]
    return costs.patterns_by_size(spark, {tx.count(): tx for tx in tables}, theta)


def segments_vs_size(spark: SparkSession, sf_dir: str, view: str = "order_mixed", theta: float = 0.1, sizes: tuple[int, ...] = (1, 5)) -> DataFrame:
    rows = [(s, *r.values()) for s in sizes for r in costs.segments(growing(spark, sf_dir, view, s), theta)]
    return spark.createDataFrame(rows, "times int, segment string, seconds double, mb double, rows long")


def segments_vs_theta(spark: SparkSession, sf_dir: str, view: str = "order_mixed", thetas: tuple[float, ...] = THETAS) -> DataFrame:
    tx = growing(spark, sf_dir, view, 1)
    rows = [(t, *r.values()) for t in thetas for r in costs.segments(tx, t)]
    return spark.createDataFrame(rows, "theta double, segment string, seconds double, mb double, rows long")


def answers(tx: DataFrame, thetas: Iterable[float], eps: float, delta: float, d: int, rows: int, seed: int = 1, mode: str = "onepass") -> list[tuple[float, DataFrame]]:
    """The answer at every threshold, from one set of samples mined once at the least of them."""
    low = min(thetas)
    plan = params.plan_min_transfer(eps, delta, d, theta=low)
    local = cut(miners.mine_samples(sampling.draw_samples(tx, plan, seed, mode, rows), plan, low - eps / 2))
    kept = lambda theta: local.where(F.col("cnt") >= params.at_least(theta - eps / 2, plan.sample_rows))
    return [(theta, vote.estimate(vote.vote(kept(theta), plan), plan)) for theta in thetas]


def _truth(tx: DataFrame, theta: float, rows: int) -> DataFrame:
    """All itemsets from `theta` on, counted once; below one transaction's share there is nothing more to count."""
    return cut(exact.growth_library(tx, max(theta, 1 / rows)))


def false_positive_table(spark: SparkSession, sf_dir: str, view: str, thetas: tuple[float, ...] = THETAS, eps: float = 0.05, delta: float = 0.01, seed: int = 1, d_upper: int | None = None, mode: str = "onepass") -> DataFrame:
    """Real itemsets, allowed false positives in the answer and at most, and their share, for each theta."""
    tx = cut(basket(spark, sf_dir, view))
    seen = profile(tx)
    truth = _truth(tx, min(thetas) - eps, seen.rows)
    return union(quality.false_positives(found, truth, theta, eps, seen.rows) for theta, found in answers(tx, thetas, eps, delta, d_upper or seen.d, seen.rows, seed, mode))


def accuracy_vs_theta(spark: SparkSession, sf_dir: str, view: str, thetas: tuple[float, ...] = THETAS, eps: float = 0.05, delta: float = 0.01, seed: int = 1, d_upper: int | None = None, mode: str = "onepass") -> DataFrame:
    """Error and width summaries for each theta."""
    tx = cut(basket(spark, sf_dir, view))
    seen = profile(tx)
    truth, out = _truth(tx, min(thetas) - eps, seen.rows), []
    for theta, found in answers(tx, thetas, eps, delta, d_upper or seen.d, seen.rows, seed, mode):
        both = quality.frequency_error(found, truth).crossJoin(quality.interval_width(found, eps).drop("itemsets"))  # one row each
        out.append(both.withColumn("theta", F.lit(theta)))
    return union(out)


def guarantee_runs(spark: SparkSession, sf_dir: str, view: str, theta: float, eps: float, delta: float, seeds: Iterable[int], d_upper: int | None = None, mode: str = "onepass") -> DataFrame:
    """seed, violations of one cell of the grid."""
    tx = cut(basket(spark, sf_dir, view))
    seen = profile(tx)
    truth = _truth(tx, theta - eps, seen.rows)
    runs = [quality.check_itemsets(answers(tx, [theta], eps, delta, d_upper or seen.d, seen.rows, s, mode)[0][1], truth, theta, eps).agg(F.sum("violations").alias("violations")).withColumn("seed", F.lit(s)) for s in seeds]
    return union(runs)


def guarantee_grid(spark: SparkSession, sf_dir: str, views: Iterable[str], thetas: tuple[float, ...], eps: Iterable[float], delta: Iterable[float], seeds: Iterable[int], mode: str = "onepass") -> DataFrame:
    """view, theta, eps, delta, runs, failed_runs, failure_rate: every run is held against all five properties; the rate must stay under delta."""
    out = []
    for view in views:
        tx = cut(basket(spark, sf_dir, view))
        seen = profile(tx)
        for e in eps:
            truth = _truth(tx, min(thetas) - e, seen.rows)
            for dl in delta:
                runs = []
                for seed in seeds:
                    for theta, found in answers(tx, thetas, e, dl, seen.d, seen.rows, seed, mode):
                        one = quality.check_itemsets(found, truth, theta, e).agg(F.sum("violations").alias("violations"))
                        runs.append(one.withColumns({"view": F.lit(view), "theta": F.lit(theta), "eps": F.lit(e), "delta": F.lit(dl)}))
                out.append(cut(union(runs)))
    return union(out).groupBy("view", "theta", "eps", "delta").agg(F.count("*").alias("runs"), F.count_if(F.col("violations") > 0).alias("failed_runs")).withColumn("failure_rate", F.col("failed_runs") / F.col("runs"))


def speedup(seconds_by_cores: dict[int, float]) -> dict[int, float]:
    """Times faster than on the smallest number of cores measured."""
    base = seconds_by_cores[min(seconds_by_cores)]
    return {c: base / s for c, s in sorted(seconds_by_cores.items())}


def best_plans(settings: DataFrame, slots: int = 64) -> DataFrame:
    """`settings(eps, delta, d)` and other columns, with the best plan of every row."""

    def plan(eps: float, delta: float, d: int) -> tuple:
        p = params.plan_min_transfer(eps, delta, d, slots)
        return p.n_samples, p.sample_rows, p.rows_shuffled, p.min_votes, p.window_votes, p.phi

    made = F.udf(plan, "n_samples int, sample_rows int, rows_shuffled long, min_votes int, window_votes int, phi double")
    return settings.withColumn("_plan", made("eps", "delta", "d")).select("*", "_plan.*").drop("_plan")


def plan_grid(spark: SparkSession, eps: Iterable[float] = (0.05, 0.1), delta: Iterable[float] = (0.01, 0.1), d: Iterable[int] = (5, 6, 10, 20), slots: int = 64) -> DataFrame:
    """The best plan of every combination."""
    return best_plans(spark.createDataFrame([(e, dl, k) for e in eps for dl in delta for k in d], "eps double, delta double, d int"), slots)


def synthetic(spark: SparkSession, n: int, long: bool = False, seed: int = 7) -> DataFrame:
    return synth_baskets(spark, n, seed=seed, **(LONG if long else SHORT))
