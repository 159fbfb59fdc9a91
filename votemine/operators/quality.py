"""Accuracy measures: does an answer keep its promise, and by how much."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.plans.params import at_least

ROUNDING = 1e-9


def paired(out: DataFrame, exact: DataFrame) -> DataFrame:
    """Answer and truth side by side; `exact` should reach down to theta - eps. Truth below that is null."""
    truth = exact.select("items", F.col("freq").alias("true_freq"), F.col("cnt").alias("true_cnt"))
    return out.join(truth, "items", "full_outer")


def check_itemsets(out: DataFrame, exact: DataFrame, theta: float, eps: float, eps2: float | None = None) -> DataFrame:
    """property, violations: the five properties of an (eps, eps2)-approximation."""
    e2 = eps2 if eps2 is not None else eps
    both = paired(out, exact)
    given, known = F.col("freq_est").isNotNull(), F.col("true_freq").isNotNull()
    tests = {
        "1_missed": ~given & (F.col("true_freq") >= theta - ROUNDING),
        "2_forbidden": given & (~known | (F.col("true_freq") < theta - eps - ROUNDING)),
        "3a_error": given & known & (F.abs(F.col("true_freq") - F.col("freq_est")) > e2 + ROUNDING),
        "3b_outside": given & known & ~((F.col("lo") <= F.col("true_freq") + ROUNDING) & (F.col("true_freq") <= F.col("hi") + ROUNDING) & F.col("freq_est").between(F.col("lo"), F.col("hi"))),
        "3c_width": given & (F.col("hi") - F.col("lo") > 2 * e2 + ROUNDING),
    }
    return _violations(both, tests)


def _violations(rows: DataFrame, tests: dict) -> DataFrame:
    one = rows.agg(*[F.count_if(c).alias(k) for k, c in tests.items()])
    return one.unpivot([], list(tests), "property", "violations")


def check_topk(out: DataFrame, exact: DataFrame, k: int, eps: float) -> DataFrame:
    """As check_itemsets with the k-th best true frequency for theta."""
    kth = exact.orderBy(F.desc("freq")).limit(k).agg(F.min("freq")).first()[0]
    return check_itemsets(out, exact, kth, eps)


def check_rules(out: DataFrame, exact: DataFrame, theta: float, gamma: float, eps: float, eps2: float | None = None) -> DataFrame:
    """property, violations for rules; `exact(antecedent, consequent, freq, conf)` should reach down to theta - eps, gamma - eps."""
    e2 = eps2 if eps2 is not None else eps
    truth = exact.select("antecedent", "consequent", F.col("freq").alias("true_freq"), F.col("conf").alias("true_conf"))
    both = out.join(truth, ["antecedent", "consequent"], "full_outer")
    given, known = F.col("freq_est").isNotNull(), F.col("true_freq").isNotNull()
    inside = lambda lo, v, hi: (F.col(lo) <= F.col(v) + ROUNDING) & (F.col(v) <= F.col(hi) + ROUNDING)
    tests = {
        "1_missed": ~given & (F.col("true_freq") >= theta - ROUNDING) & (F.col("true_conf") >= gamma - ROUNDING),
        "2_rare": given & (~known | (F.col("true_freq") < theta - eps - ROUNDING)),
        "3_frequency": given & known & ((F.abs(F.col("true_freq") - F.col("freq_est")) > e2 + ROUNDING) | ~inside("f_lo", "true_freq", "f_hi") | (F.col("f_hi") - F.col("f_lo") > 2 * e2 + ROUNDING)),
        "4_weak": given & (~known | (F.col("true_conf") < gamma - eps - ROUNDING)),
        "5_confidence": given & known & ((F.abs(F.col("true_conf") - F.col("conf_est")) > e2 + ROUNDING) | ~inside("c_lo", "true_conf", "c_hi") | (F.col("c_hi") - F.col("c_lo") > 2 * e2 + ROUNDING)),
    }
    return _violations(both, tests)


def false_positives(out: DataFrame, exact: DataFrame, theta: float, eps: float, rows: int) -> DataFrame:
    """One row: real itemsets, missed, allowed false positives, how many are allowed at most, forbidden ones."""
    hit, band = at_least(theta, rows), at_least(theta - eps, rows)
    both = paired(out, exact)
    given = F.col("freq_est").isNotNull()
    count = F.coalesce(F.col("true_cnt"), F.lit(0))
    made = both.agg(
        F.count_if(count >= hit).alias("real_fi"), F.count_if((count >= hit) & ~given).alias("missed"),
        F.count_if(given & (count >= band) & (count < hit)).alias("afp"), F.count_if((count >= band) & (count < hit)).alias("max_afp"),
        F.count_if(given & (count < band)).alias("forbidden"),
    )
    return made.select(F.lit(theta).alias("theta"), "*", F.when(F.col("max_afp") > 0, F.col("afp") / F.col("max_afp")).alias("afp_share"))


def _six(value, prefix: str) -> list:
    return [
        F.min(value).alias(f"{prefix}_min"), F.percentile(value, F.lit(0.25)).alias(f"{prefix}_q1"), F.percentile(value, F.lit(0.5)).alias(f"{prefix}_median"),
        F.percentile(value, F.lit(0.75)).alias(f"{prefix}_q3"), F.max(value).alias(f"{prefix}_max"), F.avg(value).alias(f"{prefix}_mean"),
    ]


def frequency_error(out: DataFrame, exact: DataFrame) -> DataFrame:
    """Six-number summary of the absolute frequency errors of the answer."""
    both = paired(out, exact).where("freq_est is not null and true_freq is not null")
    return both.agg(F.count("*").alias("itemsets"), *_six(F.abs(F.col("freq_est") - F.col("true_freq")), "err"))


def interval_width(out: DataFrame, eps: float) -> DataFrame:
    """Six-number summary of the interval widths and how many pass 2 eps."""
    width = F.col("hi") - F.col("lo")
    return out.agg(F.count("*").alias("itemsets"), *_six(width, "width"), F.count_if(width > 2 * eps + ROUNDING).alias("too_wide"))


def confidence_error(out: DataFrame, exact: DataFrame) -> DataFrame:
    both = out.join(exact.select("antecedent", "consequent", F.col("conf").alias("true_conf")), ["antecedent", "consequent"])
    return both.agg(F.count("*").alias("rules"), *_six(F.abs(F.col("conf_est") - F.col("true_conf")), "err"), *_six(F.col("c_hi") - F.col("c_lo"), "width"))


def coverage(out: DataFrame, exact: DataFrame) -> DataFrame:
    """Answers, and how many intervals hold the truth and the estimate."""
    both = paired(out, exact).where("freq_est is not null and true_freq is not null")
    holds = (F.col("lo") <= F.col("true_freq") + ROUNDING) & (F.col("true_freq") <= F.col("hi") + ROUNDING) & F.col("freq_est").between(F.col("lo"), F.col("hi"))
    return both.agg(F.count("*").alias("itemsets"), F.count_if(holds).alias("covered"))


def vote_margins(out: DataFrame, plan) -> DataFrame:
    return out.select("items", "votes", F.lit(plan.min_votes).alias("min_votes"), (F.col("votes") - plan.min_votes).alias("margin"))
