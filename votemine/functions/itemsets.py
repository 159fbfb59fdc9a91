"""Itemset expressions: canonical form, predicates, subsets, tagging, keys; all inside the JVM."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

def canon(items: Column) -> Column:
    """Sorted, distinct, without nulls."""
    return F.array_sort(F.array_distinct(F.filter(items, lambda x: x.isNotNull())))


def itemset_key(items: Column) -> Column:
    return F.array_join(F.array_sort(items), "|")


def tag_items(columns: list[str]) -> Column:
    """An array with an item `column:value` for each column that is not null."""
    return canon(F.array(*[F.concat(F.lit(f"{c}:"), F.col(c).cast("string")) for c in columns]))


def bin_item(column: str, width: float) -> Column:
    """`column:k` for values from k x width to (k+1) x width."""
    return F.concat(F.lit(f"{column}:"), F.floor(F.col(column) / F.lit(width)).cast("string"))


def contains_itemset(items: Column, wanted: Column) -> Column:
    return F.forall(wanted, lambda x: F.array_contains(items, x))


def is_subset(a: Column, b: Column) -> Column:
    return F.size(F.array_except(a, b)) == 0


def is_disjoint(a: Column, b: Column) -> Column:
    return ~F.arrays_overlap(a, b)


def itemset_size_between(items: Column, low: int, high: int) -> Column:
    return F.size(items).between(low, high)


def with_item(df: DataFrame, item: str) -> DataFrame:
    return df.where(F.array_contains("items", item))


def without_item(df: DataFrame, item: str) -> DataFrame:
    return df.where(~F.array_contains("items", item))


def subsets(items: Column, least: int = 1, most: int | None = None) -> Column:
    """All subsets with least..most items, each in the order of `items`."""
    empty = F.slice(F.array(items), 1, 0)
    start = F.concat(empty, F.array(F.slice(items, 1, 0)))
    short = (lambda s: F.size(s) < most) if most is not None else None

    def grow(acc: Column, x: Column) -> Column:
        base = F.filter(acc, short) if short else acc
        return F.concat(acc, F.transform(base, lambda s: F.array_append(s, x)))

    return F.filter(F.aggregate(items, start, grow), lambda s: F.size(s) >= least)


def sample_size_expr(eps: Column, d: Column, phi: Column) -> Column:
    """The itemset sample size as a SQL expression."""
    return F.ceil(2 / (eps * eps) * (d + F.log(1 / phi)) - 1e-9)


def vote_threshold_expr(n: Column, phi: Column, delta: Column) -> Column:
    good = n * (1 - phi)
    return good - F.sqrt(good * 2 * F.log(1 / delta))


def shortest_interval(values: Column, window: int) -> Column:
    """Struct(width, a, b) of the shortest interval that holds `window` of the sorted values; ties (to 9 places): the smallest a. Null for fewer values."""
    spread = F.transform(
        F.sequence(F.lit(0), F.size(values) - window),
        lambda i: F.struct(F.round(F.get(values, i + window - 1) - F.get(values, i), 9).alias("width"), F.get(values, i).alias("a"), F.get(values, i + window - 1).alias("b")),
    )
    return F.when(F.size(values) >= window, F.array_min(spread))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def shortest_vote_interval(values: pd.Series, window: pd.Series) -> list:
    """Grouped aggregate twin of shortest_interval, for SQL and cross-checks: [a, b], nulls if votes are too few."""
    v, k = sorted(values), int(window.iloc[0])
    best = min((v[i + k - 1] - v[i], v[i]) for i in range(len(v) - k + 1)) if len(v) >= k else (None, None)
    return [None, None] if best[1] is None else [best[1], best[1] + best[0]]


def with_subsets(df: DataFrame, most: int, column: str = "items") -> DataFrame:
    """A row for each subset of 1 to `most` items, as column `subset`."""
    return df.withColumn("subset", F.explode(subsets(F.array_sort(column), 1, most)))


def with_rules(df: DataFrame, column: str = "items") -> DataFrame:
    """A row for every way to cut an itemset into two parts, as columns `antecedent` and `consequent`."""
    made = df.withColumn("antecedent", F.explode(subsets(F.array_sort(column), 1))).where(F.size("antecedent") < F.size(column))
    return made.withColumn("consequent", F.array_except(F.array_sort(column), "antecedent"))


#: SQL functions over arrays: every subset of 1 to `most` items, and every cut of an itemset in two. Expressions, not Python.
SQL_FUNCTIONS = """
CREATE OR REPLACE TEMPORARY FUNCTION subsets_of(items ARRAY<STRING>, most INT) RETURNS ARRAY<ARRAY<STRING>>
RETURN filter(aggregate(array_sort(items), array(cast(array() AS ARRAY<STRING>)), (acc, x) -> concat(acc, transform(filter(acc, s -> size(s) < most), s -> array_append(s, x)))), s -> size(s) > 0);
CREATE OR REPLACE TEMPORARY FUNCTION rules_of(items ARRAY<STRING>) RETURNS ARRAY<STRUCT<antecedent: ARRAY<STRING>, consequent: ARRAY<STRING>>>
RETURN transform(filter(aggregate(array_sort(items), array(cast(array() AS ARRAY<STRING>)), (acc, x) -> concat(acc, transform(acc, s -> array_append(s, x)))), s -> size(s) > 0 AND size(s) < size(items)), s -> named_struct('antecedent', s, 'consequent', array_except(array_sort(items), s)))
"""


def register(spark) -> None:
    """Make the array and aggregate functions callable from SQL."""
    for made in SQL_FUNCTIONS.split(";"):
        spark.sql(made)
    spark.udf.register("shortest_vote_interval", shortest_vote_interval)


#: SQL text of the second stage over a view `local_itemsets(sample_id, items, cnt)`.
VOTE_SQL = """
SELECT items, (best.a + best.b) / 2 / {rows} AS freq_est, best.a / {rows} - {half} AS lo, best.b / {rows} + {half} AS hi, votes
FROM (
  SELECT items, votes, array_min(transform(sequence(1, votes - {window} + 1),
    i -> named_struct('width', v[i + {window} - 2] - v[i - 1], 'a', v[i - 1], 'b', v[i + {window} - 2]))) AS best
  FROM (SELECT items, count(*) AS votes, sort_array(collect_list(cnt)) AS v FROM local_itemsets GROUP BY items HAVING count(*) >= {votes}))
"""


def vote_sql(plan) -> str:
    return VOTE_SQL.format(rows=float(plan.sample_rows), half=plan.eps / 2, window=plan.window_votes, votes=plan.min_votes)
