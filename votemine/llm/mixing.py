"""Mixing sources to target weights by subset-sum budget fitting.

Documents are counted by exact length in each source (pre-aggregated; the histogram is bounded
by the number of different lengths). For each source one function fits the copies to take
of every length: a proportional share of each length first, then long lengths that still fit,
then a bounded-knapsack table over the last `table_words` words. Inside a length, documents
are taken in seeded order; the order is cut into `slots`, each ranked by itself behind the counts of
those before it, so that no length of a source is ranked in one task.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from votemine.llm.common import cut, text_batches, word_count


def targets(sizes: list[tuple[str | None, int]], weights: tuple[float, ...], budget: float, most: float) -> dict[str | None, float]:
    """Words wanted of each source: shares of the budget by weight, never above most x size.

    Sources are ordered by code point, null last; weights repeat. What a source cannot take is
    reshared by weight among the others until none is above its limit.
    """
    order = sorted(sizes, key=lambda s: (s[0] is None, s[0] or ""))
    weight = {name: float(weights[i % len(weights)]) for i, (name, _) in enumerate(order)}
    limit = {name: most * size for name, size in order}
    done: dict[str | None, float] = {}
    left, open_ = float(budget), [name for name, _ in order]
    while open_:
        total = sum(weight[s] for s in open_)
        over = [s for s in open_ if left * weight[s] / total > limit[s]]
        if not over:
            done |= {s: left * weight[s] / total for s in open_}
            break
        done |= {s: limit[s] for s in over}
        left = max(0.0, left - sum(limit[s] for s in over))
        open_ = [s for s in open_ if s not in done]
    return done


def knapsack(lengths: list[int], counts: list[int], budget: int) -> list[int]:
    """Copies of each length whose sum is as near to `budget` from below as can be (bounded knapsack).

    Reachable sums are bits of one integer; for each sum the binary part of a count that first reached it is kept, so the choice
    can be read back from one table of `budget` entries, whatever the number of lengths.
    """
    full, reach, steps = (1 << (budget + 1)) - 1, 1, [(0, 0)]
    reached_by = np.zeros(budget + 1, dtype=np.int64)
    for i, (n, c) in enumerate(zip(lengths, counts, strict=True)):
        part, c = 1, min(c, budget // n) if n else 0
        while c > 0 and not reach >> budget & 1:
            take = min(part, c)
            new = (reach << (n * take)) & full & ~reach
            if new:
                bits = np.unpackbits(np.frombuffer(new.to_bytes(budget // 8 + 1, "little"), dtype=np.uint8), bitorder="little")
                reached_by[np.flatnonzero(bits)] = len(steps)
                steps.append((i, take))
                reach |= new
            c -= take
            part *= 2
    at, out = reach.bit_length() - 1, [0] * len(lengths)
    while at:
        i, take = steps[reached_by[at]]
        out[i] += take
        at -= take * lengths[i]
    return out


def fit(lengths: list[int], counts: list[int], budget: int, table_words: int = 1 << 16) -> list[int]:
    """Documents of each length to take, each at most once, with a sum near `budget` and never above it.

    A proportional share of each length first, then long lengths down to the last `table_words` words, then the table over all
    lengths. Where documents are so long that more than that is left, the table counts in units of several words.
    """
    total = sum(n * c for n, c in zip(lengths, counts, strict=True))
    if budget >= total:
        return list(counts)
    share = budget / total if total else 0.0
    take = [int(c * share) if n else 0 for n, c in zip(lengths, counts, strict=True)]
    rest = budget - sum(n * k for n, k in zip(lengths, take, strict=True))
    by_length = sorted((i for i, n in enumerate(lengths) if n), key=lambda i: -lengths[i])
    for i in by_length:
        if rest <= table_words:
            break
        k = min(counts[i] - take[i], (rest - table_words // 2) // lengths[i])
        if k > 0:
            take[i] += k
            rest -= k * lengths[i]
    unit = max(1, -(-rest // table_words))
    free = [i for i in by_length if counts[i] > take[i] and lengths[i] <= rest]
    for i, k in zip(free, knapsack([-(-lengths[i] // unit) for i in free], [counts[i] - take[i] for i in free], rest // unit), strict=True):
        take[i] += k
    return take


def mix(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), share: float = 1.5, most: int = 2, seed: int = 42, slots: int = 64) -> DataFrame:
    """doc_id, size, source_size, target, taken for every row of `docs(doc_id, text, source)`.

    Size is the number of ASCII-space-separated words; null and empty texts have size 0 and are
    never taken. A null source is a source of its own. `taken` is 0, size, or more whole copies up
    to most x size. Equal rows are interchangeable; reruns agree. Empty table: empty result. All
    other columns are ignored. The list of sources (not of documents) is held by the driver.
    """
    text_batches(docs.sparkSession)
    sized = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")))  # texts are read once
    histogram = sized.groupBy("source", "size").agg(F.count("*").alias("docs"))
    per_source = [(r["source"], r["words"]) for r in histogram.groupBy("source").agg(F.sum(F.col("size") * F.col("docs")).alias("words")).collect()]
    spark = docs.sparkSession
    wanted = targets(per_source, weights, share * sum(n for _, n in per_source), float(most))
    plan = spark.createDataFrame([(s, n, float(wanted[s])) for s, n in per_source], "source string, source_size long, target double")

    def fit_source(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("size")
        lengths, counts = [int(x) for x in rows["size"]], [int(x) for x in rows["docs"]]
        words, budget = int(rows["source_size"].iloc[0]), round(float(rows["target"].iloc[0]))
        rounds = min(budget // words, most) if words else 0
        more = fit(lengths, counts, budget - rounds * words) if rounds < most and words else [0] * len(lengths)
        return pd.DataFrame({"key": rows["key"], "size": rows["size"], "docs": rows["docs"], "rounds": rounds, "more": more})

    source_key = F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n"))
    plan = F.broadcast(plan.withColumn("key", source_key))
    fitted = cut(
        histogram.withColumn("key", source_key).join(plan.select("key", "source_size", "target"), "key")
        .groupBy("key").applyInPandas(fit_source, "key string, size long, docs long, rounds long, more long"),
        compact=True,
    )
    slotted = sized.withColumn("key", source_key).withColumn("draw", F.xxhash64(F.lit(seed), F.col("doc_id"))).withColumn("slot", F.pmod(F.col("draw"), F.lit(slots)))
    in_length = Window.partitionBy("key", "size").orderBy("slot")
    per_slot = (
        slotted.groupBy("key", "size", "slot").agg(F.count("*").alias("here"))
        .withColumn("ahead", F.sum("here").over(in_length) - F.col("here"))
        .join(fitted, ["key", "size"]).select("key", "size", "slot", "rounds", (F.col("more") - F.col("ahead")).alias("more_here"))
    )
    in_slot = Window.partitionBy("key", "size", "slot").orderBy("draw", "doc_id")
    taken = (
        slotted.join(per_slot, ["key", "size", "slot"]).withColumn("place", F.row_number().over(in_slot))
        .select("doc_id", "key", "size", (F.col("rounds") + F.when(F.col("place") <= F.col("more_here"), 1).otherwise(0)).alias("copies"))
    )
    return taken.join(plan, "key").select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def mix_rows(docs: DataFrame, **options: object) -> DataFrame:
    """The rows of `docs` with size, source_size, target and taken added (columns of these names in docs give way).

    Needs a doc_id that tells rows apart, as after near-duplicate removal; of rows that share one, each takes
    what the least of them takes. Rows with a null doc_id take nothing.
    """
    mixed = mix(docs, **options).where("doc_id is not null").groupBy("doc_id", "size").agg(F.max("source_size").alias("source_size"), F.max("target").alias("target"), F.min("taken").alias("taken"))
    added = ["size", "source_size", "target", "taken"]
    kept = docs.select(*[docs[c] for c in docs.columns if c not in added]).withColumn("size", word_count(F.col("text")))
    return kept.join(mixed, ["doc_id", "size"]).select(*[c for c in docs.columns if c not in added], *added)
