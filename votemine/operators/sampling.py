"""N independent samples of exactly w transactions each, uniform, with replacement.

Rows are what is drawn, whatever their ids: null, repeated, negative or hash-valued ids change nothing.

`onepass` scans the input once and moves drawn rows only: every row is drawn a Poisson number of times for each sample at a
rate a little above w, and each sample then keeps w of its draws at random, which leaves exactly w uniform draws.
`partitioned` splits each sample's w over the input splits by their sizes, serially on the driver, and draws inside them: two
scans. `hashed` draws are pure functions of (seed, sample, draw) over rows numbered in the order of tid, so another engine can make
them too; it sorts the input by range. `poisson` is Spark's own sampling, whose sizes are w on average only; it is there for contrast.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.session import cut, moves_rows

#: Draw tables up to so many rows are broadcast; the plan states their number, so the bound is known beforehand.
BROADCAST_DRAWS = 4_000_000
#: Standard deviations of spare draws: a sample comes out short with a chance of some 1e-12.
SPARE = 7.0


class ShortSample(RuntimeError):
    """A sample got fewer draws than it needs: the universe given is larger than the input, or a chance of 1e-12 has come."""


def hashed_draws(spark, n_samples: int, rows: int, universe: int, seed: int) -> DataFrame:
    """sample_id, idx, mult: how often each of `universe` rows is drawn for each sample."""
    j = F.col("id")
    made = spark.range(n_samples * rows).select(
        F.floor(j / rows).cast("int").alias("sample_id"),
        (j % rows).alias("draw"),
    )
    digest = F.md5(F.concat_ws(":", F.lit(seed), F.col("sample_id"), F.col("draw")))
    idx = F.pmod(F.conv(F.substring(digest, 1, 15), 16, 10).cast("long"), F.lit(universe))
    return made.select("sample_id", idx.alias("idx")).groupBy("sample_id", "idx").agg(F.count("*").cast("int").alias("mult"))


def numbered(rows: DataFrame) -> tuple[DataFrame, int]:
    """`rows` with idx, dense numbers 0.. in the order of tid (nulls first) and then the other columns, and how many there are.

    One range exchange; equal rows are told apart by a random number, so that no run of them has to stay in one task.
    """
    order = ["tid", *[c for c in rows.columns if c != "tid"], "_salt"]
    placed = cut(rows.withColumn("_salt", F.rand(7)).repartitionByRange(*order).sortWithinPartitions(*order).drop("_salt").withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33)
    sizes = sorted((r["part"], r["n"]) for r in placed.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect())  # one row a partition
    starts = np.r_[0, np.cumsum([n for _, n in sizes])].tolist()
    offsets = rows.sparkSession.createDataFrame([(p, s) for (p, _), s in zip(sizes, starts, strict=False)], "_part long, _start long")
    made = placed.withColumn("_part", part).join(F.broadcast(offsets), "_part").withColumn("idx", F.col("_start") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)))
    return made.drop("_part", "_start", "_at"), starts[-1]


def _few(draws: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(draws) if rows <= BROADCAST_DRAWS else draws


def _schema(rows: DataFrame) -> str:
    return "sample_id int, mult int, " + ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields)


def _taken(batch: pa.RecordBatch, sample: np.ndarray, row: np.ndarray, mult: np.ndarray) -> pa.RecordBatch:
    rows = batch.take(pa.array(row))
    return pa.RecordBatch.from_arrays([pa.array(sample.astype(np.int32)), pa.array(mult.astype(np.int32)), *rows.columns], names=["sample_id", "mult", *rows.schema.names])


def one_pass_draws(rows: DataFrame, plan, seed: int = 1, universe: int | None = None) -> DataFrame:
    """Drawn in one scan: Poisson counts with a few spare draws, of which every sample keeps w at random."""
    n, w, samples = universe if universe is not None else rows.count(), plan.sample_rows, plan.n_samples
    if not n:
        return _nothing(rows)
    rate = (w + SPARE * math.sqrt(w) + SPARE**2) / n

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng([seed, TaskContext.get().partitionId()])
        for batch in batches:
            size = batch.num_rows
            if not size:
                continue
            drawn = rng.poisson(rate * size, samples)  # of a batch; dealt evenly over its rows
            cell = np.repeat(np.arange(samples), drawn) * size + rng.integers(0, size, drawn.sum())
            cell, mult = np.unique(cell, return_counts=True)
            if len(cell):
                yield _taken(batch, cell // size, cell % size, mult)

    def trim(table: pa.Table) -> pa.Table:
        mult, sample = table.column("mult").to_numpy().astype(np.int64), table.column("sample_id")[0].as_py()
        if mult.sum() < w:
            raise ShortSample(f"sample {sample} has {mult.sum()} of {w} draws")
        kept = np.random.default_rng([seed, sample, 1]).multivariate_hypergeometric(mult, w, method="marginals")
        return table.set_column(table.schema.get_field_index("mult"), "mult", pa.array(kept.astype(np.int32))).filter(pa.array(kept > 0))

    drawn = place(rows.mapInArrow(draw, _schema(rows)), samples)
    return cut(drawn.groupBy("sample_id").applyInArrow(trim, _schema(rows)))  # N x w rows, whatever the input


def partition_draws(rows: DataFrame, plan, seed: int = 1) -> DataFrame:
    """Exact sizes by quota: each sample's w is split over the input splits by their sizes, serially on the driver.

    Rows stay where they are. Splits must hold the same rows in both scans; an input that is shuffled on its way is stored first,
    and a split whose size has changed fails the job. Draws depend on the seed and on how the input is split.
    """
    rows = cut(rows) if moves_rows(rows) else rows
    sizes = {r["part"]: r["n"] for r in rows.groupBy(F.spark_partition_id().alias("part")).agg(F.count("*").alias("n")).collect()}  # one row a split
    if not sizes:
        return _nothing(rows)
    parts = sorted(sizes)
    share = np.array([sizes[p] for p in parts], dtype=float)
    quotas = np.random.default_rng(seed).multinomial(plan.sample_rows, share / share.sum(), size=plan.n_samples)
    shared = rows.sparkSession.sparkContext.broadcast({p: (sizes[p], quotas[:, i]) for i, p in enumerate(parts)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, base = TaskContext.get().partitionId(), 0
        size, quota = shared.value.get(part, (0, None))
        if size:
            rng = np.random.default_rng([seed, part])
            cell, mult = np.unique(np.concatenate([rng.integers(0, size, q) * plan.n_samples + s for s, q in enumerate(quota)]), return_counts=True)
        for batch in batches:
            if base + batch.num_rows > size:
                raise RuntimeError("a split has more rows than when it was counted: store the input first")
            lo, hi = (np.searchsorted(cell, x * plan.n_samples) for x in (base, base + batch.num_rows)) if size else (0, 0)
            if hi > lo:
                yield _taken(batch, cell[lo:hi] % plan.n_samples, cell[lo:hi] // plan.n_samples - base, mult[lo:hi])
            base += batch.num_rows
        if base != size:
            raise RuntimeError("a split has fewer rows than when it was counted: store the input first")

    return rows.mapInArrow(run, _schema(rows))


def _nothing(rows: DataFrame) -> DataFrame:
    return rows.limit(0).select(F.lit(0).alias("sample_id"), F.lit(1).alias("mult"), *rows.columns)


def draw_rows(rows: DataFrame, plan, seed: int = 1, mode: str = "onepass", universe: int | None = None) -> DataFrame:
    """sample_id, mult and the columns of `rows`; `universe`, their number if it is known, saves a count."""
    if mode == "onepass":
        return one_pass_draws(rows, plan, seed, universe)
    if mode == "partitioned":
        return partition_draws(rows, plan, seed)
    if mode == "hashed":
        placed, n = numbered(rows)
        if not n:
            return _nothing(rows)
        drawn = placed.join(_few(hashed_draws(rows.sparkSession, plan.n_samples, plan.sample_rows, n, seed), plan.rows_shuffled), "idx")
        return drawn.select("sample_id", "mult", *rows.columns)
    if mode == "poisson":
        n = universe if universe is not None else rows.count()
        times = F.explode(F.array(*[F.lit(i) for i in range(plan.n_samples)]))
        drawn = rows.withColumn("sample_id", times).sample(True, plan.sample_rows / max(n, 1), seed)
        return drawn.groupBy("sample_id", *rows.columns).agg(F.count("*").cast("int").alias("mult")).select("sample_id", "mult", *rows.columns)
    raise ValueError(f"unknown mode {mode}")


def draw_samples(tx: DataFrame, plan, seed: int = 1, mode: str = "onepass", universe: int | None = None) -> DataFrame:
    """sample_id, mult, tid, items for `tx(tid, items)`. Every row is a transaction: repeated and null ids are rows like any other."""
    return draw_rows(tx.select("tid", "items"), plan, seed, mode, universe)


def draw_then_build(long_rows: DataFrame, tid: str, item: str, ids: DataFrame, plan, seed: int = 1, universe: int | None = None, mode: str = "onepass") -> DataFrame:
    """Samples without building all transactions first: draw ids, keep their rows, group only those.

    `ids(tid)` lists the transactions (one row each, such as an order table); `long_rows` has a row for each item.
    The big grouping becomes a filter by a drawn-id table of known size and a grouping of the few rows left. An id without
    rows, and a null id, is an empty transaction.
    """
    drawn = cut(draw_rows(ids.select("tid"), plan, seed, mode, universe))
    kept = long_rows.select(F.col(tid).alias("tid"), F.col(item).alias("item")).where("item is not null").join(_few(drawn.select("tid").distinct(), plan.rows_shuffled), "tid", "left_semi")
    built = kept.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    empty = F.array().cast(built.schema["items"].dataType)
    return drawn.join(built, "tid", "left").select("sample_id", "mult", "tid", F.coalesce("items", empty).alias("items"))


def place(samples: DataFrame, n_samples: int) -> DataFrame:
    """One partition for each sample; a plain hash would pack several into one task."""
    return samples.repartitionById(n_samples, "sample_id")


def save_samples(samples: DataFrame, path: str) -> None:
    samples.write.partitionBy("sample_id").mode("overwrite").parquet(path)


def load_samples(spark, path: str) -> DataFrame:
    return spark.read.parquet(path).select(F.col("sample_id").cast("int"), "mult", "tid", "items")
