"""Session helpers shared by the library (never changes settings fixed at start)."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the shared folder the cluster names; make one only in local mode, where driver and executors are one process."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="votemine-ckpt-"))


def moves_rows(df: DataFrame) -> bool:
    """True if the plan shuffles on the way: its partitions may then hold other rows, or the same in another order, when it runs again."""
    return bool(re.search(r"(?<!Broadcast)Exchange", df._jdf.queryExecution().executedPlan().toString()))


def cut(df: DataFrame, compact: bool = False) -> DataFrame:
    """Materialise a plan in the shared checkpoint folder; lost executors do not lose it.

    With `compact`, results that are small against their number of partitions are written as a few files a core.
    """
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    return (df.coalesce(2 * spark.sparkContext.defaultParallelism) if compact else df).checkpoint(eager=True)


def stored(df: DataFrame, files: int | None = None) -> DataFrame:
    """As cut, by a table of up to `files` files in the same folder. Its size is known again: a checkpoint keeps the estimate of
    its plan, and in a loop of joins estimates multiply until planning them takes longer than running them."""
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    path = f"{spark.sparkContext.getCheckpointDir().rstrip('/')}/table-{uuid.uuid4().hex}"
    df.coalesce(min(files or 1 << 30, 2 * spark.sparkContext.defaultParallelism)).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
