"""Lineage cuts and size checks for iterative plans."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def _ensure_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder. Only where spark.checkpoint.dir is unset in local mode a temporary one is made."""
    sc = spark.sparkContext
    found = sc._jsc.sc().getCheckpointDir()
    if not found.isDefined():
        shared = sc.getConf().get("spark.checkpoint.dir")
        if shared is None and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="orbitguard-"))
        found = sc._jsc.sc().getCheckpointDir()
    return found.get()


def checkpointed(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder: later stages do not depend on executors that computed it."""
    _ensure_folder(df.sparkSession)
    return df.checkpoint()


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder under the shared checkpoint folder, for tables that an operator writes and reads again."""
    return f"{_ensure_folder(spark)}/{name}-{uuid.uuid4().hex}"


def partitions_for(df: DataFrame, mb: int = 16) -> int:
    """Shuffle partitions for a table: what the session says, and more if the optimizer's size estimate asks for it."""
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return least if size >= 1 << 58 else max(least, size // (mb << 20))


def broadcast_if_small(df: DataFrame, most_rows: int, rows: int | None = None) -> DataFrame:
    """A broadcast hint behind a count; beyond the bound the join shuffles. df should be checkpointed."""
    return F.broadcast(df) if (df.count() if rows is None else rows) <= most_rows else df


def tabled(df: DataFrame, name: str, **options) -> DataFrame:
    """The table written to the shared folder as Parquet and read again: a smaller lineage cut than a checkpoint."""
    path = shared_folder(df.sparkSession, name)
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Rows up to which a running sum is one window; beyond it the sum runs in two levels over a range sort.
WINDOW_ROWS = 500_000


def running_sum_by(df: DataFrame, keys: list[str], order: list, weight: Column, name: str, window_rows: int = WINDOW_ROWS) -> DataFrame:
    """df with name: the sum of weight over the rows before each, in a total order within equal keys.

    Large tables are range sorted by keys and order; every partition is summed apart and starts from the sums of the
    partitions before it, so that neither a key nor the whole table has to meet in one task. Names that start with _sum_ are taken.
    """
    rows = checkpointed(df.withColumn("_sum_w", weight))
    zero = F.lit(0)
    if rows.count() <= window_rows:
        before = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        return rows.withColumn(name, F.coalesce(F.sum("_sum_w").over(before), zero)).drop("_sum_w")
    rows = checkpointed(rows.orderBy(*keys, *order)).withColumn("_sum_at", F.monotonically_increasing_id())
    rows = rows.withColumn("_sum_part", F.shiftrightunsigned("_sum_at", 33))
    sums = checkpointed(rows.groupBy(*keys, "_sum_part").agg(F.sum("_sum_w").alias("_sum_s")))
    earlier = Window.partitionBy(*keys).orderBy("_sum_part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*keys, "_sum_part", F.coalesce(F.sum("_sum_s").over(earlier), zero).alias("_sum_before"))
    inside = Window.partitionBy("_sum_part", *keys).orderBy("_sum_at").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("_sum_in", F.coalesce(F.sum("_sum_w").over(inside), zero)).join(broadcast_if_small(sums, 1_000_000), [*keys, "_sum_part"])
    return rows.withColumn(name, F.col("_sum_before") + F.col("_sum_in")).drop("_sum_w", "_sum_at", "_sum_part", "_sum_before", "_sum_in")


def dense_rank_by(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """Rows numbered 0 .. n-1 in a total order: a range sort, then each partition's rows behind those of the ones before."""
    rows = checkpointed(df.orderBy(*order)).withColumn("_at", F.monotonically_increasing_id())
    part = F.shiftrightunsigned("_at", 33)
    sizes = checkpointed(rows.groupBy(part.alias("_part")).agg(F.count("*").alias("_n")))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    rows = rows.withColumn("_part", part).join(broadcast_if_small(sizes, 1_000_000), "_part")
    return rows.withColumn(name, (F.col("_before") + F.col("_at").bitwiseAND((1 << 33) - 1)).cast("long")).drop("_part", "_before", "_at")
