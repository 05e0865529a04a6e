"""Storage in curve order: sorted files, pages, and what a query touches of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from curvewright.operators.sizes import ranges_for
from curvewright.plans.ranges import MAX_FILTER_RANGES, range_query_batch
from curvewright.session import materialize, scratch_path


def write_clustered(df: DataFrame, value: str, path: str, partitions: int | None = None, rows_per_file: int = 0, salt: list[str] | None = None) -> None:
    """Writes ``df`` ranged and sorted by the value, so that files' statistics are its pages.

    ``salt`` columns follow the value in the ranging, so that one crowded cell can be shared by many tasks.
    """
    dealt = df.repartitionByRange(partitions or ranges_for(df), value, *(salt or ())).sortWithinPartitions(value, *(salt or ()))
    dealt.write.mode("overwrite").option("maxRecordsPerFile", rows_per_file).parquet(path)


def clustered(df: DataFrame, value: str, partitions: int | None = None, salt: list[str] | None = None) -> DataFrame:
    """A scratch table in value order, read back."""
    path = scratch_path(df.sparkSession, "clustered")
    write_clustered(df, value, path, partitions, salt=salt)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clustered_table(df: DataFrame, value: str, name: str, buckets: int, keys: list[str]) -> DataFrame:
    """A catalog table bucketed and sorted by ``keys``, so that joins on them need no exchange; files keep value order within a bucket."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, *keys).sortBy(*keys, value).saveAsTable(name)
    return df.sparkSession.table(name)


def file_stats(store: DataFrame, value: str) -> DataFrame:
    """Rows, least and greatest value by file: what the scan's statistics let a query skip."""
    return store.groupBy(F.col("_metadata.file_path").alias("file")).agg(F.count("*").alias("n"), F.min(value).alias("lo"), F.max(value).alias("hi"))


def overlapping_files(store: DataFrame, value: str) -> DataFrame:
    """``files``, and how many ``overlap`` the one before in value order; none do in a clustered store without ties between files."""
    w = Window.orderBy("lo", "hi")  # one row for each file
    marked = file_stats(store, value).withColumn("upto", F.max("hi").over(w.rowsBetween(Window.unboundedPreceding, -1)))
    return marked.agg(F.count("*").alias("files"), F.count_if(F.col("upto") > F.col("lo")).alias("overlap"))


def global_rank(df: DataFrame, order: list[str], partitions: int | None = None, name: str = "rank") -> DataFrame:
    """Adds each row's place in a total order from 0, without a partition that holds all rows.

    Rows are ranged once and written with their partition; partition sizes give offsets, local numbers the rest.
    """
    dealt = materialize(df.repartitionByRange(partitions or ranges_for(df), *order).withColumn("__p", F.spark_partition_id()), "ranged")
    sizes = dealt.groupBy("__p").agg(F.count("*").alias("__n"))
    before = sizes.select("__p", (F.sum("__n").over(Window.orderBy("__p")) - F.col("__n")).alias("__before"))
    local = F.row_number().over(Window.partitionBy("__p").orderBy(*order))
    return dealt.withColumn("__i", local).join(before, "__p").withColumn(name, (F.col("__before") + F.col("__i") - 1).cast("long")).drop("__p", "__i", "__before")


def paged(df: DataFrame, value: str, keys: list[str], capacity: int) -> DataFrame:
    """Adds ``rank`` in (value, key) order and ``page_id``, the page of so many rows that it is on."""
    return global_rank(df, [value, *keys]).withColumn("page_id", F.floor(F.col("rank") / capacity).cast("long"))


def pages_touched(df: DataFrame, spec, boxes: list[tuple], value: str, keys: list[str], capacity: int) -> DataFrame:
    """``qid``, rows found and distinct pages read, for each box that finds any."""
    found = range_query_batch(paged(df, value, keys, capacity), spec, boxes, value)
    return found.groupBy("qid").agg(F.count("*").alias("n_rows"), F.count_distinct("page_id").alias("pages"))


def workload(df: DataFrame, spec, cols: list[str], boxes: list[tuple], value: str, keys: list[str], capacity: int, max_ranges: int = MAX_FILTER_RANGES) -> DataFrame:
    """For each box that finds any rows: how many, the ``pages`` they are on, and their ``runs`` in stored order."""
    found = range_query_batch(paged(df, value, keys, capacity), spec, boxes, value, cols, max_ranges)
    w = Window.partitionBy("qid").orderBy("rank")
    marked = found.select("qid", "page_id", (F.col("rank") - F.lag("rank").over(w)).alias("dr"))
    return marked.groupBy("qid").agg(F.count("*").alias("n_rows"), F.count_distinct("page_id").alias("pages"), F.count_if(F.col("dr").isNull() | (F.col("dr") > 1)).alias("runs"))


def data_clusters(df: DataFrame, spec, boxes: list[tuple], value: str, keys: list[str]) -> DataFrame:
    """Runs of stored points in each box: by value (gaps in the values part them) and by rank (stored points between do)."""
    stored = global_rank(df, [value, *keys])
    found = range_query_batch(stored, spec, boxes, value)
    w = Window.partitionBy("qid").orderBy("rank")
    marked = found.select("qid", (F.col(value) - F.lag(value).over(w)).alias("dv"), (F.col("rank") - F.lag("rank").over(w)).alias("dr"))
    return marked.groupBy("qid").agg(F.count("*").alias("n_rows"), F.count_if(F.col("dv").isNull() | (F.col("dv") > 1)).alias("runs_by_value"), F.count_if(F.col("dr").isNull() | (F.col("dr") > 1)).alias("runs_by_rank"))


def cell_counts(df: DataFrame, spec, value: str, level: int) -> DataFrame:
    """Rows by aligned sub-cube of side ``2 ** level``, named by its value prefix."""
    return df.groupBy(F.shiftright(value, level * spec.k).alias("prefix")).agg(F.count("*").alias("n"))


def linearize(df: DataFrame, value: str, block_bits: int) -> DataFrame:
    """A sparse k-d array of counts as blocks: each an ordered array of (value, count) of one curve stretch."""
    counts = df.groupBy(value).agg(F.count("*").alias("n"))
    return counts.groupBy(F.shiftright(value, block_bits).alias("block")).agg(F.array_sort(F.collect_list(F.struct(F.col(value).alias("v"), "n"))).alias("cells"))


def restore(blocks: DataFrame) -> DataFrame:
    return blocks.select(F.inline("cells"))
