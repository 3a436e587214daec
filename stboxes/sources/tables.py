"""Readers and writers of the given tables and of box tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = {
    "region": "r_regionkey bigint, r_name string",
    "nation": "n_nationkey bigint, n_name string, n_regionkey bigint",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
#: Boxes and cells: half-open in time, closed in space.
BOX = "object_id bigint, piece_no int, t0 int, t1 int, x_lo bigint, x_hi bigint, y_lo bigint, y_hi bigint"
CELL = BOX.replace("piece_no", "cell_no")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table by its Parquet schema."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_boxes(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """A box table in csv, json, orc or parquet, with the declared schema."""
    return spark.read.format(fmt).schema(BOX).load(path)


def write_boxes(boxes: DataFrame, path: str, slab: int = 32, fmt: str = "parquet") -> None:
    """Boxes by time slab of their start, sorted inside files by place, so that file statistics prune."""
    slabs = boxes.withColumn("slab", F.expr(f"t0 div {slab}"))
    dealt = slabs.repartition("slab", F.pmod(F.hash("object_id"), F.lit(8))) if fmt == "parquet" else slabs
    dealt.sortWithinPartitions("slab", "x_lo", "y_lo", "t0").write.partitionBy("slab").format(fmt).mode("overwrite").save(path)


def write_cells_bucketed(cells: DataFrame, name: str, buckets: int = 16) -> None:
    """Cells as a bucketed table, so that later joins and windows on the object need no shuffle."""
    cells.write.bucketBy(buckets, "object_id").sortBy("object_id", "cell_no").mode("overwrite").format("parquet").saveAsTable(name)


def replay_stream(spark: SparkSession, path: str) -> DataFrame:
    """The events as a stream of files, with a timestamp that watermarks accept."""
    stream = spark.readStream.schema(TABLES["events"]).option("maxFilesPerTrigger", 1).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))
