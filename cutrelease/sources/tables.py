"""Sources and sinks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..taxonomy import Taxonomy

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_tree(spark: SparkSession, path: str, attr: str, form: str = "csv") -> Taxonomy:
    """A tree from a file of child, parent rows (csv with a header, or json); the root's parent is empty."""
    schema = "child string, parent string"
    rows = spark.read.schema(schema).option("header", True).csv(path) if form == "csv" else spark.read.schema(schema).json(path)
    return Taxonomy.from_edges(rows, attr)


def write_release(published: DataFrame, path: str, form: str = "parquet", partition_by: str | None = None) -> None:
    """The release as Parquet or csv, perhaps in folders of one coarse label."""
    writer = published.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(partition_by)
    writer.option("header", True).csv(path) if form == "csv" else writer.parquet(path)


def write_cells(cells: DataFrame, path: str, tree: Taxonomy, attribute: int) -> None:
    """Cells in folders of the first attribute level, so that work on one node reads its files only."""
    top = tree.leaf_labels(tree.level_cut(1))
    cells.withColumn("top", F.element_at(F.array(*(F.lit(x) for x in top)), F.col(f"leaf_{attribute + 1}") + 1)).write.mode("overwrite").partitionBy("top").parquet(path)


def event_stream(spark: SparkSession, folder: str, files: str = "events*.parquet", files_per_trigger: int = 1) -> DataFrame:
    """`events` files of a folder as a stream, with a zoned event time that watermarks accept."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", files).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def work_folder(spark: SparkSession, name: str) -> str:
    """A new folder below the one that the cluster's machines share (spark.checkpoint.dir); only a local session without
    one gets a folder of its own."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if base is None:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        base = tempfile.mkdtemp(prefix="work-")
    return f"{base}/{name}-{uuid.uuid4().hex}"
