"""Declared schemas, readers and sinks, and tables that cut a plan's lineage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

SCHEMAS = {
    "documents": "doc_id BIGINT, text STRING, lang STRING, source STRING, n_chars BIGINT",
    "labels": "doc_id BIGINT, quality INT, toxic INT",
    "pages": "page_id BIGINT, url STRING, html STRING",
    "benchmark": "item_id BIGINT, text STRING",
    "conversations": "conv_id BIGINT, turn BIGINT, role STRING, text STRING",
}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

_own_dir: dict[str, str] = {}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_all(spark: SparkSession, sf_dir: str, prefix: str = "") -> None:
    """Every table as a temporary view."""
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(prefix + name)


def read_jsonl(spark: SparkSession, path: str, name: str) -> DataFrame:
    return spark.read.schema(SCHEMAS[name]).json(path)


def read_csv(spark: SparkSession, path: str, name: str) -> DataFrame:
    return spark.read.schema(SCHEMAS[name]).option("header", True).option("multiLine", True).option("escape", '"').csv(path)


def read_html_files(spark: SparkSession, glob: str) -> DataFrame:
    """(url, html) of whole files."""
    return spark.read.format("binaryFile").load(glob).selectExpr("path AS url", "decode(content, 'UTF-8') AS html")


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def write_trace(trace: DataFrame, path: str) -> None:
    """A crawl's trace, partitioned by crawl and round."""
    trace.write.mode("overwrite").partitionBy("crawl", "round").parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A managed table bucketed and sorted by its key, so that later joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; in a local session without one, a temporary folder."""
    if found := spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dir:
        _own_dir[app] = "file://" + tempfile.mkdtemp(prefix="goodcrawl-")
    return _own_dir[app]


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read back: a version that survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/goodcrawl/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._stored_at = path
    return back


def together(parts: list[DataFrame]) -> DataFrame:
    """Stored tables of one shape as one scan."""
    return parts[0].sparkSession.read.schema(parts[0].schema).parquet(*[p._stored_at for p in parts])
