"""Reading the given tables and writing traces."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


#: Text formats cut times to millis unless told otherwise.
MICROS = {"timestampFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"}


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    found = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return found.select(*columns) if columns else found


def shared_folder(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; where it is unset, one of ours on a single machine, and an error on a cluster."""
    context = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not found:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        found = tempfile.mkdtemp(prefix="offmeter-shared-")
    if not context.getCheckpointDir():
        context.setCheckpointDir(found)
    return found.rstrip("/")


def scratch(spark: SparkSession, tag: str) -> str:
    return f"{shared_folder(spark)}/offmeter-{tag}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and forget the lineage."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def round_trip(df: DataFrame, fmt: str, path: str | None = None) -> DataFrame:
    """Write in one of parquet, orc, csv, json or text (one JSON string a line) and read back under the same schema."""
    spark, path = df.sparkSession, path or scratch(df.sparkSession, fmt)
    if fmt == "text":
        df.select(F.to_json(F.struct(*df.columns), MICROS).alias("value")).write.text(path)
        return spark.read.text(path).select(F.from_json("value", df.schema, MICROS).alias("r")).select("r.*")
    options = MICROS if fmt in ("csv", "json") else {}
    df.write.format(fmt).options(**options).save(path)
    return spark.read.schema(df.schema).format(fmt).options(**options).load(path)


def write_trace(df: DataFrame, path: str, by: tuple[str, str] = ("day", "bucket"), buckets: int = 16) -> DataFrame:
    """A trace by day and taxi bucket, so that a day or a taxi prunes the scan; what was written."""
    keyed = df.withColumns({by[0]: F.date_format("t", "yyyy-MM-dd"), by[1]: F.pmod(F.col("taxi_id"), F.lit(buckets)).cast("int")})
    keyed.repartition(*by).sortWithinPartitions("taxi_id", "t").write.partitionBy(*by).mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(T.StructType([f for f in keyed.schema.fields])).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int = 16) -> DataFrame:
    """A table bucketed and sorted by taxi: later windows and joins by taxi need no exchange."""
    df.write.bucketBy(buckets, "taxi_id").sortBy("taxi_id", "t").mode("overwrite").saveAsTable(table)
    return df.sparkSession.table(table)
