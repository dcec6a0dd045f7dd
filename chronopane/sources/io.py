"""Sources: pruned batch scans, file streams, replays in arrival order, and the arrival clock."""

from __future__ import annotations

from datetime import datetime, timedelta

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.micros import instant, micros

SECOND = 1_000_000


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A table; columns and filter reach the Parquet scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def load_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, text, parquet; avro where its module is there."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def kafka(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """A Kafka topic as a stream; needs Spark's Kafka connector on the class path and says so without it."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()


def rate(spark: SparkSession, rows_per_second: int, start_micros: int = 0) -> DataFrame:
    """Generated rows for soak tests: deterministic instants, one micro-batch a second."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_per_second).option("startTimestamp", start_micros // 1000).load()


def file_stream(spark: SparkSession, path: str, schema, per_round: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_round).parquet(path)


def arrival_delay(id_column: str = "event_id") -> Column:
    """Seconds between event and arrival: a fixed function of the id, in whole numbers.

    Of a hundred ids 80 come within 2 minutes, 15 within the hour, 4 within half a day and one after
    one to three days.
    """
    i = F.col(id_column)
    b, h = i * 7919 % 100, i % 1_000_003
    return F.when(b < 80, h * 104_729 % 120).when(b < 95, 120 + h * 1_299_709 % 3480).when(b < 99, 3600 + h * 15_485_863 % 39_600).otherwise(86_400 + h * 32_452_843 % 172_800)


def between(column: str, start: int, end: int) -> Column:
    """A range of instants [start, end) in microseconds as a plain comparison of a timestamp without time zone, which reaches the scan."""
    at = lambda t: F.lit(datetime(1970, 1, 1) + timedelta(microseconds=t)).cast("timestamp_ntz")
    return (F.col(column) >= at(start)) & (F.col(column) < at(end))


def events(spark: SparkSession, sf_dir: str, start: int | None = None, end: int | None = None) -> DataFrame:
    """The event stream as elements: ``event_id, user_id, event_type, cents, event_time, arrival_time``; a range of event time prunes the scan."""
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "event_type", "value", "ts"], between("ts", start, end) if start is not None else None)
    e = e.select("event_id", "user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("cents"), instant("ts").alias("event_time"))
    return e.withColumn("arrival_time", F.col("event_time") + arrival_delay() * SECOND)


def replay(df: DataFrame, period, out: str, arrival: str = "arrival_time") -> DataFrame:
    """Writes elements as one Parquet file per round of arrival, oldest first, for deterministic streams.

    Rounds without elements make no file. The write is one range exchange and one file per round;
    the returned frame lists the rounds.
    """
    size = micros(period)
    rounds = df.withColumn("round", F.floor(F.col(arrival) / size).cast("long"))
    spark = df.sparkSession
    n = max(1, rounds.select("round").distinct().count())
    # files keep the order of their rounds by name; a stream reads them by time, so they are copied in order
    stage = f"{out}/stage"
    rounds.repartitionByRange(n, "round").sortWithinPartitions("round", arrival).write.partitionBy("round").parquet(stage)
    hadoop = spark._jvm.org.apache.hadoop.fs
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    fs = hadoop.Path(out).getFileSystem(conf)
    fs.mkdirs(hadoop.Path(f"{out}/rounds"))
    listed = sorted((int(s.getPath().getName().split("=")[1]), s.getPath()) for s in fs.listStatus(hadoop.Path(stage)) if "=" in s.getPath().getName())
    stamp, files = 1_600_000_000_000, 0
    for k, (r, folder) in enumerate(listed):
        for j, s in enumerate(x for x in fs.listStatus(folder) if x.getPath().getName().endswith(".parquet")):
            to = hadoop.Path(f"{out}/rounds/{k:06d}-{j}.parquet")
            fs.rename(s.getPath(), to)
            fs.setTimes(to, stamp + 1000 * files, -1)
            files += 1
    fs.delete(hadoop.Path(stage), True)
    return spark.createDataFrame([(r,) for r, _ in listed], "round long")
