"""Ticket exports in other formats, and sinks of results."""

from __future__ import annotations

from datetime import date, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: What an export holds; no schema is inferred.
EXPORT = T.StructType([
    T.StructField("ticket_id", T.StringType()),
    T.StructField("opened_at", T.TimestampType()),
    T.StructField("origin", T.StringType()),
    T.StructField("severity", T.StringType()),
    T.StructField("description", T.StringType()),
])
BAD = "bad_record"
STAMP = "yyyy-MM-dd'T'HH:mm:ss[.SSSSSS][.SSS][XXX]"


def read_export(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """csv, json, orc, parquet or text; malformed csv and json rows come with their text in bad_record."""
    if kind == "text":
        return spark.read.text(path).select(F.col("value").alias("description"))
    reader = spark.read
    if kind in ("csv", "json"):
        schema = T.StructType([*EXPORT.fields, T.StructField(BAD, T.StringType())])
        reader = reader.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", BAD)
        reader = reader.option("timestampFormat", STAMP)
        if kind == "csv":
            reader = reader.option("header", True).option("multiLine", True).option("escape", '"')
        return reader.format(kind).load(path)
    return reader.schema(EXPORT).format(kind).load(path)


def jdbc_options(url: str, table: str, key: str, low: int, high: int, parts: int) -> dict[str, str]:
    """Options of a JDBC read that splits a key range over tasks."""
    if parts < 1 or high < low:
        raise ValueError("a JDBC read needs a range and at least one part")
    return {
        "url": url, "dbtable": table, "partitionColumn": key, "lowerBound": str(low), "upperBound": str(high),
        "numPartitions": str(parts), "fetchsize": "10000", "pushDownPredicate": "true",
    }


def write_issues(issues: DataFrame, path: str) -> None:
    """Issue table as Parquet by feed and day, a file for each day and task at most."""
    issues.withColumn("opened_date", F.to_date("opened_at")).repartition("feed", "opened_date").write.partitionBy("feed", "opened_date").mode("overwrite").parquet(path)


def write_bucketed(desc: DataFrame, name: str, buckets: int = 64) -> None:
    """Descriptions as a table bucketed and sorted by desc_id, so later joins on it need no shuffle."""
    desc.write.bucketBy(buckets, "desc_id").sortBy("desc_id").mode("overwrite").saveAsTable(name)


def archive_source(spark: SparkSession) -> str:
    """Register the Python data source `ticket_days`: one JSON-lines file a day below `path`, a partition each."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Days(DataSource):
        @classmethod
        def name(cls) -> str:
            return "ticket_days"

        def schema(self) -> str:
            return "ticket_id string, day date, description string"

        def reader(self, schema) -> DataSourceReader:
            return DayReader(self.options)

    class DayReader(DataSourceReader):
        def __init__(self, options):
            self.path = options["path"]
            self.first = date.fromisoformat(options["from"])
            self.count = (date.fromisoformat(options["to"]) - self.first).days + 1

        def partitions(self) -> list[InputPartition]:
            return [InputPartition((self.first + timedelta(days=n)).isoformat()) for n in range(self.count)]

        def read(self, partition):
            import json
            import os

            file = os.path.join(self.path, f"{partition.value}.jsonl")
            if os.path.exists(file):
                with open(file, encoding="utf-8") as lines:
                    for line in lines:
                        row = json.loads(line)
                        yield row.get("ticket_id"), date.fromisoformat(partition.value), row.get("description")

    spark.dataSource.register(Days)
    return "ticket_days"
