"""Reading and writing in other formats with explicit schemas, and answers as a sink."""
from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc")


def write(df: DataFrame, path: str, fmt: str, partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    if fmt not in FORMATS:
        raise ValueError(f"no format {fmt}")
    w = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        w = w.option("header", True).option("escape", '"').option("emptyValue", '""').option("nullValue", "")
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def read(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """No inference: ``schema`` is a DDL string."""
    r = spark.read.schema(schema).format(fmt)
    if fmt == "csv":
        r = r.option("header", True).option("escape", '"').option("emptyValue", '""').option("nullValue", "").option("multiLine", True)
    return r.load(path)


def write_answers(answers: DataFrame, path: str, template: str) -> None:
    """Appends a template's answers to a table partitioned by template."""
    from pyspark.sql import functions as F

    write(answers.withColumn("template", F.lit(template)), path, "parquet", ["template"], "append")
