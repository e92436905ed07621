"""Output operations: batch files, bucketed tables and streams into a folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.streaming import DataStreamWriter

from sitegraph.session import work_dir


def write(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None) -> None:
    """Write rows, optionally in a folder for each value of ``by`` (snapshots, so windows prune)."""
    if fmt not in ("parquet", "orc", "json", "csv"):
        raise ValueError("fmt is parquet, orc, json or csv")
    w = df.write.mode("overwrite").format(fmt)
    if fmt == "csv":
        w = w.option("header", True)
    (w.partitionBy(*by) if by else w).save(path)


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """Written and read again with the declared schema; nothing is inferred."""
    path = work_dir(df.sparkSession, f"sink-{fmt}")
    write(df, path, fmt)
    r = df.sparkSession.read.format(fmt).schema(df.schema)
    return (r.option("header", True) if fmt == "csv" else r).load(path)


def to_folder(df: DataFrame, path: str, checkpoint: str) -> DataStreamWriter:
    return df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append")
