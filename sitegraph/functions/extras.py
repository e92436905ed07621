"""Registered functions: a table function of grid cells and a vector aggregate."""

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType=T.StructType([T.StructField("cx", T.IntegerType()), T.StructField("cy", T.IntegerType())]))
class DiscCells:
    """Cells of a given size that a disc can touch."""

    def eval(self, x: int, y: int, r: int, cell: int):
        for cx in range((x - r) // cell, (x + r) // cell + 1):
            for cy in range((y - r) // cell, (y + r) // cell + 1):
                yield cx, cy


@pandas_udf(T.DoubleType())
def weighted_mean(v: pd.Series, w: pd.Series) -> float:
    """Grouped aggregate over Arrow batches."""
    t = float(w.sum())
    return float((v * w).sum()) / t if t else 0.0


def register(spark: SparkSession) -> None:
    spark.udtf.register("disc_cells", DiscCells)
    spark.udf.register("weighted_mean", weighted_mean)


def register_views(spark: SparkSession, records: DataFrame, sites: DataFrame, adj: DataFrame, hops: DataFrame) -> None:
    for name, df in (("records", records), ("sites", sites), ("adjacency", adj), ("handoffs", hops)):
        df.createOrReplaceTempView(name)


def props_map(df: DataFrame) -> DataFrame:
    """JSON text to a map and back to sorted text."""
    m = F.from_json("props", "map<string,string>")
    return df.select("event_id", F.array_join(F.transform(F.array_sort(F.map_entries(m)), lambda e: F.concat(e["key"], F.lit("="), e["value"])), ",").alias("props"))
