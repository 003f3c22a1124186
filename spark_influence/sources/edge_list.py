"""Text edge lists, validation, and round trips through other file formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def edge_list(spark: SparkSession, path: str, sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """``src, dst, w`` from lines of two or three fields; lines that begin with ``comment`` are skipped."""
    parts = F.split(F.trim("value"), sep)
    lines = spark.read.text(path).where(~F.col("value").startswith(comment) & (F.trim("value") != ""))
    return lines.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"), F.coalesce(F.get(parts, 2).cast("double"), F.lit(1.0)).alias("w"))


def validate_edges(edges: DataFrame, allow_loops: bool = False) -> DataFrame:
    """Counts of broken rows: null ids, loops, probabilities outside the range."""
    bad = lambda c: F.count(F.when(c, 1)).alias
    p = F.col("p31") if "p31" in edges.columns else F.lit(0)
    return edges.agg(
        bad(F.col("src").isNull() | F.col("dst").isNull())("null_ids"),
        bad((F.col("src") == F.col("dst")) & F.lit(not allow_loops))("loops"),
        bad((p < 0) | (p > 2147483647))("bad_probability"),
    )


def round_trip(df: DataFrame, path: str, kind: str) -> DataFrame:
    """Write as ``csv``, ``json``, ``orc`` or ``parquet`` and read back with the same schema."""
    df.write.mode("overwrite").format(kind).option("header", "true").save(path)
    return df.sparkSession.read.schema(df.schema).format(kind).option("header", "true").load(path)
