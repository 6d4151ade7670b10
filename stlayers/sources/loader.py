"""Loading files as space-time points, with the columns that hold place and time named at load."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load_points(spark: SparkSession, path: str | list[str], fmt: str = "parquet", loc: tuple[str, str] = ("x", "y"), time: str = "t",
                id: str | None = "id", schema: str | T.StructType | None = None, **options) -> DataFrame:
    """A typed relation with x, y (double), t (timestamp_ntz) and id, then the file's other columns.

    loc, time and id may be column names or SQL expressions. CSV and JSON need a schema, so that nothing is inferred.
    """
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} files are read with a declared schema")
    reader = spark.read.options(**options)
    raw = (reader.schema(schema) if schema is not None else reader).format(fmt).load(path)
    named = [F.expr(loc[0]).cast("double").alias("x"), F.expr(loc[1]).cast("double").alias("y"), F.expr(time).cast("timestamp_ntz").alias("t")]
    if id is not None:
        named.insert(0, F.expr(id).alias("id"))
    used = {"x", "y", "t", "id", *loc, time, id}
    return raw.select(*named, *[F.col(f"`{c}`") for c in raw.columns if c not in used])


def split_rejects(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(points that have a finite place and a time, the others)."""
    return points.where(_sound()), points.where(~F.coalesce(_sound(), F.lit(False)))


def counted(points: DataFrame) -> tuple[int, int]:
    """How many points split_rejects keeps, and how many it does not."""
    n = points.agg(F.count(F.lit(1)).alias("all"), F.count_if(_sound()).alias("sound")).first()
    return n["sound"], n["all"] - n["sound"]


def _sound():
    sound = F.lit(True)
    for c in ("x", "y"):
        sound = sound & F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(c) != float("inf"))
    return sound & F.col("t").isNotNull()
