"""A star query's sum in map and reduce form, as a baseline: rows become pairs in Python, chunk by chunk."""

from __future__ import annotations

from operator import add

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import RunParams
from ..sources.tables import StarSchema
from .star import StarQuery, bound


def summed(spark: SparkSession, where: str | StarSchema, q: StarQuery) -> DataFrame:
    """One row, value: the query's first aggregate, a sum over all rows; null where none qualifies."""
    rows = bound(spark, where, q, RunParams()).select("part_id", "chunk_id", F.expr(q.aggs[0].args[0]).cast("decimal(38,6)").alias("value")).where("value is not null")
    chunks = rows.rdd.map(lambda r: ((r["part_id"], r["chunk_id"]), r["value"])).reduceByKey(add)
    whole = chunks.map(lambda pair: (0, pair[1])).reduceByKey(add).map(lambda pair: (pair[1],))
    return spark.createDataFrame(whole, "value decimal(38,6)").agg(F.max("value").alias("value"))
