"""The data model: a time-dependent graph as one DataFrame of arcs with nested functions."""

from __future__ import annotations

import re
import tempfile
import uuid
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema


def _points(value: str, kind: T.DataType) -> T.ArrayType:
    return T.ArrayType(T.StructType([T.StructField("t", T.DoubleType()), T.StructField(value, kind)]))


_LONGS = [T.StructField(c, T.LongType()) for c in ("arc", "u", "v", "query", "s", "d", "delta")]
ARCS = T.StructType([*_LONGS[:3], T.StructField("tf", _points("f", T.DoubleType())), T.StructField("wf", _points("w", T.LongType()))])
QUERIES = T.StructType([*_LONGS[3:6], T.StructField("t1", T.DoubleType()), T.StructField("t2", T.DoubleType()), _LONGS[6]])
#: A graph goes to the workers as a whole only below these sizes; above them every search runs on frames.
LOCAL_ARCS, LOCAL_POINTS = 2_000_000, 40_000_000
#: The same for a net of one price per arc, of which a worker holds some tens of bytes an arc and no functions.
LOCAL_PRICES = 8_000_000


@dataclass(frozen=True)
class TDGraph:
    """arcs(arc, u, v, tf, wf) over one period; tolls wrap with the same period."""

    arcs: DataFrame
    period: float

    @property
    def spark(self) -> SparkSession:
        return self.arcs.sparkSession

    def size(self) -> tuple[int, int]:
        """(arcs, breakpoints of both kinds)."""
        r = self.arcs.selectExpr("count(*) AS m", "coalesce(sum(size(tf) + size(wf)), 0) AS k").first()
        return r["m"], r["k"]

    def save(self, path: str, buckets: int = 16) -> None:
        """Parquet by hash of the tail node, so a frontier join prunes what it does not touch."""
        from pyspark.sql import functions as F

        self.arcs.withColumn("part", F.pmod(F.xxhash64("u"), F.lit(buckets)).cast("int")).withColumn("period", F.lit(float(self.period))).write.mode("overwrite").partitionBy("part").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> TDGraph:
        table = spark.read.parquet(path)
        return TDGraph(table.select(*ARCS.fieldNames()), float(table.select("period").first()[0]))

    def save_bucketed(self, name: str, buckets: int = 16) -> None:
        """A managed table bucketed on the tail node: frontier joins then shuffle the frontier only."""
        self.arcs.write.mode("overwrite").bucketBy(buckets, "u").sortBy("u").saveAsTable(name)


def work_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that all executors share."""
    root = spark.conf.get("spark.checkpoint.dir", None) or _own.get(spark.sparkContext.applicationId)
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = _own[spark.sparkContext.applicationId] = tempfile.mkdtemp(prefix="tollpath-")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


_own: dict[str, str] = {}


def settle(df: DataFrame, name: str = "step") -> DataFrame:
    """Write to the shared folder and read back: ends the lineage, survives a lost executor."""
    path = work_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def few_rows(spark: SparkSession, rows: list[tuple], schema: T.StructType) -> DataFrame:
    """Rows that the driver has, as a relation of the plan: no Python worker reads them, and Spark knows that they are few."""
    cols = list(zip(*rows)) if rows else [()] * len(schema)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, t) for c, t in zip(cols, to_arrow_schema(schema).types)], names=schema.fieldNames()), schema)


def edges_from_csv(spark: SparkSession, path: str, period: float, header: bool = True) -> TDGraph:
    """Edge list u, v, time, toll with constant functions, by a declared schema."""
    from pyspark.sql import functions as F

    from .functions.pwl import constant_tf, constant_wf

    rows = spark.read.csv(path, header=header, schema="u BIGINT, v BIGINT, time DOUBLE, toll BIGINT")
    return TDGraph(rows.select(F.xxhash64("u", "v").alias("arc"), "u", "v", constant_tf(F.col("time"), period).alias("tf"), constant_wf(F.col("toll")).alias("wf")), period)


def edges_from_json(spark: SparkSession, path: str, period: float) -> TDGraph:
    """One JSON object per arc in the declared schema."""
    return TDGraph(spark.read.schema(ARCS).json(path), period)
