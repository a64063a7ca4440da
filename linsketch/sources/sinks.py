"""Sketches as files: Parquet by copy with the spec beside it, and refresh by linearity."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec
from ..operators.maps import countsketch, merge


def write_sketch(sketch: DataFrame, spec: SketchSpec, path: str) -> None:
    sketch.write.mode("overwrite").partitionBy("rep").parquet(f"{path}/values")
    sketch.sparkSession.createDataFrame([(spec.to_json(),)], "spec string").coalesce(1).write.mode("overwrite").json(f"{path}/spec")


def read_sketch(spark: SparkSession, path: str, expected: SketchSpec | None = None) -> tuple[DataFrame, SketchSpec]:
    spec = SketchSpec.from_json(spark.read.schema("spec string").json(f"{path}/spec").first().spec)
    if expected is not None and expected != spec:
        raise ValueError("the stored sketch was drawn with other hash functions")
    return spark.read.parquet(f"{path}/values").select(F.col("rep").cast("int").alias("rep"), "row", "val"), spec


def workspace(spark: SparkSession) -> str:
    """A fresh folder that driver and executors share, below spark.checkpoint.dir; a machine-local one only in local
    sessions that set none."""
    context = spark.sparkContext
    shared = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return f"{shared.rstrip('/')}/linsketch-{uuid.uuid4().hex}"
    if not context.master.startswith("local"):
        raise RuntimeError("a cluster session must name a shared folder in spark.checkpoint.dir")
    return tempfile.mkdtemp(prefix="linsketch-")


def write_result(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    df.write.format(fmt).mode(mode).save(path)


def refresh(sketch: DataFrame, new_rows: DataFrame, spec: SketchSpec) -> DataFrame:
    """Only the new rows are scanned."""
    return merge(sketch, countsketch(new_rows, spec))
