"""The projection inside the tasks: what a task sends has the size of the projected sketch, not of the hash table."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec
from .maps import project


def projected_sketch(vector: DataFrame, spec: SketchSpec, m2: int, jl: str = "srht") -> DataFrame:
    """(rep, row, val) of the projected CountSketch; by linearity the tasks' projections add up to that of the sum."""

    def run(batches):
        total = np.zeros((spec.reps, spec.m))
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(np.float64)
            for r in range(spec.reps):
                total[r] += np.bincount(spec.bucket_np(r, x), v * spec.sign_np(r, x), spec.m)
        for r in range(spec.reps):
            if total[r].any():
                out = project(total[r], m2, jl, spec.seed * 1000 + r)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(out), r, np.int32)), pa.array(np.arange(len(out))), pa.array(out)], ["rep", "row", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "rep int, row long, val double")
    return made.groupBy("rep", "row").agg(F.sum("val").alias("val"))


def projected_norm(sketch: DataFrame, reps: int) -> DataFrame:
    """One row (estimate): the median over all `reps` copies, a copy without rows counting as zero."""
    each = sketch.groupBy("rep").agg(F.sqrt(F.sum(F.col("val") * F.col("val"))).alias("norm"))
    held = F.sort_array(F.concat(F.collect_list("norm"), F.array_repeat(F.lit(0.0), F.lit(reps) - F.count("*").cast("int"))))
    return each.agg(held.alias("held")).select(((F.element_at("held", (reps + 1) // 2) + F.element_at("held", reps // 2 + 1)) / 2).alias("estimate"))
