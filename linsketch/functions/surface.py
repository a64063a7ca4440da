"""SQL and Python surfaces of a spec: temporary SQL functions, a table function, an aggregate and a scalar function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .hashing import SketchSpec


def register_hashes(spark: SparkSession, spec: SketchSpec, prefix: str) -> None:
    """SQL functions <prefix>_bucket_<rep>(key) and <prefix>_sign_<rep>(key); they unfold into the calling plan."""
    for r in range(spec.reps):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {prefix}_bucket_{r}(idx BIGINT) RETURNS BIGINT RETURN {spec.bucket_sql(r)}")
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {prefix}_sign_{r}(idx BIGINT) RETURNS BIGINT RETURN {spec.sign_sql(r)}")


def register_heavy_hitters(spark: SparkSession, spec: SketchSpec, name: str) -> None:
    """Table function <name>(TABLE(sketch) WITH SINGLE PARTITION, eps) -> (idx, est): fast decoding of a merged sketch, which
    has at most reps * m rows however large the data is."""
    from ..operators.heavy import candidates, scan_decoder

    class Decode:
        def __init__(self):
            self.table, self.eps = np.zeros((spec.reps, spec.m)), None

        def eval(self, row, eps: float):
            self.eps = eps
            self.table[row["rep"], row["row"]] += row["val"]

        def terminate(self):
            if self.eps is None:
                return
            least = self.eps / 2 * float(np.median(np.linalg.norm(self.table, axis=1)))
            votes = candidates([scan_decoder(t, least) for t in self.table], spec)
            keys = np.array(sorted(votes), dtype=np.int64)
            if len(keys):
                est = np.median([self.table[r][spec.bucket_np(r, keys)] * spec.sign_np(r, keys) for r in range(spec.reps)], axis=0)
                yield from ((int(k), float(e)) for k, e in zip(keys, est, strict=True) if abs(e) >= least)

    spark.udtf.register(name, F.udtf(Decode, returnType="idx bigint, est double"))


def register_points(spark: SparkSession, spec: SketchSpec, name: str) -> None:
    """Table function <name>(TABLE(sketch) WITH SINGLE PARTITION, keys) -> (idx, est): point estimates from a merged sketch of at
    most reps * m rows, for an array of keys."""

    class Points:
        def __init__(self):
            self.table, self.keys = np.zeros((spec.reps, spec.m)), None

        def eval(self, row, keys: list):
            self.keys = keys
            self.table[row["rep"], row["row"]] += row["val"]

        def terminate(self):
            x = np.array([k for k in self.keys or () if k is not None], dtype=np.int64)
            if len(x):
                est = np.median([self.table[r][spec.bucket_np(r, x)] * spec.sign_np(r, x) for r in range(spec.reps)], axis=0)
                yield from zip(x.tolist(), est.tolist(), strict=True)

    spark.udtf.register(name, F.udtf(Points, returnType="idx bigint, est double"))


def linear_sketch_agg(spec: SketchSpec):
    """Aggregate (idx, val) -> array of reps * m sums.  It has no partial stage, so a group has to fit one task: for small
    groups; `countsketch(by=...)` serves the others."""

    @pandas_udf("array<double>")
    def sketch(idx: pd.Series, val: pd.Series) -> list:
        keep = (idx.notna() & val.notna()).to_numpy()
        x, v = idx[keep].to_numpy(dtype=np.int64), val[keep].to_numpy(dtype=float)
        return np.concatenate([np.bincount(spec.bucket_np(r, x), v * spec.sign_np(r, x), spec.m) for r in range(spec.reps)])

    return sketch


def sign_wide(spec: SketchSpec, rep: int):
    """Scalar function of the sign, on columns in numpy; null for null keys."""

    @pandas_udf("long")
    def sign(idx: pd.Series) -> pd.Series:
        out = pd.Series(spec.sign_np(rep, idx.fillna(0).to_numpy(dtype=np.int64)), index=idx.index, dtype="Int64")
        return out.where(idx.notna())

    return sign


__all__ = ["linear_sketch_agg", "register_hashes", "register_heavy_hitters", "register_points", "sign_wide"]
