"""Heavy hitters: point queries over a domain, and fast decoding by inverting affine hashes."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec, preimages
from .clustered import ClusteredLevels, clustered_decoder
from .maps import SQL_TERMS, countsketch, dense, fwht, project, together


def back_projected(x: np.ndarray, m2: int, jl: str, seed: int) -> np.ndarray:
    """T'T x for the projection T of `project`, so that <T x, T e_b> is entry b."""
    n = len(x)
    if jl == "none" or m2 >= n:
        return x
    if jl == "srht":
        draw = np.random.default_rng(seed)
        flips = draw.choice([-1.0, 1.0], n)
        rows = draw.choice(n, m2, replace=False)
        kept = np.zeros(n)
        kept[rows] = fwht(x * flips)[rows] / m2
        return fwht(kept) * flips
    if n * m2 > 1 << 24:
        raise ValueError("this projection is only inverted for small sketches")
    matrix = project(np.eye(n), m2, jl, seed)
    return matrix @ (matrix.T @ x)


def polarised(inner: np.ndarray, energy: np.ndarray) -> np.ndarray:
    """Estimates from norms alone: a quarter of the gap between the median squared norms of x + e and of x - e, with x
    scaled to about norm 1 so that neither part drowns the other.  Projected unit vectors have norm 1."""
    z = float(np.sqrt(np.median(energy))) or 1.0
    held, cross = (energy / z**2 + 1)[:, None], 2 * inner / z
    return z * (np.median(held + cross, axis=0) - np.median(held - cross, axis=0)) / 4


def point_query(sketch: DataFrame, keys: DataFrame, spec: SketchSpec, m2: int = 2048, jl: str = "srht", estimator: str = "inner") -> DataFrame:
    """(idx, est) for the keys: the median over copies of <T S x, T S e_idx>, or by norms of sums ('polar')."""
    return _point_query(dense(sketch, spec.reps, spec.m), keys, spec, m2, jl, estimator)


def _point_query(table: np.ndarray, keys: DataFrame, spec: SketchSpec, m2: int, jl: str, estimator: str) -> DataFrame:
    answer = np.stack([back_projected(table[r], m2, jl, spec.seed * 1000 + r) for r in range(spec.reps)])
    energy = (table * answer).sum(1)
    sent = keys.sparkSession.sparkContext.broadcast(answer)  # reps * m values, fixed by the spec

    def run(batches):
        for batch in batches:
            x = batch["idx"].to_numpy(zero_copy_only=False)
            est = np.stack([sent.value[r][spec.bucket_np(r, x)] * spec.sign_np(r, x) for r in range(spec.reps)])
            est = polarised(est, energy) if estimator == "polar" else np.median(est, axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(est)], ["idx", "est"])

    return keys.select("idx").where("idx IS NOT NULL").mapInArrow(run, "idx long, est double")


def coarse_norm(sketch: DataFrame, spec: SketchSpec) -> float:
    table = dense(sketch, spec.reps, spec.m)
    return float(np.median(np.linalg.norm(table, axis=1)))


def heavy_l2(
    vector: DataFrame, eps: float, spec: SketchSpec, domain: DataFrame | None = None, m2: int = 2048, signed: bool = False, estimator: str = "inner",
    coarse: SketchSpec | None = None,
) -> tuple[DataFrame, float]:
    """((idx, est), norm): every key of the domain at eps/2 of the norm or more; all keys at eps, none under eps/4
    with high probability.  The norm comes from a coarse sketch of its own, filled in the same scan.  Without a domain all of
    [0, 2**log2_d) is asked, and nothing but the sketches is read."""
    coarse = coarse or SketchSpec.draw(spec.log2_d, min(spec.log2_m, 10), 9, seed=spec.seed + 500)
    table, small = together(vector, [(spec, None), (coarse, None)])
    norm = float(np.median(np.linalg.norm(small, axis=1)))
    keys = domain.select("idx").distinct() if domain is not None else vector.sparkSession.range(1 << spec.log2_d).withColumnRenamed("id", "idx")
    est = _point_query(table, keys, spec, m2, "srht", estimator)
    size = F.col("est") if signed else F.abs("est")
    return est.where(size >= eps / 2 * norm), norm


def eps_for_lp(eps: float, p: float, d: int) -> float:
    """The norm-2 threshold that finds every eps-heavy key of the p-norm."""
    return eps * d ** (1 / p - 0.5) if p >= 2 else eps


# --- fast decoding ---


def scan_decoder(values: np.ndarray, threshold: float) -> list[int]:
    return np.flatnonzero(np.abs(values) >= threshold).tolist()


class DyadicLevels:
    """The linear tables of a decoder that descends bit prefixes of the bucket number: per prefix length `copies` small
    CountSketches of the prefixes, in which every bucket has a random sign of its own, so a prefix weighs its energy."""

    def __init__(self, log2_m: int, width: int = 1 << 9, copies: int = 5, seed: int = 11):
        self.bits, self.width, self.copies = log2_m, width, copies
        draw = np.random.default_rng(seed)
        self.sign = [draw.choice(np.array([-1, 1], np.int8), 1 << log2_m) for _ in range(copies)]
        self.slot = [[draw.integers(0, width, 1 << (log2_m - level)) if 1 << (log2_m - level) > width else np.arange(1 << (log2_m - level)) for _ in range(copies)] for level in range(log2_m + 1)]

    def compress(self, values: np.ndarray) -> np.ndarray:
        own = [values * s for s in self.sign]
        return np.concatenate([np.bincount(self.slot[level][c], own[c].reshape(-1, 1 << level).sum(1), self.width) for level in range(self.bits + 1) for c in range(self.copies)])

    def decode(self, tables: np.ndarray, threshold: float) -> list[int]:
        t = tables.reshape(self.bits + 1, self.copies, self.width)
        alive = np.array([0], dtype=np.int64)
        for level in range(self.bits, 0, -1):
            size = np.max([np.abs(t[level, c][self.slot[level][c][alive]]) for c in range(self.copies)], axis=0)
            alive = alive[size >= threshold / 2]
            alive = np.concatenate([alive * 2, alive * 2 + 1])
        est = np.median([t[0, c][self.slot[0][c][alive]] * self.sign[c][alive] for c in range(self.copies)], axis=0) if len(alive) else alive
        return alive[np.abs(est) >= threshold].tolist()


def dyadic_decoder(values: np.ndarray, threshold: float, width: int = 1 << 9, copies: int = 5, seed: int = 11) -> list[int]:
    levels = DyadicLevels(int(len(values)).bit_length() - 1, width, copies, seed)
    return levels.decode(levels.compress(values), threshold)


class WholeTable:
    """The bucket table itself: the reference decoder, whose space is the number of buckets."""

    def __init__(self, log2_m: int):
        self.bits = log2_m

    def compress(self, values: np.ndarray) -> np.ndarray:
        return values

    def decode(self, tables: np.ndarray, threshold: float) -> list[int]:
        return scan_decoder(tables, threshold)


DECODERS = {"scan": scan_decoder, "dyadic": dyadic_decoder, "clustered": clustered_decoder}
LEVELS = {"scan": WholeTable, "dyadic": DyadicLevels, "clustered": ClusteredLevels}


def candidates(hits: list[list[int]], spec: SketchSpec, how: str = "progressive", counter: dict | None = None) -> Counter:
    """Keys that at least half of the copies vote for, with their votes.  `counter` gets the number of systems solved and
    of keys looked at."""
    sets = [set(h) for h in hits]
    need = spec.reps // 2 + spec.reps % 2
    per = -(-spec.log2_d // spec.log2_m)  # copies whose equations pin a key down to few
    size = need if how == "subsets" else min(need, max(1, per))
    found: dict[int, int] = {}
    bits = lambda r, k: int(spec.bucket_np(r, np.array([k]))[0])
    for group in combinations(range(spec.reps), size):
        partial = [[]]
        for r in group:
            partial = [p + [(r, b)] for p in partial for b in hits[r]]
            if len(partial) > 1 << 20:
                raise ValueError("too many bucket combinations; raise the threshold or the number of buckets")
        for chosen in partial:
            keys = preimages(spec, chosen)
            if counter is not None:
                counter["systems"] = counter.get("systems", 0) + 1
                counter["keys"] = counter.get("keys", 0) + len(keys)
            for key in keys:
                if key not in found:
                    found[key] = sum(bits(r, key) in sets[r] for r in range(spec.reps))
    return Counter({k: v for k, v in found.items() if v >= need})


@dataclass
class Decoded:
    """Keys with their estimates and votes, the norm that the thresholds were taken from, and what decoding cost."""

    keys: np.ndarray
    est: np.ndarray
    votes: list[int]
    norm: float
    cost: dict

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(int(k), float(e), int(v)) for k, e, v in zip(self.keys, self.est, self.votes, strict=True)]
        return spark.createDataFrame(rows, "idx long, est double, votes int")


def heavy_fast(vector: DataFrame, eps: float, spec: SketchSpec, decoder: str = "scan", invert: str = "progressive", ensemble: SketchSpec | None = None) -> Decoded:
    """The keys at eps/2 of the norm or more, from one scan.  Tasks send the decoder's level tables of each copy, never the
    bucket tables ('scan' aside), and an independent ensemble that gives values and norm; driver work follows their
    sizes, never the domain."""
    levels = LEVELS[decoder](spec.log2_m)
    ensemble = ensemble or SketchSpec.draw(spec.log2_d, max(6, min(spec.log2_m, 11)), 9, seed=spec.seed + 1000)
    tables, values = together(vector, [(spec, levels.compress), (ensemble, None)])
    norm = float(np.median(np.linalg.norm(values, axis=1)))
    hits = [levels.decode(t, eps / 2 * norm) for t in tables]
    cost: dict = {"words": tables.size + values.size, "buckets": sum(map(len, hits))}
    votes = candidates(hits, spec, invert, cost) if invert != "forward" else forward_scan(vector.sparkSession, hits, spec)
    keys = np.array(sorted(votes), dtype=np.int64)
    est = point_estimates(values, ensemble, keys)
    keep = np.abs(est) >= eps / 2 * norm
    return Decoded(keys[keep], est[keep], [votes[int(k)] for k in keys[keep]], norm, cost)


def point_estimates(tables: np.ndarray, spec: SketchSpec, keys: np.ndarray) -> np.ndarray:
    if not len(keys):
        return np.zeros(0)
    return np.median([tables[r][spec.bucket_np(r, keys)] * spec.sign_np(r, keys) for r in range(spec.reps)], axis=0)


def forward_scan(spark: SparkSession, hits: list[list[int]], spec: SketchSpec) -> Counter:
    """The same votes by asking every key of the domain, in tasks: the decoder that needs no inversion."""
    marks = np.zeros((spec.reps, spec.m), dtype=bool)
    for r, h in enumerate(hits):
        marks[r, h] = True
    sent, need = spark.sparkContext.broadcast(marks), spec.reps // 2 + spec.reps % 2

    def run(batches):
        for batch in batches:
            x = batch["id"].to_numpy()
            votes = sum(sent.value[r][spec.bucket_np(r, x)].astype(np.int32) for r in range(spec.reps))
            keep = votes >= need
            yield pa.RecordBatch.from_arrays([pa.array(x[keep]), pa.array(votes[keep])], ["idx", "votes"])

    return Counter({r.idx: r.votes for r in spark.range(1 << spec.log2_d).mapInArrow(run, "idx long, votes int").collect()})


def decoded(sketch: DataFrame, spec: SketchSpec, eps: float, decoder: str = "scan", invert: str = "progressive") -> DataFrame:
    """The same from a merged sketch."""
    table = dense(sketch, spec.reps, spec.m)
    norm = float(np.median(np.linalg.norm(table, axis=1)))
    hits = [DECODERS[decoder](table[r], eps / 2 * norm) for r in range(spec.reps)]
    votes = candidates(hits, spec, invert)
    keys = np.array(sorted(votes), dtype=np.int64)
    rows = []
    if len(keys):
        est = np.median([table[r][spec.bucket_np(r, keys)] * spec.sign_np(r, keys) for r in range(spec.reps)], axis=0)
        rows = [(int(k), float(e), votes[int(k)]) for k, e in zip(keys, est, strict=True) if abs(e) >= eps / 2 * norm]
    return sketch.sparkSession.createDataFrame(rows, "idx long, est double, votes int")


def dyadic_heavy(vector: DataFrame, eps: float, spec: SketchSpec) -> tuple[DataFrame, float]:
    """((idx, est), norm) by descending the bit prefixes of the key itself, one CountSketch per prefix length: the comparator
    whose every update touches log d tables.  A key's random sign is its own at all levels, so a prefix weighs its energy."""
    levels = spec.log2_d + 1

    def run(batches):
        total = np.zeros((levels, spec.reps, spec.m))
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            for r in range(spec.reps):
                own = v * spec.sign_np(r, x)
                for level in range(levels):
                    total[level, r] += np.bincount(spec.bucket_np(r, x >> level), own, spec.m)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel()[at])], ["cell", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "cell long, val double")
    got = made.groupBy("cell").agg(F.sum("val").alias("val")).toArrow()  # levels * reps * m sums
    table = np.zeros(levels * spec.words)
    table[got["cell"].to_numpy()] = got["val"].to_numpy()
    table = table.reshape(levels, spec.reps, spec.m)
    norm = float(np.median(np.linalg.norm(table[0], axis=1)))
    least = eps / 2 * norm
    alive = np.array([0], dtype=np.int64)
    for level in range(levels - 1, 0, -1):
        size = np.max([np.abs(table[level, r][spec.bucket_np(r, alive)]) for r in range(spec.reps)], axis=0)
        alive = alive[size >= least]
        alive = np.concatenate([alive * 2, alive * 2 + 1])
        if len(alive) > 1 << 22:
            raise ValueError("too many prefixes; raise the threshold or the number of buckets")
    est = np.median([table[0, r][spec.bucket_np(r, alive)] * spec.sign_np(r, alive) for r in range(spec.reps)], axis=0) if len(alive) else np.zeros(0)
    rows = [(int(k), float(e)) for k, e in zip(alive, est, strict=True) if abs(e) >= least]
    return vector.sparkSession.createDataFrame(rows, "idx long, est double"), norm


def exact_heavy(vector: DataFrame, eps: float, p: float = 2.0) -> DataFrame:
    """(idx, val) by adding up every key: the comparator without a sketch.  One shuffle of all keys serves norm and keys."""
    total = vector.where("idx IS NOT NULL").groupBy("idx").agg(F.sum("val").alias("val"))
    norm = total.agg(F.pow(F.sum(F.pow(F.abs(F.col("val").cast("double")), F.lit(p))), F.lit(1 / p)).alias("norm"))
    return total.join(F.broadcast(norm)).where(F.abs("val") >= F.lit(eps) * F.col("norm")).select("idx", "val")


def checked_keys(found: DataFrame, vector: DataFrame, eps: float, norm: float, report: float | None = None) -> DataFrame:
    """(idx, val, within_bound, light) of the found keys (idx, est) whose exact value is at eps of `norm` or more: only the found
    keys are added up, in a second scan with a broadcast of them.  within_bound: the estimate is off by eps/2 of the
    norm at most; light: how many keys were reported (|est| at `report`, eps * 3/4 by default, of the norm) under eps/3 of it."""
    spark = vector.sparkSession
    rows = [(r.idx, r.est) for r in found.select("idx", F.col("est").cast("double").alias("est")).collect()]  # at most about (eps/2)**-2 keys
    asked = spark.createDataFrame(rows, "idx long, est double")
    zero = asked.select("idx", F.lit(0).cast(vector.schema["val"].dataType).alias("val"))  # a key without any row counts as 0
    exact = vector.select("idx", "val").unionByName(zero).join(F.broadcast(asked), "idx").groupBy("idx").agg(F.sum("val").alias("val"), F.first("est").alias("est"))
    told = F.abs("est") >= (0.75 * eps if report is None else report) * norm
    light = exact.agg(F.count_if(told & (F.abs("val") < eps / 3 * norm)).alias("light"))
    near = (F.abs(F.col("est") - F.col("val")) <= eps / 2 * norm).alias("within_bound")
    return exact.where(F.abs("val") >= eps * norm).select("idx", "val", near).join(F.broadcast(light))


# --- tensors ---


def tensor_countsketch(tensor: DataFrame, specs: list[SketchSpec]) -> DataFrame:
    """(rep, row, val) of a general tensor (i1..iq, val): one bucket per mode, rows in mixed radix."""
    q, reps = len(specs), specs[0].reps
    if reps * sum(s.log2_m for s in specs) > SQL_TERMS:
        return _tensor_columns(tensor, specs)
    copies = []
    for r in range(reps):
        row, sign = "0", "1"
        for k, s in enumerate(specs):
            row = f"(({row}) * {s.m} + {s.bucket_sql(r, f'i{k + 1}')})"
            sign = f"({sign}) * {s.sign_sql(r, f'i{k + 1}')}"
        copies.append(F.struct(F.lit(r).alias("rep"), F.expr(row).cast("long").alias("row"), (F.expr(sign) * F.col("val")).alias("val")))
    return tensor.select(*[f"i{k + 1}" for k in range(q)], "val").select(F.inline(F.array(*copies))).groupBy("rep", "row").agg(F.sum("val").alias("val"))


def _tensor_columns(tensor: DataFrame, specs: list[SketchSpec]) -> DataFrame:
    """The same sums in numpy, for plans whose generated code would be too long to compile."""
    names = [f"i{k + 1}" for k in range(len(specs))]

    def run(batches):
        for batch in batches:
            v = batch["val"].to_numpy(zero_copy_only=False).astype(np.int64)
            for r in range(specs[0].reps):
                row, sign = np.zeros(len(v), dtype=np.int64), np.ones(len(v), dtype=np.int64)
                for name, s in zip(names, specs, strict=True):
                    x = batch[name].to_numpy(zero_copy_only=False)
                    row, sign = row * s.m + s.bucket_np(r, x), sign * s.sign_np(r, x)
                cell, at = np.unique(row, return_inverse=True)
                sums = np.zeros(len(cell), dtype=np.int64)
                np.add.at(sums, at, sign * v)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cell), r, np.int32)), pa.array(cell), pa.array(sums)], ["rep", "row", "val"])

    return tensor.select(*names, "val").mapInArrow(run, "rep int, row long, val long").groupBy("rep", "row").agg(F.sum("val").alias("val"))


def rank_one_countsketch(modes: list[DataFrame], specs: list[SketchSpec]) -> list[np.ndarray]:
    """Per copy the outer product of the modes' sketches; the tensor itself is never formed."""
    tables = [dense(countsketch(v, s), s.reps, s.m) for v, s in zip(modes, specs, strict=True)]
    out = []
    for r in range(specs[0].reps):
        cells = tables[0][r]
        for t in tables[1:]:
            cells = np.multiply.outer(cells, t[r])
        out.append(cells)
    return out


def tensor_sketch(tensor: DataFrame, specs: list[SketchSpec]) -> DataFrame:
    """(rep, row, val) of a general tensor in one table of m rows per copy: the modes' buckets add up modulo m.  For
    rank-one tensors it equals `convolved` of the modes' own sketches."""
    m = specs[0].m
    copies = []
    for r in range(specs[0].reps):
        row = " + ".join(s.bucket_sql(r, f"i{k + 1}") for k, s in enumerate(specs))
        sign = " * ".join(s.sign_sql(r, f"i{k + 1}") for k, s in enumerate(specs))
        copies.append(F.struct(F.lit(r).alias("rep"), F.expr(f"({row}) % {m}").cast("long").alias("row"), (F.expr(sign) * F.col("val")).alias("val")))
    return tensor.select(F.inline(F.array(*copies))).groupBy("rep", "row").agg(F.sum("val").alias("val"))


def convolved(tables: list[np.ndarray]) -> np.ndarray:
    """The modes' sketches of one copy folded into one of their length (sum of buckets modulo m)."""
    product = np.fft.rfft(tables[0])
    for t in tables[1:]:
        product = product * np.fft.rfft(t)
    return np.fft.irfft(product, len(tables[0]))


def tensor_norm(cells: list[np.ndarray]) -> float:
    return float(np.median([np.linalg.norm(c) for c in cells]))


def tensor_cells(sketch: DataFrame, specs: list[SketchSpec]) -> list[np.ndarray]:
    size = int(np.prod([s.m for s in specs]))
    return [t.reshape([s.m for s in specs]) for t in dense(sketch, specs[0].reps, size)]


def tensor_point(cells: list[np.ndarray], specs: list[SketchSpec], keys: np.ndarray) -> np.ndarray:
    """Median estimates for rows of multi-indices (n, q)."""
    est = []
    for r, c in enumerate(cells):
        where = tuple(s.bucket_np(r, keys[:, k]) for k, s in enumerate(specs))
        sign = np.prod([s.sign_np(r, keys[:, k]) for k, s in enumerate(specs)], axis=0)
        est.append(c[where] * sign)
    return np.median(est, axis=0)


def tensor_heavy(tensor: DataFrame, specs: list[SketchSpec], eps: float) -> DataFrame:
    """(i1..iq, est): per-mode votes of the heavy cells' buckets, their product pruned by point queries mode by mode."""
    return tensor_decoded(tensor.sparkSession, tensor_cells(tensor_countsketch(tensor, specs), specs), specs, eps)


def tensor_decoded(spark: SparkSession, cells: list[np.ndarray], specs: list[SketchSpec], eps: float) -> DataFrame:
    norm = tensor_norm(cells)
    heavy = [np.argwhere(np.abs(c) >= eps / 2 * norm) for c in cells]
    modes = [sorted(candidates([sorted({int(h[k]) for h in hits}) for hits in heavy], s)) for k, s in enumerate(specs)]
    if np.prod([float(len(m)) for m in modes]) > 1 << 24:
        raise ValueError("too many candidate indices; raise eps or the number of buckets")
    grid = np.stack([g.ravel() for g in np.meshgrid(*[np.array(m, dtype=np.int64) for m in modes], indexing="ij")], axis=1) if all(modes) else np.zeros((0, len(specs)), np.int64)
    est = tensor_point(cells, specs, grid) if len(grid) else np.zeros(0)
    rows = [(*map(int, g), float(e)) for g, e in zip(grid, est, strict=True) if abs(e) >= eps / 2 * norm]
    return spark.createDataFrame(rows, ", ".join(f"i{k + 1} long" for k in range(len(specs))) + ", est double")
