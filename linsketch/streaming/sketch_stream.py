"""Streams of updates kept as sketches: state is reps * m sums per open window, whatever the number of keys."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec
from ..operators.heavy import decoded


def stream_sketch(updates: DataFrame, spec: SketchSpec, window: str | None = None, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """(window?, rep, row, val) of a stream (ts, idx, val); negative values retract.  Without a window the sketch runs on."""
    if watermark:
        updates = updates.withWatermark("ts", watermark)
    copies = F.array(*[F.struct(F.lit(r).alias("rep"), spec.bucket(r).alias("row"), (spec.sign(r) * F.col("val")).alias("val")) for r in range(spec.reps)])
    rows = updates.where("idx IS NOT NULL").select("ts", F.inline(copies))
    keys = [F.window("ts", window, slide).alias("window")] if window else []
    return rows.groupBy(*keys, "rep", "row").agg(F.sum("val").alias("val"))


def session_sketch(updates: DataFrame, spec: SketchSpec, gap: str, watermark: str) -> DataFrame:
    """(user, session, rep, row, val) of the sessions of each `user`.  The cells are columns of one row per session, since
    sessions would be formed per cell if rep and row were grouping keys; meant for small specs."""
    cells = [(r, b) for r in range(spec.reps) for b in range(spec.m)]
    own = [c for r in range(spec.reps) for c in (spec.bucket(r).alias(f"b{r}"), (spec.sign(r) * F.col("val")).alias(f"v{r}"))]
    rows = updates.withWatermark("ts", watermark).where("idx IS NOT NULL").select("ts", "user", *own)
    sums = [F.sum(F.when(F.col(f"b{r}") == b, F.col(f"v{r}"))).alias(f"c{r}_{b}") for r, b in cells]
    wide = rows.groupBy("user", F.session_window("ts", gap).alias("session")).agg(*sums)
    cell = F.inline(F.array(*[F.struct(F.lit(r).alias("rep"), F.lit(b).cast("long").alias("row"), F.col(f"c{r}_{b}").alias("val")) for r, b in cells]))
    return wide.select("user", "session", cell).where("val IS NOT NULL")


def late_correction(windows: DataFrame, late: DataFrame, spec: SketchSpec, window: str) -> DataFrame:
    """Closed windows' sketches with rows (ts, idx, val) added that came after the watermark, by linearity: only the late
    rows are read again."""
    copies = F.array(*[F.struct(F.lit(r).alias("rep"), spec.bucket(r).alias("row"), (spec.sign(r) * F.col("val")).alias("val")) for r in range(spec.reps)])
    more = late.where("idx IS NOT NULL AND ts IS NOT NULL").select(F.window("ts", window).alias("window"), F.inline(copies))
    return windows.select("window", "rep", "row", "val").unionByName(more).groupBy("window", "rep", "row").agg(F.sum("val").alias("val"))


def decode_each_batch(stream: DataFrame, spec: SketchSpec, eps: float, path: str) -> DataFrame:
    """Heavy keys (batch, idx, est, votes) after every micro-batch of a running sketch, as Parquet under `path`; a batch that
    is run again after a failure overwrites its own folder."""

    def decode(sketch: DataFrame, batch: int) -> None:
        decoded(sketch, spec, eps).write.mode("overwrite").parquet(f"{path}/found/batch={batch}")

    query = stream.writeStream.outputMode("complete").foreachBatch(decode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema("idx long, est double, votes int, batch int").parquet(f"{path}/found")


def run_to_end(stream: DataFrame, path: str, mode: str = "complete", on_progress=None) -> DataFrame:
    """What the stream holds after all files present now, as a batch frame read from Parquet under `path`, where its state is
    kept too: started again with the same path, it goes on behind the files already seen.  In complete mode each
    micro-batch overwrites the last, so a repeated one does no harm.  `on_progress` gets the progress of every micro-batch."""

    def write(batch: DataFrame, number: int) -> None:
        target = f"{path}/out" if mode == "complete" else f"{path}/out/batch={number}"
        batch.write.mode("overwrite").parquet(target)

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if on_progress is not None:
        for progress in query.recentProgress:
            on_progress(progress)
    spark = stream.sparkSession
    found = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/out")
    if not found.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(found):
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{path}/out").select(*stream.columns)


def rows_dropped(progress: dict) -> int:
    """Rows that came behind the watermark in one micro-batch."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for op in progress["stateOperators"])
