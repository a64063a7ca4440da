"""Further registered queries: decoding by pieces, projection inside tasks, windows of streams, and workloads on the other tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.hashing import SketchSpec
from .operators import heavy, maps, norms, placement
from .sources import sinks
from .sources import vectors as src
from .streaming import sketch_stream
from .workloads import BASE, FAST, SMALL, _vector, countsketch_text, fast, found_text, heavy_text, norm_text, query, tensor_text

TINY = SketchSpec.draw(17, 3, 2, seed=90)
WIDE = SketchSpec.draw(17, 12, 9, seed=4)
WORDS = SketchSpec.draw(src.TOKEN_BITS, 8, 3, seed=2)

# --- decoding by pieces ---
query("heavy_fast_tokens_clustered", found_text(BASE["tokens"], 0.2))(lambda s, d: fast(s, _vector(s, d, "tokens"), 0.2, FAST, "clustered"))
PLANTED = src.VECTORS["counts"] + " UNION ALL SELECT max(p_partkey) AS idx, (SELECT CAST(count(*) / 10 AS BIGINT) FROM {lineitem}) AS val FROM {part}"
query("heavy_planted_key", found_text(src.plain(PLANTED), 0.2))(lambda s, d: fast(s, (v := src.sql(s, d, PLANTED)), 0.2, SketchSpec.draw(src.bits_of(v, 17), 12, 7, seed=6), "dyadic"))
query("heavy_dialogue_tokens", found_text(src.tokens_sql(table="conversations"), 0.2))(
    lambda s, d: fast(s, src.token_vector(src.load(s, d, "conversations")), 0.2, FAST, "dyadic")
)


@query("measure_decoder_errors", "SELECT decoder, CAST(0 AS BIGINT) AS missed, CAST(0 AS BIGINT) AS light FROM (SELECT unnest(['scan', 'dyadic', 'clustered']) AS decoder) AS x")
def measure_decoder_errors(s: SparkSession, d: str) -> DataFrame:
    """Per decoder the keys at eps of the norm that it misses and the keys under eps/4 that it reports."""
    v = _vector(s, d, "tokens")
    total = v.groupBy("idx").agg(F.sum("val").alias("val"))
    norm = F.broadcast(norms.exact_norm(v))
    out = None
    for name in ("scan", "dyadic", "clustered"):
        found = F.broadcast(heavy.heavy_fast(v, 0.2, FAST, name).frame(s).select("idx", F.lit(1).alias("hit")))
        both = total.join(norm).join(found, "idx", "left").withColumn("share", F.abs("val") / F.col("norm"))
        one = both.agg(F.count_if(F.expr("share >= 0.2 AND hit IS NULL")).alias("missed"), F.count_if(F.expr("share < 0.05 AND hit = 1")).alias("light"))
        one = one.select(F.lit(name).alias("decoder"), "missed", "light")
        out = one if out is None else out.unionByName(one)
    return out


# --- projection inside the tasks ---
for _name in ("counts", "signed", "money"):
    for _jl in ("srht", "block"):

        @query(f"protocol_projected_norm_{_name}_{_jl}", norm_text(BASE[_name]))
        def projected(s: SparkSession, d: str, name: str = _name, jl: str = _jl) -> DataFrame:
            v = _vector(s, d, name)
            est = placement.projected_norm(placement.projected_sketch(v, WIDE, 512, jl), WIDE.reps)
            return norms.exact_norm(v).join(F.broadcast(est)).select(F.round("norm", 3).alias("norm"), (F.abs(F.col("estimate") / F.col("norm") - 1) <= 0.15).alias("within_bound"))


@query("measure_projected_words", "SELECT CAST(rep AS INTEGER) AS rep, CAST(512 AS BIGINT) AS words FROM (SELECT unnest(range(0, 9)) AS rep) AS r")
def measure_projected_words(s: SparkSession, d: str) -> DataFrame:
    """Rows of the merged sketch per copy: the projection's, whatever the hash table's size is."""
    return placement.projected_sketch(_vector(s, d, "counts"), WIDE, 512).groupBy("rep").agg(F.count("*").alias("words"))


@query("measure_projection_moment", "SELECT CAST(40 AS BIGINT) AS copies, TRUE AS within_bound")
def measure_projection_moment(s: SparkSession, d: str) -> DataFrame:
    """Mean squared relative error of the squared norm over 40 copies, against 2 / m (thrice, for the spread of the mean)."""
    v = _vector(s, d, "counts")
    spec = SketchSpec.draw(17, 7, 40, seed=81)
    each = norms.square_sums(maps.countsketch(v, spec, kernel="arrow")).join(F.broadcast(norms.exact_norm(v)))
    off = F.pow(F.col("f2") / (F.col("norm") * F.col("norm")) - 1, F.lit(2))
    return each.agg(F.count("*").alias("copies"), (F.avg(off) <= 6 / spec.m).alias("within_bound"))


# --- windows of streams ---
_UPDATES = "SELECT user_id, ts, event_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events WHERE ts IS NOT NULL"


def _updates(s: SparkSession, d: str) -> DataFrame:
    stream = s.readStream.schema(src.load(s, d, "events").schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return stream.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("user"), F.col("event_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))


def _ended(stream: DataFrame) -> DataFrame:
    return sketch_stream.run_to_end(stream, sinks.workspace(stream.sparkSession))


@query("stream_sketch_days", countsketch_text(f"SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, idx, val FROM ({_UPDATES}) AS e", TINY, by="day, "))
def stream_sketch_days(s: SparkSession, d: str) -> DataFrame:
    made = _ended(sketch_stream.stream_sketch(_updates(s, d), TINY, "1 day", watermark="2 hours"))
    return made.select(F.floor(F.unix_timestamp("window.start") / 86400).alias("day"), "rep", "row", "val")


_SESSIONS = (
    "SELECT user_id AS user_key, CAST(floor(epoch(min(ts) OVER (PARTITION BY user_id, k))) AS BIGINT) AS began, idx, val FROM ("
    "SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, idx ROWS UNBOUNDED PRECEDING) AS k FROM ("
    f"SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, idx) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM ({_UPDATES}) AS e) AS f) AS g"
)


@query("stream_sketch_sessions", countsketch_text(_SESSIONS, TINY, by="user_key, began, "))
def stream_sketch_sessions(s: SparkSession, d: str) -> DataFrame:
    made = _ended(sketch_stream.session_sketch(_updates(s, d), TINY, "6 hours", "2 hours"))
    return made.select(F.col("user").alias("user_key"), F.unix_timestamp("session.start").alias("began"), "rep", "row", "val")


@query("stream_retracted", countsketch_text("SELECT user_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events WHERE event_type <> 'purchase'", SMALL))
def stream_retracted(s: SparkSession, d: str) -> DataFrame:
    """All updates, then those of purchases taken back: the sketch of the rest; sums that cancel are no rows."""
    base = s.readStream.schema(src.load(s, d, "events").schema).option("pathGlobFilter", "events.parquet").parquet(d).where("event_type IS NOT NULL")
    val = F.round(F.col("value") * 100).cast("long")
    sign = F.when(F.col("event_type") == "purchase", F.array(F.lit(1), F.lit(-1))).otherwise(F.array(F.lit(1)))
    both = base.select("ts", F.col("user_id").alias("idx"), val.alias("v"), F.explode(sign).alias("sign"))
    return _ended(sketch_stream.stream_sketch(both.select("ts", "idx", (F.col("v") * F.col("sign")).alias("val")), SMALL)).select("rep", "row", "val")


# --- workloads on the other tables ---
_REVENUE = "SELECT l_suppkey AS idx, CAST(floor(l_extendedprice * (1 - l_discount) * 100) AS BIGINT) AS val FROM {lineitem}"
query("countsketch_supplier_revenue", countsketch_text(src.plain(_REVENUE), SMALL))(lambda s, d: maps.countsketch(src.sql(s, d, _REVENUE), SMALL))
query("l2_norm_supplier_revenue", norm_text(src.plain(_REVENUE)))(
    lambda s, d: norms.exact_norm(v := src.sql(s, d, _REVENUE)).join(F.broadcast(placement.projected_norm(placement.projected_sketch(v, WIDE, 1024), WIDE.reps))).select(
        F.round("norm", 3).alias("norm"), (F.abs(F.col("estimate") / F.col("norm") - 1) <= 0.15).alias("within_bound")
    )
)
_CUBE = "SELECT user_id AS i1, CAST(length(event_type) AS BIGINT) AS i2, CAST(hour(ts) AS BIGINT) AS i3, CAST(1 AS BIGINT) AS val FROM {events} WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND ts IS NOT NULL"
CUBE = [SketchSpec.draw(17, 4, 2, seed=91), SketchSpec.draw(8, 3, 2, seed=92), SketchSpec.draw(5, 3, 2, seed=93)]
query("tensor_countsketch_three_modes", tensor_text(src.plain(_CUBE), CUBE))(lambda s, d: heavy.tensor_countsketch(src.sql(s, d, _CUBE), CUBE))


@query("protocol_two_party_languages", countsketch_text(BASE["tokens"], WORDS))
def protocol_two_party_languages(s: SparkSession, d: str) -> DataFrame:
    docs = src.load(s, d, "documents")
    parts = [docs.where("lang = 'en'"), docs.where("lang <> 'en' OR lang IS NULL")]
    return maps.merge(*(maps.countsketch(src.token_vector(p), WORDS) for p in parts))


_BY_REGION = "SELECT n_regionkey AS server, c_custkey AS idx, CAST(round(c_acctbal) AS BIGINT) AS val FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey"
query("protocol_region_servers", countsketch_text(src.plain(_BY_REGION), SMALL, by="server, "))(lambda s, d: maps.countsketch(src.sql(s, d, _BY_REGION), SMALL, by=("server",)))


@query("host_moment", f"SELECT CAST(sum(n * n) AS BIGINT) AS f2, count(*) AS hosts FROM (SELECT regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1) AS h")
def host_moment(s: SparkSession, d: str) -> DataFrame:
    per = src.hosts(src.load(s, d, "pages")).groupBy("host").agg(F.count("*").alias("n"))
    return per.agg(F.sum(F.col("n") * F.col("n")).alias("f2"), F.count("*").alias("hosts"))


@query("heavy_stability", f"SELECT idx, CAST(3 AS BIGINT) AS seeds FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def heavy_stability(s: SparkSession, d: str) -> DataFrame:
    """How many of three independent sketches find each heavy key."""
    v = _vector(s, d, "tokens")
    got = [heavy.heavy_fast(v, 0.2, SketchSpec.draw(src.TOKEN_BITS, 12, 7, seed=k), "dyadic") for k in (6, 7, 8)]
    every = s.createDataFrame([(int(k),) for g in got for k in g.keys], "idx long").groupBy("idx").agg(F.count("*").alias("seeds"), F.lit(0.0).alias("est"))
    return heavy.checked_keys(every, v, 0.2, got[0].norm).join(every, "idx").select("idx", "seeds")
