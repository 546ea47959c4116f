"""Objects as a stream: windows, late rows, standing queries, and a query point that moves.

The registered queries run a stream to its end (availableNow) into a table of the shared folder and
return that table, so each can be compared with its batch twin.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.geometry import distance, loose, within
from ..functions.cost import radius_bound
from ..model import validate_objects
from ..operators.approx import owner_approx
from ..operators.nearest import bounds, mask_of, terms
from ..plans.shared import everywhere, hold, shared_folder
from ..sources.datasets import events_like, read

LATE = "10 minutes"
#: The standing queries: fixed values.
STANDING = [(1, 200.0, 20.0, ["click", "k1"]), (2, 500.0, 40.0, ["view", "k2"]), (3, 800.0, 10.0, ["purchase", "k3"]), (4, 400.0, 5.0, ["error", "u7"])]


def standing(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(STANDING, "query_id bigint, qx double, qy double, qkw array<string>")


def _folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/skcover-stream/{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of objects.  A single Parquet file is read through its folder with a name filter."""
    schema = read(spark, sf_dir, "events").schema
    return events_like(spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir))


def run_to_end(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return what it wrote."""
    spark = df.sparkSession
    place = _folder(spark)
    if mode == "append":
        q = df.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{place}/state").option("path", f"{place}/out").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{place}/out")

    # changed rows: the last batch that names a key holds
    def keep(batch: DataFrame, n: int) -> None:
        batch.withColumn("batch", F.lit(n)).write.mode("append").parquet(f"{place}/out")

    q = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{place}/out")


def _named(df: DataFrame) -> DataFrame:
    """Window starts as text, which reads the same in every engine."""
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


def _hits(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """Objects with a keyword of a standing query, and their distance."""
    t = everywhere(terms(queries))
    hits = objects.select("object_id", "x", "y", "ts", F.explode("kw").alias("keyword")).join(t, "keyword")
    return hits.withColumn("d", distance("x", "y", "qx", "qy"))


def nearest_per_window(objects: DataFrame, queries: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """Nearest holder of each keyword of each standing query in each window."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    best = _hits(objects, queries).groupBy(w.alias("w"), "query_id", "bit").agg(F.min(F.struct("d", "object_id")).alias("n"))
    return best.select(F.col("w.start").alias("start"), "query_id", "bit", "n.object_id", F.round("n.d", 6).alias("d"))


def tumbling_nn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nearest holders per hour; the last hour stays open until later events close it, so only closed hours appear."""
    return _named(run_to_end(nearest_per_window(events(spark, sf_dir).withWatermark("ts", LATE), standing(spark), "1 hour")))


def sliding_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of the nearest sets in two-hour windows every hour (a bound for every better set)."""
    near = _hits(events(spark, sf_dir).withWatermark("ts", LATE), standing(spark)).groupBy(F.window("ts", "2 hours", "1 hour").alias("w"), "query_id", "bit").agg(F.min(F.struct("d", "object_id", "x", "y")).alias("n"))
    parts = run_to_end(near.select(F.col("w.start").alias("start"), "query_id", "bit", "n.*"))
    return _named(union_costs(parts))


def union_costs(parts: DataFrame) -> DataFrame:
    one = parts.groupBy("start", "query_id").agg(F.count("*").alias("found"), F.max("d").alias("far"), F.collect_set(F.struct("x", "y")).alias("items"))
    span = F.array_max(F.flatten(F.transform("items", lambda a: F.transform("items", lambda b: distance(a.x, a.y, b.x, b.y)))))
    return one.where("found = 2").select("start", "query_id", F.round(F.col("far") + span, 6).alias("cost"))


def session_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects and different keywords of each user's sessions (a pause of ten minutes ends one)."""
    df = events(spark, sf_dir).withWatermark("ts", LATE).withColumn("user", F.element_at("kw", -1))
    out = df.groupBy(F.session_window("ts", "10 minutes").alias("w"), "user").agg(F.count("*").alias("n"), F.min("object_id").alias("first_object"))
    return _named(run_to_end(out.select(F.col("w.start").alias("start"), "user", "n", "first_object")))


def late_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects per half hour and type under a watermark; rows later than it are dropped by the engine."""
    df = events(spark, sf_dir).withWatermark("ts", LATE)
    out = df.groupBy(F.window("ts", "30 minutes").alias("w"), F.element_at("kw", 1).alias("kind")).agg(F.count("*").alias("n"))
    return _named(run_to_end(out.select(F.col("w.start").alias("start"), "kind", "n")))


def nearest_so_far(hits: DataFrame) -> DataFrame:
    """Arbitrary state: the nearest holder so far of each (query, keyword), emitted as it improves."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        best = state.get if state.exists else (float("inf"), -1)
        for pdf in batches:
            i = pdf.sort_values(["d", "object_id"]).iloc[0]
            best = min(best, (float(i["d"]), int(i["object_id"])))
        state.update(best)
        yield pd.DataFrame({"query_id": [key[0]], "bit": [key[1]], "object_id": [best[1]], "d": [best[0]]})

    return hits.groupBy("query_id", "bit").applyInPandasWithState(step, "query_id long, bit int, object_id long, d double", "d double, object_id long", "update", "NoTimeout")


def stateful_nn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nearest holder of each standing query's keywords over the whole stream."""
    changes = run_to_end(nearest_so_far(_hits(events(spark, sf_dir), standing(spark)).select("query_id", "bit", "object_id", "d")), "update")
    last = changes.groupBy("query_id", "bit").agg(F.min(F.struct("d", "object_id")).alias("n"))
    return last.select("query_id", "bit", "n.object_id", F.round("n.d", 6).alias("d"))


def asof_positions(objects: DataFrame) -> DataFrame:
    """As-of join: for every error event the user's latest earlier click, as the place a moving query came from."""
    user = F.element_at("kw", -1)
    kind = F.element_at("kw", 1)
    both = objects.select("object_id", "ts", user.alias("user"), kind.alias("kind")).where(F.col("kind").isin("click", "error"))
    seen = F.last(F.when(F.col("kind") == "click", F.col("object_id")), True).over(W.partitionBy("user").orderBy("ts", "object_id").rowsBetween(W.unboundedPreceding, -1))
    return both.withColumn("from_object", seen).where("kind = 'error'").select("object_id", "from_object")


def window_approx(spark: SparkSession, sf_dir: str, kind: str = "maxsum") -> DataFrame:
    """The owner approximation of every standing query in every closed hour: result rows, query_id is hour * 1000 + query.

    The stream says which hours are closed; their objects are then searched in one run, with all rows the table has of
    them.  Words carry their hour, so hours do not meet; candidates join by hour with the few standing queries."""
    hour = F.date_format("ts", "yyyyMMddHH").cast("long")
    ends = events(spark, sf_dir).withWatermark("ts", LATE).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    closed = hold(run_to_end(ends.select(F.col("w.start").alias("ts"))).select(hour.alias("hour")))
    tag = lambda words: F.transform(words, lambda w: F.concat_ws("|", F.col("hour").cast("string"), w))
    objects = events_like(read(spark, sf_dir, "events")).withColumn("hour", hour).join(everywhere(closed), "hour", "left_semi").withColumn("kw", tag("kw"))
    each = F.array(*(F.struct(F.lit(i).cast("long").alias("id"), F.lit(x).alias("qx"), F.lit(y).alias("qy"), F.array(*map(F.lit, kw)).alias("qkw")) for i, x, y, kw in STANDING))
    queries = closed.select("hour", F.explode(each).alias("q")).select((F.col("hour") * 1000 + F.col("q.id")).alias("query_id"), "q.qx", "q.qy", tag("q.qkw").alias("qkw"))
    limits = hold(bounds(validate_objects(objects.drop("ts", "hour")), queries, kind))
    disks = limits.where("feasible and k > 0").select(F.expr("query_id div 1000").alias("hour"), "query_id", "qx", "qy", "qkw", "k", "best", "r_min", loose(radius_bound(F.col("best"), kind)).alias("radius"))
    near = objects.join(everywhere(disks), "hour").where(within("x", "y", "qx", "qy", F.col("radius")) & F.arrays_overlap("kw", "qkw"))
    cands = hold(near.select("query_id", "object_id", "x", "y", distance("x", "y", "qx", "qy").alias("dq"), mask_of().alias("mask"), "k", "best", "r_min", "qx", "qy"))
    return owner_approx(objects, queries, kind, prepared=(limits, cands))


#: What the moving points look for: a fixed value.
WANTED = ["view", "purchase", "signup"]


def tracks(objects: DataFrame) -> DataFrame:
    """A moving query of each user, placed once a day: (query_id, qx, qy, qkw), query_id is user * 1000000 + day.

    On every day the point stands where the user's latest click up to that day's end was; days before a first click
    have none.  Clicks are reduced to one a user and day before anything is ordered."""
    clicks = objects.where(F.array_contains("kw", "click"))
    user = F.substring(F.element_at("kw", -1), 2, 9).cast("long")
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    daily = clicks.groupBy(user.alias("user"), day.alias("day")).agg(F.max(F.struct("ts", "object_id", "x", "y")).alias("at"))
    span = daily.groupBy("user").agg(F.min("day").alias("first")).join(F.broadcast(daily.agg(F.max("day").alias("last"))))  # one row
    days = span.select("user", F.explode(F.sequence("first", "last")).alias("day"))
    place = F.last("at", True).over(W.partitionBy("user").orderBy("day"))
    points = days.join(daily, ["user", "day"], "left").withColumn("at", place)
    return points.select((F.col("user") * 1000000 + F.col("day")).cast("long").alias("query_id"), F.col("at.x").alias("qx"), F.col("at.y").alias("qy"), F.array(*map(F.lit, WANTED)).alias("qkw"))


def moving_search(spark: SparkSession, sf_dir: str, kind: str = "maxsum") -> DataFrame:
    """The owner approximation at every point of the users' tracks."""
    objects = events_like(read(spark, sf_dir, "events"))
    return owner_approx(objects.drop("ts"), hold(tracks(objects)), kind)


_WHOLE_EVENTS = """every_event AS (
  SELECT event_id AS object_id, (hour(ts) * 60 + minute(ts)) * 1000.0 / 1440.0 AS x, least(value, 500.0) * 2.0 AS y,
         list_filter([event_type, 'k' || floor((props::JSON ->> '$.k')::INT / 10)::BIGINT, 'u' || (user_id % 20)], lambda t: t IS NOT NULL) AS kw, ts, strftime(ts, '%Y%m%d%H')::BIGINT AS hour
  FROM events)"""
HOURLY_SQL = f"""{_WHOLE_EVENTS},
objects AS (SELECT object_id, x, y, list_transform(kw, lambda w: hour || '|' || w) AS kw, hour FROM every_event WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM every_event))"""
HOURLY_ASKED = f"""queries AS (
  SELECT hour * 1000 + id AS query_id, qx::DOUBLE AS qx, qy::DOUBLE AS qy, list_transform(qkw, lambda w: hour || '|' || w) AS qkw
  FROM (SELECT DISTINCT hour FROM objects), (VALUES {", ".join(f"({i}, {x}, {y}, {list(k)!r})" for i, x, y, k in STANDING)}) q(id, qx, qy, qkw))"""
MOVING_ASKED = f"""daily AS (
  SELECT usr, day, max_by(object_id, (ts, object_id)) AS object_id
  FROM (SELECT object_id, ts, substr(kw[-1], 2)::BIGINT AS usr, date_diff('day', DATE '2024-01-01', ts::DATE) AS day FROM objects WHERE kw[1] = 'click') GROUP BY usr, day),
days AS (SELECT usr, unnest(range(min(day), (SELECT max(day) FROM daily) + 1)) AS day FROM daily GROUP BY usr),
queries AS (
  SELECT d.usr * 1000000 + d.day AS query_id, o.x AS qx, o.y AS qy, {WANTED!r} AS qkw
  FROM days d ASOF JOIN daily c ON d.usr = c.usr AND d.day >= c.day JOIN objects o ON o.object_id = c.object_id)"""

ASOF_SQL = """SELECT object_id, from_object FROM (
  SELECT object_id, kw[1] AS kind, last_value(CASE WHEN kw[1] = 'click' THEN object_id END IGNORE NULLS) OVER (PARTITION BY kw[-1] ORDER BY ts, object_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS from_object
  FROM objects WHERE kw[1] IN ('click', 'error')) WHERE kind = 'error'"""

_STANDING = ", ".join(f"({i}, {x}, {y}, {list(k)!r})" for i, x, y, k in STANDING)
_HITS = f"""objects AS (
  SELECT event_id AS object_id, (hour(ts) * 60 + minute(ts)) * 1000.0 / 1440.0 AS x, least(value, 500.0) * 2.0 AS y,
         list_filter([event_type, 'k' || floor((props::JSON ->> '$.k')::INT / 10)::BIGINT, 'u' || (user_id % 20)], lambda t: t IS NOT NULL) AS kw, ts
  FROM events),
terms AS (SELECT query_id, qx, qy, unnest(qkw) AS keyword, generate_subscripts(qkw, 1) - 1 AS bit FROM (VALUES {_STANDING}) q(query_id, qx, qy, qkw)),
postings AS (SELECT object_id, x, y, ts, unnest(kw) AS keyword FROM objects),
hits AS (SELECT query_id, bit, object_id, x, y, ts, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) AS d FROM postings p JOIN terms t ON p.keyword = t.keyword)"""

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "stream_tumbling_nn": tumbling_nn, "stream_sliding_union": sliding_union, "stream_session_objects": session_objects, "stream_late_data": late_data, "stream_stateful_nn": stateful_nn,
}
_OPEN = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM objects)"  # windows that end later were not closed
_TEXT = "strftime({}, '%Y-%m-%d %H:%M:%S') AS start"
ORACLES = {
    "stream_stateful_nn": f"WITH {_HITS} SELECT query_id::BIGINT AS query_id, bit::INTEGER AS bit, object_id, round(d, 6) AS d FROM (SELECT *, row_number() OVER (PARTITION BY query_id, bit ORDER BY d, object_id) AS place FROM hits) WHERE place = 1",
    "stream_tumbling_nn": f"""WITH {_HITS}, placed AS (SELECT date_trunc('hour', ts) AS w, *, row_number() OVER (PARTITION BY date_trunc('hour', ts), query_id, bit ORDER BY d, object_id) AS place FROM hits)
SELECT {_TEXT.format("w")}, query_id::BIGINT AS query_id, bit::INTEGER AS bit, object_id, round(d, 6) AS d FROM placed WHERE place = 1 AND w + INTERVAL 1 HOUR <= {_OPEN}""",
    "stream_sliding_union": f"""WITH {_HITS}, spread AS (SELECT date_trunc('hour', ts) - o * INTERVAL 1 HOUR AS w, h.* FROM hits h, range(2) t(o)),
placed AS (SELECT *, row_number() OVER (PARTITION BY w, query_id, bit ORDER BY d, object_id) AS place FROM spread WHERE w + INTERVAL 2 HOUR <= {_OPEN}),
pairs AS (SELECT a.w, a.query_id, max(a.d) AS far, max(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS span, count(DISTINCT a.bit) AS found
  FROM placed a JOIN placed b ON a.w = b.w AND a.query_id = b.query_id AND a.place = 1 AND b.place = 1 GROUP BY a.w, a.query_id)
SELECT {_TEXT.format("w")}, query_id::BIGINT AS query_id, round(far + span, 6) AS cost FROM pairs WHERE found = 2""",
    "stream_session_objects": f"""WITH {_HITS}, steps AS (SELECT object_id, kw[-1] AS usr, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY kw[-1] ORDER BY ts) <= INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS fresh FROM objects),
marked AS (SELECT *, sum(fresh) OVER (PARTITION BY usr ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM steps)
SELECT {_TEXT.format("min(ts)")}, usr AS "user", count(*) AS n, min(object_id) AS first_object FROM marked GROUP BY usr, session HAVING max(ts) + INTERVAL 10 MINUTE <= {_OPEN}""",
    "stream_late_data": f"""WITH {_HITS} SELECT {_TEXT.format("w")}, kind, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS w, kw[1] AS kind FROM objects) WHERE w + INTERVAL 30 MINUTE <= {_OPEN} GROUP BY w, kind""",
}
