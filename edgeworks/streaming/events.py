"""Streams over the events table: windows, watermarks, deduplication, joins, state, and a dynamic builder while loading.

Every query runs to the end of what is there (availableNow), writes Parquet in the shared folder, and reads it
back. REGISTRY: name -> (query, SQL of the batch twin).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.operators import layouts
from edgeworks.plans.session import fresh_dir, reliable, ship, table

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
REGISTRY: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def operator(sql: str | None):
    def add(f):
        REGISTRY[f"stream_{f.__name__}"] = (f, sql)
        return f

    return add


def source(spark: SparkSession, d: str, files: int = 1) -> DataFrame:
    """The events as a file stream of fixed schema, at most ``files`` files a batch."""
    ship(spark)
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, d))


def _folder(spark: SparkSession, d: str) -> str:
    """A stream reads folders: the events go to one of their own, four files written one after another in time order."""
    path = fresh_dir(spark, "events")
    ranged = reliable(table(spark, d, "events").repartitionByRange(4, "ts").withColumn("part", F.spark_partition_id()))
    for part in range(4):
        ranged.filter(F.col("part") == part).drop("part").coalesce(1).sortWithinPartitions("ts", "event_id").write.mode("append").parquet(path)
    return path


def timed(df: DataFrame) -> DataFrame:
    """Watermarks need an instant; the table's times are local ones."""
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run the stream over all that is there and give the rows it wrote."""
    spark = df.sparkSession
    out, check = fresh_dir(spark, f"stream-{name}"), fresh_dir(spark, f"state-{name}")
    if mode == "append":
        run = df.writeStream.format("parquet").option("path", out)
    else:  # a file sink only appends: a complete result replaces the one before
        run = df.writeStream.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(out))
    run.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


@operator("SELECT CAST(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS TIMESTAMP) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling(spark, d):
    out = source(spark, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select(F.col("w.start").alias("day"), "event_type", "n"), "tumbling", "complete")


@operator("""SELECT CAST(s AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT ts, unnest([time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 1 DAY]) AS s FROM events) GROUP BY 1""")
def sliding(spark, d):
    out = source(spark, d).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select(F.col("w.start").alias("start"), "n"), "sliding", "complete")


@operator("""WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM events),
    s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def session(spark, d):
    out = source(spark, d).groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select("user_id", F.col("w.start").alias("start"), "n"), "session", "complete")


@operator(None)
def watermark_late(spark, d):
    """Closed days only: a day is written once the watermark has passed its end; later rows of it are left out."""
    out = timed(source(spark, d)).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(out.select(F.col("w.start").alias("day"), "n"), "late")


@operator("SELECT user_id, event_type, count(*) AS n FROM (SELECT DISTINCT user_id, event_type FROM events) GROUP BY 1, 2")
def dedup(spark, d):
    out = source(spark, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"])
    return drained(out, "dedup").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


@operator("SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def dedup_watermark(spark, d):
    """Every event twice in the stream, once in the result."""
    twice = timed(source(spark, d)).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "400 days")
    out = drained(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "once")
    return out.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_id").alias("ids"))


@operator("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def static_join(spark, d):
    joined = source(spark, d).select("user_id").join(table(spark, d, "customer", "c_custkey", "c_mktsegment"), F.col("user_id") == F.col("c_custkey"))
    return drained(joined.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "static", "complete")


@operator("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def interval_join(spark, d):
    """Two streams within ten minutes of each other; watermarks bound what is kept."""
    a = timed(source(spark, d, 4)).select(F.col("event_id").alias("a"), F.col("ts").alias("at"), F.col("user_id").alias("ua")).withWatermark("at", "400 days")
    b = timed(source(spark, d, 4)).select(F.col("event_id").alias("b"), F.col("ts").alias("bt"), F.col("user_id").alias("ub")).withWatermark("bt", "400 days")
    near = (F.col("ua") == F.col("ub")) & (F.col("bt") > F.col("at")) & (F.col("bt") <= F.col("at") + F.expr("interval 10 minutes"))
    return drained(a.join(b, near).select("a", "b"), "interval")


@operator("SELECT user_id, prior AS src, event_id AS dst FROM (SELECT user_id, event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prior FROM events) WHERE prior IS NOT NULL")
def stateful_edges(spark, d):
    """Event to the user's next event across batches: each user's last event is the state."""

    def edges(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        before = [state.get[0]] if state.exists else []
        chain = before + ids
        state.update((ids[-1],))
        yield pd.DataFrame({"user_id": key[0], "src": chain[:-1], "dst": chain[1:]})

    out = source(spark, d).select("user_id", "event_id", "ts").groupBy("user_id").applyInPandasWithState(edges, "user_id long, src long, dst long", "last long", "append", "NoTimeout")
    return drained(out, "edges")


@operator("""WITH e AS (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, CAST(extract(hour FROM ts) AS BIGINT) AS dst FROM events)) SELECT src AS id, count(*) AS deg, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM e GROUP BY src""")
def dynamic_adjacency(spark, d):
    """The dynamic builder while loading: each batch appends list chunks; a last pass joins a vertex's chunks."""
    chunks = fresh_dir(spark, "chunks")

    def grow(rows: DataFrame, batch: int) -> None:
        lists = layouts.build_dynamic(rows.select(F.col("user_id").alias("src"), F.hour("ts").cast("long").alias("dst"), F.lit(1).cast("long").alias("w")).distinct())
        lists.withColumn("batch", F.lit(batch)).write.mode("append").parquet(chunks)

    source(spark, d).writeStream.foreachBatch(grow).option("checkpointLocation", fresh_dir(spark, "state-chunks")).trigger(availableNow=True).start().awaitTermination()
    whole = spark.read.parquet(chunks).groupBy("id").agg(F.array_sort(F.array_distinct(F.transform(F.flatten(F.collect_list("nbrs")), lambda x: x["nbr"]))).alias("x"))
    return whole.select("id", F.size("x").cast("long").alias("deg"), F.array_join(F.transform("x", lambda v: v.cast("string")), ",").alias("nbrs"))
