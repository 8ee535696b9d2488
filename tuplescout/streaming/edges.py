"""Edges and statistics from a stream of events. Event times are cast to timestamp, which watermarks need."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplescout.functions import ids

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_a_batch: int = 1) -> DataFrame:
    """Parquet files of events as they arrive: event_id, user_id, event_type, k, ts."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_batch).parquet(path)
    return raw.select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.col("ts").cast("timestamp").alias("ts"))


def triples(events: DataFrame) -> DataFrame:
    """(subj, prop, obj, ts) of each event with a key."""
    return events.where("user_id is not null and k is not null").select(
        ids.packed("customer", F.col("user_id")).alias("subj"), F.concat(F.lit("did_"), F.col("event_type")).alias("prop"), ids.packed("key", F.col("k")).alias("obj"), "ts")


def dedupe(stream: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """First row of each key within the delay; state is as large as the keys of that time."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def distinct_triples(stream: DataFrame) -> DataFrame:
    """A set of edges over all time; state grows with the edges."""
    return stream.dropDuplicates(["subj", "prop", "obj"])


def prop_counts(stream: DataFrame) -> DataFrame:
    """Running edges per label (update or complete mode)."""
    return stream.groupBy("prop").agg(F.count(F.lit(1)).alias("n_edges"))


def participation(stream: DataFrame) -> DataFrame:
    """Running edges per (label, node, orientation)."""
    ends = F.array(F.struct(F.col("subj").alias("node"), F.lit(True).alias("out")), F.struct(F.col("obj").alias("node"), F.lit(False).alias("out")))
    return stream.select("prop", F.inline(ends)).groupBy("prop", "node", "out").agg(F.count(F.lit(1)).alias("n"))


def windowed(stream: DataFrame, size: str | None = None, slide: str | None = None, gap: str | None = None, late: str = "1 hour", by: list[str] | None = None) -> DataFrame:
    """Counts per tumbling (size), sliding (size, slide) or session (gap) window and keys."""
    window = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(window.alias("window"), *(by or ["event_type"])).agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("window.start").alias("start_us"), *(by or ["event_type"]), "n")


def late_side(stream: DataFrame, path: str, checkpoint: str, seconds: int):
    """Splits each batch by the largest time seen in earlier batches less `seconds`: on time to path/on, late to path/late."""
    def split(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        seen = spark.createDataFrame([], "m timestamp")
        if batch_id:
            seen = spark.read.parquet(f"{path}/seen").agg(F.max("m").alias("m"))
        limit = seen.agg(F.max("m")).first()[0]
        edge = F.lit(limit) - F.make_interval(secs=F.lit(seconds)) if limit is not None else None
        late = F.col("ts") < edge if edge is not None else F.lit(False)
        batch.where(~late).write.mode("overwrite").parquet(f"{path}/on/batch={batch_id}")
        batch.where(late).write.mode("overwrite").parquet(f"{path}/late/batch={batch_id}")
        batch.agg(F.max("ts").alias("m")).write.mode("overwrite").parquet(f"{path}/seen/batch={batch_id}")
    return stream.writeStream.foreachBatch(split).option("checkpointLocation", checkpoint)


def funnel(views: DataFrame, purchases: DataFrame, within: str = "1 day", late: str | None = None) -> DataFrame:
    """Views followed by a purchase of the same key within a day; two streams or two tables."""
    v = views.select("user_id", "k", F.col("event_id").alias("view_id"), F.col("ts").alias("view_ts"))
    p = purchases.select(F.col("user_id").alias("u"), F.col("k").alias("pk"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts"))
    if late:
        v, p = v.withWatermark("view_ts", late), p.withWatermark("purchase_ts", late)
    on = (F.col("user_id") == F.col("u")) & (F.col("k") == F.col("pk")) & (F.col("purchase_ts") >= F.col("view_ts")) & (F.col("purchase_ts") <= F.col("view_ts") + F.expr(f"interval {within}"))
    return v.join(p, on).select("user_id", "k", "view_id", "purchase_id")


def standing(edges: DataFrame, graph, pattern, answer: list[str]) -> DataFrame:
    """Answers that new edges of one label complete: the stream's edge joined with the pattern's other, stored edges.

    pattern: (streaming edge, rest) with edges (var, label, var); each stored edge shares a variable with what is bound."""
    (s, prop, o), rest = pattern
    df = edges.where(F.col("prop") == prop).select(F.col("subj").alias(s), F.col("obj").alias(o))
    for a, p, b in rest:
        table = graph.edges(p).select(F.col("subj").alias(a), F.col("obj").alias(b))
        df = df.join(table, [c for c in (a, b) if c in df.columns])
    return df.select(*answer)


def to_table(df: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    """Runs what is there and ends; with the same checkpoint a later call goes on where this one ended."""
    return df.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
