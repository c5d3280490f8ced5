"""Structured Streaming over the event log: windows, late rows, duplicates and whole documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treepaths.plans.local import evaluate_pages
from treepaths.sources.store import shared_path


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what there is and return what it wrote: a table in the shared folder, with checkpoints beside it."""
    spark = stream.sparkSession
    path = shared_path(spark, "stream")
    if mode == "complete":
        def put(df, _):
            df.write.mode("overwrite").parquet(f"{path}/out")

        run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(put).start()
    else:
        run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).format("parquet").start(f"{path}/out")
    run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def source(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/{table}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{table}.parque[t]")


def tumble(spark, d):
    s = source(spark, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("cnt"))
    return drain(s.select(F.col("w.start").alias("day"), "event_type", "cnt"), "complete")


def slide(spark, d):
    s = source(spark, d, "events").groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("cnt"))
    return drain(s.select(F.col("w.start").alias("day"), "cnt"), "complete")


def session(spark, d):
    s = source(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("cnt"))
    return drain(s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("began"), "cnt"), "complete")


def dedup(spark, d):
    return drain(source(spark, d, "events").select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]))


def static_join(spark, d):
    items = spark.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(source(spark, d, "events").where("event_type = 'purchase'").join(items, "user_id").select("event_id", "c_mktsegment"))


def docs(spark, d):
    """Micro-batches of whole pages, each page evaluated by itself."""
    return drain(evaluate_pages(source(spark, d, "pages"), "//nav//a"))


#: Tags of a document that arrive in one piece.
PIECE = 50
#: Tags that never open.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


def pieces(pages: DataFrame) -> DataFrame:
    """``(page_id, seq, tags)``: each document's tags, without comments and script, in numbered pieces."""
    bare = F.regexp_replace(F.regexp_replace("html", r"(?s)<!--.*?-->|<![^>]*>", ""), r"(?s)(<(script|style)[^>]*>).*?(</(script|style))", "$1$3")
    tags = pages.select("page_id", F.transform(F.regexp_extract_all(bare, F.lit("(</?[A-Za-z][A-Za-z0-9-]*)"), F.lit(1)), F.lower).alias("t")).where(F.size("t") > 0)
    starts = F.sequence(F.lit(0), F.size("t") - 1, F.lit(PIECE))
    return tags.select("page_id", "t", F.posexplode(starts).alias("seq", "at")).select("page_id", F.col("seq").cast("long").alias("seq"), F.slice("t", F.col("at") + 1, PIECE).alias("tags"))


def open_elements(stream: DataFrame, path: tuple[str, ...]) -> DataFrame:
    """``(page_id, pre, name)``: answers of a path of descendant steps, found forwards while documents arrive in pieces.

    The state of a document is its stack of open elements with their numbers, the next piece's number, and pieces that came
    early; it is bounded by the depth and the pieces out of order. Pieces may come in any order and in several batches.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def run(key, frames, state):
        names, pre, due, early = state.get if state.exists else ([], 0, 0, [])
        names, waiting = list(names), {int(q): list(t) for q, t in early}
        for f in frames:
            waiting |= {int(q): list(t) for q, t in zip(f["seq"], f["tags"]) if q >= due}
        hits = []
        while due in waiting:
            for tag in waiting.pop(due):
                if tag.startswith("</"):
                    if tag[2:] in names:
                        del names[len(names) - 1 - names[::-1].index(tag[2:]) :]
                    continue
                pre, name = pre + 1, tag[1:]
                met = 0
                for above in names:
                    met += met < len(path) - 1 and above == path[met]
                if met == len(path) - 1 and name == path[-1]:
                    hits.append((key[0], pre, name))
                if name not in VOID:
                    names.append(name)
            due += 1
        state.update((names, pre, due, sorted(waiting.items())))
        yield pd.DataFrame(hits, columns=["page_id", "pre", "name"])

    kept = "names array<string>, pre long, due long, early array<struct<seq: long, tags: array<string>>>"
    return stream.groupBy("page_id").applyInPandasWithState(run, "page_id long, pre long, name string", kept, "append", GroupStateTimeout.NoTimeout)


def state(spark, d):
    return drain(open_elements(pieces(source(spark, d, "pages")), ("nav", "a")))


def watermark(spark, d):
    """Windows closed by the watermark alone: in append mode a window appears once no row of it can come."""
    s = source(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")
    return drain(s.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("cnt")).select(F.col("w.start").cast("timestamp_ntz").alias("day"), "cnt"))


def late(spark, d):
    """Three batches; the last is older than the watermark that the first one left, so that its rows change nothing."""
    events = spark.read.parquet(f"{d}/events.parquet").select("ts", "event_id")
    last = events.agg(F.max("ts").alias("e")).first()["e"]
    edge, recent = (F.lit(last) - F.expr(f"interval {x}") for x in ("3 days", "12 hours"))
    path = shared_path(spark, "late-events")
    for rows in (events.where((F.col("ts") > edge) & (F.col("ts") <= recent)), events.where(F.col("ts") > recent), events.where(F.col("ts") <= edge)):
        rows.coalesce(1).write.mode("append").parquet(path)
    s = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)
    s = s.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")
    return drain(s.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("cnt")).select(F.col("w.start").cast("timestamp_ntz").alias("day"), "cnt"))


def modes(spark, d):
    """The same counts in update mode, batches added up by their last word on each group."""
    s = source(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("cnt"))
    path = shared_path(spark, "updates")

    def put(df, batch):
        df.withColumn("batch", F.lit(batch)).write.mode("append").parquet(f"{path}/out")

    s.writeStream.outputMode("update").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return spark.read.parquet(f"{path}/out").groupBy("event_type").agg(F.max_by("cnt", "batch").alias("cnt"))


def stream_join(spark, d):
    """Two streams of one log: views with the same user's purchases within the hour after."""
    log = lambda kind, p: source(spark, d, "events").where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{p}_user"), F.col("event_id").alias(p), F.col("ts").cast("timestamp").alias(f"{p}_ts")).withWatermark(f"{p}_ts", "1 day")
    on = F.expr("seen_user = bought_user and bought_ts >= seen_ts and bought_ts <= seen_ts + interval 1 hour")
    return drain(log("view", "seen").join(log("purchase", "bought"), on).select("seen", "bought"))


def queries() -> dict:
    return {"op_st_late": late, "op_st_modes": modes, "op_st_stream_join": stream_join, "op_st_tumble": tumble, "op_st_slide": slide, "op_st_session": session, "op_st_dedup": dedup, "op_st_join": static_join, "op_st_docs": docs, "op_st_state": state, "op_st_watermark": watermark}


def oracle_sql() -> dict[str, str]:
    from treepaths.workloads import W

    return {
        "op_st_late": "select day, cnt from (select date_trunc('day', ts)::timestamp as day, count(*) as cnt from events where ts > (select max(ts) - interval 3 day from events) group by 1) where day + interval 1 day <= (select max(ts) - interval 1 day from events)",
        "op_st_modes": "select event_type, count(*) as cnt from events group by event_type",
        "op_st_stream_join": "select a.event_id as seen, b.event_id as bought from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour",
        "op_st_tumble": "select date_trunc('day', ts)::timestamp as day, event_type, count(*) as cnt from events group by 1, 2",
        "op_st_slide": "select day, count(*) as cnt from (select unnest([date_trunc('day', ts)::timestamp, date_trunc('day', ts)::timestamp - interval 1 day]) as day from events) group by day",
        "op_st_session": "select user_id, min(ts)::timestamp as began, count(*) as cnt from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as s from (select *, case when lag(ts) over (partition by user_id order by ts, event_id) > ts - interval 30 minute then 0 else 1 end as fresh from events)) group by user_id, s",
        "op_st_dedup": "select distinct user_id, event_type from events",
        "op_st_join": "select event_id, c_mktsegment from events join customer on user_id = c_custkey where event_type = 'purchase'",
        "op_st_docs": W["w_a2p"].sql,
        "op_st_state": W["w_a2p"].sql,
        "op_st_watermark": "select day, cnt from (select date_trunc('day', ts)::timestamp as day, count(*) as cnt from events group by 1) where day + interval 1 day <= (select max(ts) - interval 1 day from events)",
    }
