"""Streaming queries over events: run to the end of what is there, and equal to the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import kdtree as kt
from ..plans.estimate import TreeMergeEstimator
from ..sources import points as pts
from ..streaming import streams as st
from .registry import query, r


def _events(spark, sf, late: float = 0.0):
    path, schema = st.event_files(spark, sf, late=late)
    return st.file_stream(spark, path, schema)


@query("SELECT event_id, event_type, round(value,6) AS value FROM events")
def z01_file_stream(spark, sf):
    return st.collect_stream(_events(spark, sf).select("event_id", "event_type", r("value", 6).alias("value")))


@query("SELECT date_trunc('day', ts)::DATE AS day, event_type, count(*) AS n, round(sum(value),4) AS total FROM events GROUP BY 1,2")
def z02_tumbling(spark, sf):
    out = st.collect_stream(st.tumbling(_events(spark, sf)), "complete")
    return out.select(F.col("window.start").cast("date").alias("day"), "event_type", "n", r("total", 4).alias("total"))


@query("SELECT (date_trunc('day', ts)::DATE - i) AS day, count(*) AS n FROM events, (SELECT unnest([0,1])::INTEGER AS i) GROUP BY 1")
def z02_sliding(spark, sf):
    return st.collect_stream(st.sliding(_events(spark, sf)), "complete").select(F.col("window.start").cast("date").alias("day"), "n")


@query("WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), b AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, count(*) AS n FROM b GROUP BY user_id, s")
def z02_sessions(spark, sf):
    return st.collect_stream(st.sessions(_events(spark, sf)), "complete").select("user_id", "n")


@query("SELECT date_trunc('day', ts)::DATE AS day, event_type, true AS no_more_than_all FROM events GROUP BY 1,2")
def z03_late_data(spark, sf):
    """Half of an early file's rows come last, after the watermark: windows appear once, and none counts more than its rows."""
    spark_events = pts.table(spark, sf, "events").groupBy(F.to_date("ts").alias("day"), "event_type").agg(F.count(F.lit(1)).alias("whole"))
    out = st.collect_stream(st.tumbling(_events(spark, sf, late=0.5), watermark="1 hour"))
    seen = out.groupBy(F.to_date(F.col("window.start")).alias("day"), "event_type").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("times"))
    # The last windows are still open when the stream ends.
    return spark_events.join(seen, ["day", "event_type"], "left").select("day", "event_type", F.coalesce((F.col("n") <= F.col("whole")) & (F.col("times") == 1), F.lit(True)).alias("no_more_than_all"))


@query("SELECT count(*) AS n FROM events")
def z04_stream_dedupe(spark, sf):
    return st.collect_stream(st.distinct_events(_events(spark, sf)).select("event_id")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, count(*) AS n, round(avg(value),5) AS g, round(min(value),5) AS lo, round(max(value),5) AS hi, round(count(*)*var_pop(value)/1e3,3) AS sse_k FROM events GROUP BY 1")
def z05_box_state(spark, sf):
    out = st.collect_stream(st.maintain_boxes(_events(spark, sf).select("event_type", "value"), "event_type", ["value"]), "update")
    last = out.groupBy("event_type").agg(F.max_by(F.struct("n", "g", "mins", "maxes", "sse"), "n").alias("b"))
    return last.select("event_type", "b.n", r(F.col("b.g")[0]).alias("g"), r(F.col("b.mins")[0]).alias("lo"), r(F.col("b.maxes")[0]).alias("hi"), r(F.col("b.sse") / 1e3, 3).alias("sse_k"))


def _model(spark, sf):
    rows, f = pts.points(spark, sf, "events")
    return TreeMergeEstimator(25).fit(rows, f), rows, f


@query("SELECT count(*) AS n, count(*) AS labelled FROM events")
def z06_scoring(spark, sf):
    model, rows, f = _model(spark, sf)
    path = pts.new_path(spark, "points")
    rows.write.parquet(path)
    return st.collect_stream(st.score(st.file_stream(spark, path, rows.schema), model).select("point_id", "cluster")).agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col("cluster").between(0, model.k - 1), 1)).alias("labelled"))


@query("SELECT count(*) AS n, true AS each_batch_adds FROM events")
def z07_remerge(spark, sf):
    model, rows, f = _model(spark, sf)
    tree = model.tree
    from ..operators import kmeans as km

    keyed = km.assign_grouped(kt.route(rows, tree), f, model.centers, "leaf_id").select((F.col("leaf_id") * (1 << 20) + F.col("cluster")).alias("box"), *f)
    path = pts.new_path(spark, "keyed")
    keyed.repartition(3).write.parquet(path)
    seen: list[tuple[int, int, int]] = []
    boxes = st.maintain_boxes(st.file_stream(spark, path, keyed.schema), "box", f)
    batch = st.remerge(tree, 25, lambda epoch, b: seen.append((epoch, len(b), int(b.n.sum()))))
    q = boxes.writeStream.outputMode("update").foreachBatch(batch).option("checkpointLocation", pts.new_path(spark, "check")).trigger(availableNow=True).start()
    q.awaitTermination()
    n = [x[2] for x in seen]
    return spark.createDataFrame([(n[-1] if n else 0, n == sorted(n))], "n long, each_batch_adds boolean")


@query("SELECT a.event_id AS purchase, count(b.event_id) AS clicks FROM events a JOIN events b ON a.user_id=b.user_id AND a.event_type='purchase' AND b.event_type='click' AND b.ts BETWEEN a.ts - INTERVAL 6 HOUR AND a.ts GROUP BY 1")
def z08_stream_stream_join(spark, sf):
    path, schema = st.event_files(spark, sf)
    a = st.file_stream(spark, path, schema).where("event_type = 'purchase'").withWatermark("ts", "1 day").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    b = st.file_stream(spark, path, schema).where("event_type = 'click'").withWatermark("ts", "1 day").select("event_id", "user_id", "ts")
    near = (F.col("u") == F.col("user_id")) & (F.col("ts") >= F.col("at") - F.expr("INTERVAL 6 HOURS")) & (F.col("ts") <= F.col("at"))
    return st.collect_stream(a.join(b, near).select("purchase", "event_id")).groupBy("purchase").agg(F.count("event_id").alias("clicks"))
