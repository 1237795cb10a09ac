"""Structured Streaming forms: scoring, stateful box summaries, micro-batch merging, windows over events."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import kdtree as kt
from ..operators import merge as mg
from ..operators.boxes import Boxes, Criteria
from ..plans.estimate import Model
from ..sources.points import new_path

STATE = "n long, g array<double>, mins array<double>, maxes array<double>, sse double"


def file_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def score(stream: DataFrame, model: Model) -> DataFrame:
    """Clusters of arriving points: the model's map, no state."""
    return model.transform(stream)


def merge_batch(old: tuple | None, x: np.ndarray) -> tuple:
    """Box of old state and new points together; counts, means, errors by the union rule, bounds by extremes."""
    n, g = len(x), x.mean(axis=0)
    new = (n, g, x.min(axis=0), x.max(axis=0), float(((x - g) ** 2).sum()))
    if old is None:
        return new
    n0, g0, lo, hi, s0 = old[0], np.array(old[1]), np.array(old[2]), np.array(old[3]), old[4]
    return n0 + n, (n0 * g0 + n * g) / (n0 + n), np.minimum(lo, new[2]), np.maximum(hi, new[3]), s0 + new[4] + n0 * n / (n0 + n) * float(((g0 - g) ** 2).sum())


def maintain_boxes(stream: DataFrame, key: str, features: list[str]) -> DataFrame:
    """key, n, g, mins, maxes, sse after each batch, for the keys that it touched (update mode)."""

    def step(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        now = state.get if state.exists else None
        for pdf in batches:
            if len(pdf):
                now = merge_batch(now, pdf[features].to_numpy(dtype=float))
        n, g, lo, hi, s = now
        now = (int(n), [float(v) for v in g], [float(v) for v in lo], [float(v) for v in hi], float(s))
        state.update(now)
        yield pd.DataFrame({key: [k[0]], "n": [now[0]], "g": [now[1]], "mins": [now[2]], "maxes": [now[3]], "sse": [now[4]]})

    kind = dict(stream.dtypes)[key]
    return stream.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, {STATE}", STATE, "update", GroupStateTimeout.NoTimeout)


def remerge(tree: kt.Tree, k_max: float, sink: Callable[[int, Boxes], None], th: float = mg.TH_EVO, criteria: Criteria = Criteria(), rule: str = mg.THEVO_RULE) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: keeps the newest box of each (leaf, cluster) and merges to the root again."""
    held: dict[tuple[int, int], dict] = {}

    def batch(df: DataFrame, epoch: int) -> None:
        for r in df.collect():  # leaves x leaf clusters rows at most
            leaf, c = divmod(r["box"], 1 << 20)
            held[leaf, c] = r.asDict()
        lists = {i: Boxes.of([held[k] for k in sorted(held) if k[0] == i], lambda r: ((r["box"] >> 20, r["box"] & ((1 << 20) - 1)),)) for i in tree.leaves}
        if all(len(b) for b in lists.values()):
            sink(epoch, mg.merge_tree(lists, tree, mg.adapt_th_evo(th, k_max, len(held), rule), criteria))

    return batch


def collect_stream(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return the rows it has written, in a table of the shared folder.

    append: all rows. complete: the last batch's table, each batch in a folder of its own that the next
    one replaces. update: every batch's rows.
    """
    spark = df.sparkSession
    where = new_path(spark, "stream")
    stream = df.writeStream.option("checkpointLocation", f"{where}/check").trigger(availableNow=True)
    if mode == "append":
        q = stream.format("parquet").option("path", f"{where}/out").start()
    else:
        write = lambda b, epoch: b.write.mode("overwrite").parquet(f"{where}/out" if mode == "complete" else f"{where}/out/batch={epoch}")
        q = stream.outputMode(mode).foreachBatch(write).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{where}/out").select(*df.columns)


def event_files(spark: SparkSession, sf_dir: str, parts: int = 4, late: float = 0.0) -> tuple[str, object]:
    """Events written as files in order of time, one per trigger. With ``late`` a share of an early file's rows comes last."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    path = new_path(spark, "events")
    span = ev.agg(F.min(F.unix_micros("ts")).alias("a"), F.max(F.unix_micros("ts")).alias("b")).first()
    part = F.floor((F.unix_micros("ts") - span["a"]) / ((span["b"] - span["a"] + 1) / parts)).cast("int")
    if late:
        part = F.when((part == 0) & (F.pmod(F.xxhash64("event_id"), F.lit(100)) < int(late * 100)), F.lit(parts - 1)).otherwise(part)
    for i in range(parts):
        ev.where(part == i).coalesce(1).write.mode("append").parquet(path)
    return path, ev.schema


def tumbling(stream: DataFrame, width: str = "1 day", watermark: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day", watermark: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy(F.window("ts", width, step)).agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str = "6 hours", watermark: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))


def distinct_events(stream: DataFrame, watermark: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
