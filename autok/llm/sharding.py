"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

Rows are dealt to blocks by a hash of their content; their number follows from the number of rows, so
that a block or a bucket holds about ``block_rows`` rows at any size. From the block counts alone
the driver draws how many rows of each block go to each shard - multivariate hypergeometric, so the
matrix has the law that a uniform permutation of all rows would give, with the shard sizes fixed in
advance (counts at most one apart). Each block is then permuted by itself and cut at the drawn
counts, the rows move to their shards, and each shard is permuted again by an independent hash.
The matrix has blocks x shards numbers, a few megabytes for 10^11 rows; rows never leave the JVM.

The last permutation orders by a hash; its leading bits are a bucket, buckets are counted, and rows
are ranked only in their bucket, so that no task gets a whole shard.

Defined results: null text has size 8 and a null-safe digest of the empty text; repeated rows are
told apart by their number among equal rows, so copies move independently; ties of the hashes are
broken by id; an empty table gives an empty table; other columns are carried in a struct.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import unpacked, whole_rows


def hypergeometric(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """How many of n draws without replacement are good; exact inversion around the mode, for any counts."""
    low, high = max(0, n - bad), min(good, n)
    if low == high:
        return low
    if good + bad < 1_000_000_000:
        return int(rng.hypergeometric(good, bad, n))
    total = good + bad
    mode = min(high, max(low, (n + 1) * (good + 1) // (total + 2)))
    reach = 40 + int(12 * np.sqrt(n * (good / total) * (bad / total) * max(1, total - n) / max(1, total - 1)))
    up = np.arange(mode, min(high, mode + reach), dtype=float)
    down = np.arange(mode, max(low, mode - reach), -1, dtype=float)
    rise = np.cumsum(np.log((good - up) * (n - up) / ((up + 1) * (bad - n + up + 1))))
    fall = np.cumsum(np.log(down * (bad - n + down) / ((good - down + 1) * (n - down + 1))))
    p = np.exp(np.concatenate([fall[::-1], [0.0], rise]))
    return mode - len(down) + int(np.searchsorted(np.cumsum(p), rng.random() * p.sum(), "right").clip(0, len(p) - 1))


def communication_matrix(block_rows: list[int], shards: int, seed: int) -> np.ndarray:
    """Rows from each block (down) to each shard (across); margins are the block and shard sizes."""
    total, rng = sum(block_rows), np.random.default_rng(seed)
    room = [total // shards + (s < total % shards) for s in range(shards)]
    out = np.zeros((len(block_rows), shards), dtype=np.int64)
    for b, n in enumerate(block_rows):
        others = sum(room)
        for s in range(shards):
            others -= room[s]
            out[b, s] = hypergeometric(rng, room[s], others, n)
            n -= int(out[b, s])
            room[s] -= int(out[b, s])
    return out


def shard(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text", blocks: int | None = None, buckets: int | None = None, block_rows: int = 250_000, seed: int = 9, carry: list[str] | None = None) -> DataFrame:
    """Each row (or its columns ``carry``) as __row with __size, __crc, __shard and __slot (gapless from 0 in each shard)."""
    if blocks is None or buckets is None:
        n = docs.count()
        blocks = blocks or min(1 << 17, max(64, -(-n // block_rows)))
        buckets = buckets or 1 << max(6, (-(-n // (shards * block_rows)) - 1).bit_length())
    spark, text = docs.sparkSession, F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    rows = whole_rows(docs, carry, __id=F.col(id_col), __size=(F.octet_length(text) + 8).cast("bigint"), __crc=F.crc32(text), __own=F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)))
    rows = rows.withColumn("__block", F.pmod("__own", F.lit(blocks)).cast("int"))
    count = {r["__block"]: r["count"] for r in rows.groupBy("__block").count().collect()}  # one row a block
    matrix = communication_matrix([count.get(b, 0) for b in range(blocks)], shards, seed).cumsum(axis=1)
    ends = spark.range(1).select(F.posexplode(F.from_json(F.lit(str(matrix.tolist())), "array<array<bigint>>")).alias("__block", "__ends"))
    same = W.partitionBy("__block", "__own").orderBy("__id")
    local = rows.repartition("__block").withColumn("__again", F.row_number().over(same))
    local = local.withColumn("__mix", F.xxhash64(F.lit(seed + 1), "__own", "__again"))
    local = local.withColumn("__rank", F.row_number().over(W.partitionBy("__block").orderBy("__mix", "__id")))
    sent = local.join(F.broadcast(ends), "__block")
    sent = sent.select("__row", "__id", "__size", "__crc", F.size(F.filter("__ends", lambda e: e < F.col("__rank"))).alias("__shard"), F.xxhash64(F.lit(seed + 2), "__own", "__again").alias("__last"))
    sent = sent.withColumn("__bucket", F.shiftrightunsigned("__last", 64 - buckets.bit_length() + 1).cast("int"))
    at = ["__shard", "__bucket"]
    starts = sent.groupBy(*at).count().select(*at, F.coalesce(F.sum("count").over(W.partitionBy("__shard").orderBy("__bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__start"))
    ordered = sent.withColumn("__nth", F.row_number().over(W.partitionBy(*at).orderBy("__last", "__id")))
    out = ordered.join(F.broadcast(starts), at)  # shards x buckets rows, some per block_rows rows
    return out.select("__row", "__size", "__crc", F.col("__shard").cast("int"), (F.col("__start") + F.col("__nth") - 1).cast("bigint").alias("__slot"))


def sharded(docs: DataFrame, shards: int = 24, **options) -> DataFrame:
    """The columns of the input with shard and slot."""
    keep = [c for c in docs.columns if c not in ("shard", "slot")]
    return unpacked(shard(docs, shards, **options), keep, F.col("__shard").alias("shard"), F.col("__slot").alias("slot"))


def write_shards(docs: DataFrame, path: str, shards: int = 24, **options) -> None:
    """Parquet folders shard=0 ... in slot order, each shard written by as many tasks as it has buckets of rows."""
    out = sharded(docs, shards, **options)
    out.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
