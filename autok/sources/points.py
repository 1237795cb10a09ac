"""Points: a table with an id, an optional label and numeric columns, made from any of the given tables."""

from __future__ import annotations

import atexit
import uuid
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, NumericType, TimestampNTZType, TimestampType

_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the one for checkpoints, else one in the warehouse, which they share too."""
    conf = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir") + "/autok-tables"
    return conf.rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def new_path(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that no other call gets; removed when the driver ends."""
    path = f"{shared_dir(spark)}/autok-{label}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def cut(df: DataFrame, label: str) -> DataFrame:
    """Written to the folder all machines share and read again: what follows neither repeats its work nor needs a lost executor."""
    path = new_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            remove(spark, path)
        except Exception:  # noqa: BLE001  the session may have ended before
            return


@dataclass(frozen=True)
class FeatureSpec:
    """cols: column names or name=SQL expression; nulls: fail, drop or mean; scale: none, minmax or zscore.

    costly: the expressions are written once; the pass for the scaling, the one for nulls and later ones read columns.
    where: the rows that are points; others, and those for which it is null, are none.
    """

    cols: tuple[str, ...]
    id: str
    label: str | None = None
    scale: str = "none"
    nulls: str = "fail"
    costly: bool = False
    where: str | None = None
    names: tuple[str, ...] = field(default=())

    @property
    def features(self) -> list[str]:
        return [f"f{i}" for i in range(len(self.cols))]


def numeric(df: DataFrame, expression: str) -> Column:
    """A column or expression as double: times as epoch seconds, truth as 0 or 1; anything else is refused."""
    kind = df.select(F.expr(expression).alias("c")).schema["c"].dataType
    if isinstance(kind, (NumericType, BooleanType)):
        return F.expr(expression).cast("double")
    if isinstance(kind, (TimestampType, TimestampNTZType)):
        return F.unix_micros(F.expr(expression).cast("timestamp")) / 1e6
    raise TypeError(f"{expression} is {kind.simpleString()}, not numeric")


def assemble(df: DataFrame, spec: FeatureSpec) -> DataFrame:
    """point_id, label, f0 ...: pruned to what the spec names, checked at analysis time."""
    cols = [numeric(df, e).alias(f"f{i}") for i, e in enumerate(spec.cols)]
    label = F.expr(spec.label).cast("string") if spec.label else F.lit(None).cast("string")
    df = df.where(spec.where) if spec.where else df
    rows = df.select(F.expr(spec.id).alias("point_id"), label.alias("label"), *cols)
    rows = cut(rows, "features") if spec.costly else rows
    fs = spec.features
    bad = F.lit(False)
    for f in fs:
        bad = bad | F.col(f).isNull() | F.isnan(f)
    if spec.nulls == "drop":
        rows = rows.where(~bad)
    elif spec.nulls == "mean":
        m = rows.agg(*[F.avg(F.when(~F.isnan(f), F.col(f))).alias(f"m_{f}") for f in fs])
        rows = rows.crossJoin(F.broadcast(m)).withColumns({f: F.when(F.col(f).isNull() | F.isnan(f), F.col(f"m_{f}")).otherwise(F.col(f)) for f in fs}).drop(*[f"m_{f}" for f in fs])
    else:
        rows = rows.withColumn(fs[0], F.when(bad, F.raise_error(F.lit("null or NaN in a feature")).cast("double")).otherwise(F.col(fs[0])))
    return scaled(rows, fs, spec.scale)


def scaled(rows: DataFrame, features: list[str], how: str) -> DataFrame:
    """Scaling from one aggregate row, broadcast; constant columns become 0."""
    if how == "none":
        return rows
    aggs = []
    for f in features:
        lo, by = (F.min(f), F.max(f) - F.min(f)) if how == "minmax" else (F.avg(f), F.stddev_pop(f))
        aggs += [lo.alias(f"lo_{f}"), by.alias(f"by_{f}")]
    one = rows.agg(*aggs)
    out = rows.crossJoin(F.broadcast(one))
    out = out.withColumns({f: F.when(F.col(f"by_{f}") > 0, (F.col(f) - F.col(f"lo_{f}")) / F.col(f"by_{f}")).otherwise(F.lit(0.0)) for f in features})
    return out.select(*rows.columns)


def vectors(df: DataFrame, column: str, id_col: str, label: str | None = None, d: int | None = None) -> DataFrame:
    """An array column as scalar features; the length must be the same in every row."""
    kind = df.schema[column].dataType
    if not isinstance(kind, ArrayType):
        raise TypeError(f"{column} is {kind.simpleString()}, not an array")
    d = d or df.select(F.size(column).alias("n")).where("n > 0").first()["n"]
    v = F.when(F.size(column) == d, F.col(column)).otherwise(F.raise_error(F.lit("array length differs")).cast("array<double>"))
    rows = df.select(F.col(id_col).alias("point_id"), (F.col(label).cast("string") if label else F.lit(None).cast("string")).alias("label"), v.alias("__v"))
    return rows.select("point_id", "label", *[F.col("__v")[i].cast("double").alias(f"f{i}") for i in range(d)])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Text measures: words, word length, shares of digits, capitals, marks, spaces and non-ASCII, lines, distinct words.
TEXT = (
    "length(text)", "size(split(text, '[ \\\\n]+'))", "length(text) / size(split(text, '[ \\\\n]+'))", "length(regexp_replace(text, '[^0-9]', '')) / greatest(length(text), 1)",
    "length(regexp_replace(text, '[^A-Z]', '')) / greatest(length(text), 1)", "length(regexp_replace(text, '[^!-/:-@]', '')) / greatest(length(text), 1)", "length(regexp_replace(text, '[^ ]', '')) / greatest(length(text), 1)",
    "(octet_length(text) - length(text)) / greatest(length(text), 1)", "length(regexp_replace(text, '[^\\\\n]', '')) + 1", "size(array_distinct(split(text, '[ \\\\n]+'))) / size(split(text, '[ \\\\n]+'))",
)

SPECS = {
    "lineitem": ("lineitem", FeatureSpec(("l_quantity", "l_extendedprice", "l_discount", "l_tax"), "md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate))", "concat(l_returnflag, l_linestatus)", "minmax")),
    "orders": ("orders", FeatureSpec(("o_totalprice", "datediff(o_orderdate, date'1995-01-01')"), "o_orderkey", "o_orderpriority", "minmax")),
    "part": ("part", FeatureSpec(("p_size", "p_retailprice"), "p_partkey", "p_type", "minmax")),
    "events": ("events", FeatureSpec(("value", "hour(ts)", "dayofmonth(ts)", "cast(get_json_object(props, '$.k') as double)"), "event_id", "event_type", "minmax", "mean")),
    "documents": ("documents", FeatureSpec(TEXT, "doc_id", "coalesce(lang, '')", "zscore", "drop", True, "text <> ''")),
    "conversations": ("conversations", FeatureSpec(("length(text)", "size(split(text, ' '))", "turn"), "concat_ws('-', conv_id, turn)", "role", "zscore", "drop")),
}


def points(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, list[str]]:
    """Points and feature names of a given table."""
    if name == "embeddings":
        rows = vectors(table(spark, sf_dir, name), "embedding", "vec_id", "label")
        return rows, [c for c in rows.columns if c[0] == "f"]
    if name == "customer_rfm":
        rows = rfm(spark, sf_dir)
        spec = FeatureSpec(("c_acctbal", "n_orders", "spend", "mean_quantity", "last_day"), "c_custkey", "c_mktsegment", "zscore", "mean")
        return assemble(rows, spec), spec.features
    source, spec = SPECS[name]
    return assemble(table(spark, sf_dir, source), spec), spec.features


def rfm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with order count, spend, mean line quantity and last order day; orders are summed before they meet customers."""
    o = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n_orders"), F.max(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))).cast("double").alias("last_day"))
    line = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("spend"), F.sum("l_quantity").alias("quantity"), F.count(F.lit(1)).alias("lines"))
    spent = table(spark, sf_dir, "orders").join(line, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.sum("spend").alias("spend"), (F.sum("quantity") / F.sum("lines")).alias("mean_quantity"))
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_mktsegment")
    out = c.join(o, F.col("c_custkey") == F.col("o_custkey"), "left").drop("o_custkey").join(spent, F.col("c_custkey") == F.col("o_custkey"), "left").drop("o_custkey")
    return out.fillna(0, ["n_orders", "spend"])


def sample(df: DataFrame, id_col: str, per_million: int, seed: int = 0, portable: bool = False) -> DataFrame:
    """The same rows at every run and layout: those whose hashed id falls below the share. ``portable``: by md5, as any SQL engine can."""
    if portable:
        h = F.conv(F.substring(F.md5(F.concat(F.lit(f"u{seed}:"), F.col(id_col).cast("string"))), 1, 8), 16, 10).cast("bigint")
        return df.where(h < per_million * (1 << 32) // 1_000_000)
    return df.where(F.pmod(F.xxhash64(F.lit(seed), F.col(id_col)), F.lit(1_000_000)) < per_million)


def class_numbers(df: DataFrame, label: str = "label") -> DataFrame:
    """Labels as dense numbers: ranked among the distinct labels only, then joined."""
    names = df.select(label).distinct().withColumn("class_id", F.dense_rank().over(W.orderBy(label)) - 1)
    return df.join(F.broadcast(names) if names.count() <= 100_000 else names, label)
