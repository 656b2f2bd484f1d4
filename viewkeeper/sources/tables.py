"""The given tables, and the relations that the experiments derive from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.matching import DUP

from ..plans.delta import replicate

MONEY = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")
LINE_KEY = ["l_orderkey", "l_linenumber"]
FORMATS = ("parquet", "csv", "json", "orc", "text", "jdbc", "binaryFile")


def scan(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, kind: str, path: str | None = None, schema: str | None = None, **options) -> DataFrame:
    """A source of any built-in format."""
    if kind not in FORMATS:
        raise ValueError(f"format {kind} is none of {FORMATS}")
    reader = spark.read.format(kind).options(**options)
    if schema:
        reader = reader.schema(schema)
    return reader.load(path) if path else reader.load()


def lines_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its measures as decimals, so that sums are exact."""
    return scan(spark, sf_dir, "lineitem").withColumns({c: F.col(c).cast("decimal(12,2)") for c in MONEY})


def lines_keyed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One line for each order key and line number: the first by all other columns."""
    raw = lines_raw(spark, sf_dir)
    first = Window.partitionBy(*LINE_KEY).orderBy(*[c for c in raw.columns if c not in LINE_KEY])
    return raw.withColumn("__nth", F.row_number().over(first)).where("__nth = 1").drop("__nth")


def lines_copies(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    return replicate(lines_keyed(spark, sf_dir), m)


def lines_counted(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """The same as lines_copies, counted, without spelling the copies out."""
    return lines_keyed(spark, sf_dir).withColumn(DUP, F.lit(m).cast("long"))


def prefix(lines: DataFrame, ninths: int) -> DataFrame:
    """The first so many ninths of the lines by order key, for sweeps over the size of a view."""
    return lines.where(F.col("l_orderkey") % 9 < ninths)


def order_status(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their key projected away: a bag with duplicates."""
    return scan(spark, sf_dir, "orders").select("o_custkey", "o_orderstatus")


def order_deletes(spark: SparkSession, sf_dir: str, percent: int) -> DataFrame:
    return scan(spark, sf_dir, "orders").where((31 * F.col("o_orderkey") + 17 * F.col("o_custkey")) % 1000 < 10 * percent)


