"""Tables: readers, writers, attribute specifications and the joined relation that the experiments audit."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Attributes of the audited relation: six nominal, one date, one numeric.
NOMINAL = ("n_name", "r_name", "c_mktsegment", "o_orderstatus", "o_orderpriority", "l_returnflag")
#: Nominal attributes of an order and its customer.
ORDER_NOMINAL = ("n_name", "r_name", "c_mktsegment", "o_orderstatus", "o_orderpriority")
WIDE_KEY = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate", "l_extendedprice")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """``df`` dealt over all cores if its files give fewer tasks than that; a table of many files stays as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= cores else df.repartition(cores)


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table from parquet, csv, json, orc or text files."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", by: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    """Writes files, partitioned by columns if any are named; repeating it gives the same result."""
    writer = df.write.format(kind).mode(mode).option("partitionOverwriteMode", "dynamic" if by else "static")
    (writer.partitionBy(*by) if by else writer).save(path)


def audit_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with the dimensions of its order; ``rid`` names the row by its key columns and its ship date.

    Nothing sorts or numbers the table: rows that agree in all of these columns have the same ``rid``.
    """
    line = spread(table(spark, sf_dir, "lineitem").select(*WIDE_KEY, "l_returnflag", "l_quantity"))
    order = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    wide = line.join(order, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
    key = F.concat_ws("-", *[F.col(c).cast("string") for c in WIDE_KEY[:4]], F.date_format("l_shipdate", "yyyyMMdd"), F.round(F.col("l_extendedprice") * 100).cast("long").cast("string"))
    return wide.select(key.alias("rid"), *NOMINAL, F.to_date("l_shipdate").alias("l_shipdate"), F.col("l_quantity").cast("double").alias("l_quantity"))


def orders_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every order with its customer's attributes and places: ``rid``, five nominal attributes, the day ``dt`` and the price ``x`` in thousands."""
    order = spread(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", "o_orderdate", "o_totalprice"))
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    wide = order.join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
    day, price = F.unix_date(F.to_date("o_orderdate")).cast("double"), F.round(F.col("o_totalprice") / 1000)
    return wide.select(F.col("o_orderkey").alias("rid"), *ORDER_NOMINAL, day.alias("dt"), price.alias("x"))


WIDE_SQL = """(SELECT concat_ws('-', CAST(l_orderkey AS VARCHAR), CAST(l_partkey AS VARCHAR), CAST(l_suppkey AS VARCHAR), CAST(l_linenumber AS VARCHAR), strftime(l_shipdate, '%Y%m%d'), CAST(CAST(round(l_extendedprice * 100) AS BIGINT) AS VARCHAR)) AS rid,
 n_name, r_name, c_mktsegment, o_orderstatus, o_orderpriority, l_returnflag, CAST(l_shipdate AS DATE) AS l_shipdate, CAST(l_quantity AS DOUBLE) AS l_quantity
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""


@dataclass(frozen=True)
class AttributeSpec:
    """One audited attribute: 'nominal' or 'ordered' (numbers and dates), or 'identifier' (never class nor base)."""

    name: str
    kind: str
    values: tuple = ()
    low: float | None = None
    high: float | None = None


def number(column: str, dtype: T.DataType) -> Column:
    """Ordered attributes as doubles; dates and timestamps as days."""
    if isinstance(dtype, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return F.unix_date(F.to_date(column)).cast("double")
    return F.col(column).cast("double")


def infer_spec(df: DataFrame, max_values: int = 64, identifier_share: float = 0.5) -> list[AttributeSpec]:
    """Kinds and domains of all columns from one aggregate over the table."""
    aggs = [F.count("*").alias("n")]
    for f in df.schema.fields:
        aggs.append(F.approx_count_distinct(f.name).alias(f"d_{f.name}"))
        if isinstance(f.dataType, (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType)):
            aggs += [F.min(number(f.name, f.dataType)).alias(f"lo_{f.name}"), F.max(number(f.name, f.dataType)).alias(f"hi_{f.name}")]
    row = df.agg(*aggs).first().asDict()
    out = []
    for f in df.schema.fields:
        if row["n"] and row[f"d_{f.name}"] > max(max_values, identifier_share * row["n"]) and isinstance(f.dataType, (T.StringType, T.IntegralType)):
            out.append(AttributeSpec(f.name, "identifier"))
        elif f"lo_{f.name}" in row:
            out.append(AttributeSpec(f.name, "ordered", (), row[f"lo_{f.name}"], row[f"hi_{f.name}"]))
        else:
            out.append(AttributeSpec(f.name, "nominal"))
    return out
