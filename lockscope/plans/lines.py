"""Order lines as inputs of template-plane queries: each distinct case once, with how many lines have it, judged in tasks."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lockscope.sources import read_table


def lines(spark: SparkSession, folder: str) -> DataFrame:
    """(n, q, w): place and quantity of order lines, and how many lines have both."""
    read = read_table(spark, folder, "lineitem", "l_linenumber", "l_quantity")
    return read.groupBy(F.col("l_linenumber").alias("n"), F.col("l_quantity").cast("int").alias("q")).agg(F.count("*").alias("w"))


def taxed(spark: SparkSession, folder: str) -> DataFrame:
    """(n, m, w): place and tax in percent of order lines, and how many lines have both."""
    read = read_table(spark, folder, "lineitem", "l_linenumber", "l_tax")
    return read.groupBy(F.col("l_linenumber").alias("n"), F.round(F.col("l_tax") * 100).cast("int").alias("m")).agg(F.count("*").alias("w"))


def finite(column: str) -> Column:
    return F.when(F.abs(column) < float("inf"), F.col(column)).cast("double")


def baskets(spark: SparkSession, folder: str) -> DataFrame:
    """(items, w): an order's lines by place, with part, quantity and the part's stock, and how many orders have the like. Parts are numbered within the order."""
    part = read_table(spark, folder, "part", "p_partkey", "p_size")
    line = read_table(spark, folder, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"), "left")
    fields = (("n", F.col("l_linenumber")), ("part", F.col("l_partkey")), ("quantity", finite("l_quantity")), ("stock", F.col("p_size")))
    # rows are dealt before they are collected, and no fewer partitions made of them: each then sorts a small share
    line = line.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "l_orderkey")
    items = line.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct(*(c.alias(n) for n, c in fields)))).alias("items"))
    known = items.join(read_table(spark, folder, "orders", "o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    numbered = F.transform("items", lambda x: x.withField("part", F.array_position(F.col("items.part"), x["part"])))
    return known.groupBy(numbered.alias("items")).agg(F.count("*").alias("w"))


def payments(spark: SparkSession, folder: str) -> DataFrame:
    """(balance, amount, w): an order's price and its customer's balance, where both are given, and how many orders have the like."""
    customer = read_table(spark, folder, "customer", "c_custkey", finite("c_acctbal").alias("balance"))
    order = read_table(spark, folder, "orders", "o_custkey", finite("o_totalprice").alias("amount")).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return order.dropna(subset=["balance", "amount"]).groupBy("balance", "amount").agg(F.count("*").alias("w"))


def judged(rows: DataFrame, judge: Callable[[dict], list[tuple]], schema: str) -> DataFrame:
    """What judge finds in each row, by tasks where the rows are."""
    fields = [x.split() for x in schema.split(", ")]
    types = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "boolean": pa.bool_()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [x for r in b.to_pylist() for x in judge(r)]
            yield pa.record_batch([pa.array([x[i] for x in found], type=types[t]) for i, (_, t) in enumerate(fields)], names=[n for n, _ in fields])

    return rows.mapInArrow(run, schema)


#: as lines and taxed
LINES = "l AS (SELECT l_linenumber AS n, CAST(l_quantity AS INTEGER) AS q, count(*) AS w FROM lineitem GROUP BY 1, 2)"
TAXED = "l AS (SELECT l_linenumber AS n, CAST(round(l_tax * 100) AS INTEGER) AS m, count(*) AS w FROM lineitem GROUP BY 1, 2)"
