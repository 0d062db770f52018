"""What a mapper sends to the database, in which order, and which code each statement goes back to.

Operations are session events: a view reads a row, a click changes a tracked one, a purchase or signup saves explicitly,
the end of the session flushes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lockscope.plans.workloads import lock_requests, opposite_ranks, transactions

EXPLICIT = ("purchase", "signup")
CHANGES = ("click", *EXPLICIT)


def issued(spark: SparkSession, folder: str) -> DataFrame:
    """(txn, k, kind, event, loc, naive): a cached row is read once; changes of a row become one statement at the flush.

    loc is the code that caused it: a read's own, the first explicit save, or else the last change. naive is where the
    statement was sent: for flushed ones the session's last event.
    """
    t = transactions(spark, folder)
    place = F.concat_ws(":", "event_type", F.col("event_id").cast("string"))
    change, explicit, click = F.col("event_type").isin(*CHANGES), F.col("event_type").isin(*EXPLICIT), F.col("event_type") == "click"
    one = t.groupBy("txn", "k").agg(
        F.min(F.when(F.col("event_type") == "view", F.col("event_id"))).alias("read"), F.max(F.when(change, F.col("event_id"))).alias("wrote"),
        F.min_by(F.when(explicit, place), F.when(explicit, F.col("event_id"))).alias("saved"), F.max_by(F.when(click, place), F.when(click, F.col("event_id"))).alias("clicked"),
    )
    last = t.groupBy("txn").agg(F.max_by(place, "event_id").alias("end"))
    view = F.concat(F.lit("view:"), F.col("read").cast("string"))
    both = F.array(
        F.struct(F.lit("select").alias("kind"), F.col("read").alias("event"), view.alias("loc"), view.alias("naive")),
        F.struct(F.lit("update").alias("kind"), F.col("wrote").alias("event"), F.coalesce("saved", "clicked").alias("loc"), F.col("end").alias("naive")),
    )
    return one.join(last, "txn").select("txn", "k", F.inline(both)).where("event is not null")


def issue_order(spark: SparkSession, folder: str) -> DataFrame:
    """Statements of each transaction in the order the database sees: writes behind all reads."""
    order = Window.partitionBy("txn").orderBy("kind", "event")
    return issued(spark, folder).select("txn", F.row_number().over(order).cast("long").alias("pos"), "kind", "k")


def trigger_accuracy(spark: SparkSession, folder: str) -> DataFrame:
    """How many statements the place of submission would have named right, by kind."""
    return issued(spark, folder).groupBy("kind").agg(F.count("*").alias("n"), F.count_if(F.col("loc") == F.col("naive")).alias("n_naive_right"))


def mixed_order_pairs(spark: SparkSession, folder: str, flush: bool) -> DataFrame:
    """Transaction pairs that take two conflicting locks in opposite order, reads included; on flush, exclusive ones come last."""
    late = (F.col("mode") == "X").cast("int") if flush else F.lit(0)
    r = lock_requests(spark, folder).select("txn", "k", "mode", F.row_number().over(Window.partitionBy("txn").orderBy(late, "at", "k", "mode")).alias("rk"))
    return opposite_ranks(r, "txn", "k", "mode")


def lifecycle(spark: SparkSession, folder: str) -> DataFrame:
    """Begin, end and statements of each transaction."""
    return transactions(spark, folder).groupBy("txn").agg(F.min("ts").alias("begin_ts"), F.max("ts").alias("end_ts"), F.count("*").alias("n_statements"))
