"""The operators around the methods, one query each over the given tables, with SQL twins; and the ablation of fixes."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lockscope.operators import asof_join, hash_sample, merge_intervals, overlap_join, range_join, sessionize, top_k
from lockscope.plans import orm, workloads as W
from lockscope.sources import read_table


def asof(spark: SparkSession, folder: str, direction: str) -> DataFrame:
    """Each purchase with a view of the same user: the last at or before it, the first at or after it, or the closer one."""
    e = read_table(spark, folder, "events", "event_id", "ts", "user_id", "event_type")
    buys = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    views = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("seen"), F.col("event_id").alias("view_id"))
    return asof_join(buys, views, ["user_id"], "ts", "seen", ["view_id"], direction=direction).select("event_id", "view_id")


def user_maps(spark: SparkSession, folder: str, least: int = 5) -> DataFrame:
    """Of each user's map from event type to count: its size, the keys counted often enough, and their sum."""
    e = read_table(spark, folder, "events", "user_id", "event_type").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    kinds = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    often = F.map_filter("m", lambda _, n: n >= least)
    total = F.aggregate(F.map_values(often), F.lit(0).cast("long"), lambda a, n: a + n)
    return kinds.select("user_id", F.size("m").cast("long").alias("n_kinds"), F.array_join(F.sort_array(F.map_keys(often)), ",").alias("often"), total.alias("total"))


def customers_and_orders(spark: SparkSession, folder: str) -> DataFrame:
    """Even-numbered nations' customers against customers with orders, neither side lost."""
    c = read_table(spark, folder, "customer", "c_custkey", "c_nationkey").where("c_nationkey % 2 = 0").select(F.col("c_custkey").alias("k"), F.lit(True).alias("known"))
    o = read_table(spark, folder, "orders", "o_custkey").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("n_orders"))
    return c.join(o, "k", "full")


def keys_in_ranges(spark: SparkSession, folder: str) -> DataFrame:
    """Parts whose size lies in the range of two around every third size, by brand."""
    part = read_table(spark, folder, "part", "p_partkey", "p_size", "p_brand")
    spans = part.where("p_size % 3 = 0").select("p_brand", (F.col("p_size") - 1).alias("lo"), (F.col("p_size") + 1).alias("hi")).distinct()
    return range_join(part, spans, ["p_brand"], "p_size", "lo", "hi", 4).groupBy("p_brand").agg(F.count("*").alias("n"))


def islands(spark: SparkSession, folder: str) -> DataFrame:
    part = read_table(spark, folder, "part", "p_size", "p_brand").where("p_size % 4 < 2").select("p_brand", F.col("p_size").alias("lo"), (F.col("p_size") + 2).alias("hi"))
    return merge_intervals(part, ["p_brand"], "lo", "hi")


def rollup(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_orderstatus", "o_orderpriority")
    return o.rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def pivot(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_orderstatus", "o_orderpriority")
    return o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)


def common_pairs(spark: SparkSession, folder: str) -> DataFrame:
    """(a, b) of transactions that take common rows in opposite order both as programmed and as flushed, once each.

    Neither list of pairs is shuffled to be told apart or intersected: pairs meet once, on two rows as programmed, and
    every side carries all of its transaction. The least meeting of a pair decides on both orders; that there is no other,
    masks of 64 bits tell at once for most pairs.
    """
    e = W.transactions(spark, folder).where(F.col("event_type").isin("signup", "purchase", "click"))
    own = Window.partitionBy("txn")
    t = e.groupBy("txn", "k").agg(F.min("ts").alias("first"), F.max("ts").alias("last"))
    t = t.select("txn", "k", *(F.row_number().over(own.orderBy(c, "k")).alias(r) for c, r in (("first", "r"), ("last", "l")))).where("k is not null")
    t = t.withColumn("all", F.collect_list(F.struct("k", "r", "l")).over(own)).withColumn("mask", F.expr("bit_or(shiftleft(1L, cast(pmod(k, 64) as int)))").over(own))
    # no two rows of one bit: a bit in common is then no more than a row in common
    one = t.select("txn", F.col("k").alias("k1"), F.col("r").alias("r1"), F.col("l").alias("l1"), "all", "mask", (F.bit_count("mask") == F.size("all")).alias("plain"))
    taken = one.join(t.select("txn", F.col("k").alias("k2"), F.col("r").alias("r2"), F.col("l").alias("l2")), "txn").where("k1 < k2")
    side = lambda n, up: taken.where("r1 < r2" if up else "r1 > r2").select("k1", "k2", F.col("txn").alias(f"t{n}"), (F.col("l1") < F.col("l2")).alias(f"up{n}"), *(F.col(c).alias(f"{c}{n}") for c in ("all", "mask", "plain")))
    met = side("x", True).join(side("y", False), ["k1", "k2"]).where("tx <> ty")
    opposite = lambda rank, only: f"""exists(allx, p -> exists(allx, q -> p.k < q.k and {only} and exists(ally, v -> v.k = p.k and exists(ally, w -> w.k = q.k and (p.{rank} < q.{rank}) <> (v.{rank} < w.{rank})))))"""
    alone = "plainx and plainy and bit_count(maskx & masky) = 2"
    lesser = opposite("r", "(p.k < k1 or (p.k = k1 and q.k < k2))")
    both = met.where(f"case when {alone} then upx <> upy else {opposite('l', 'true')} and not {lesser} end")
    return both.select(F.least("tx", "ty").alias("a"), F.greatest("tx", "ty").alias("b"))


def first_orders(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_custkey", "o_orderkey", "o_totalprice")
    return top_k(o, ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 2).select("o_custkey", "o_orderkey", F.col("rank").cast("long").alias("rank"))


def with_items(spark: SparkSession, folder: str, how: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_orderkey").withColumnRenamed("o_orderkey", "k")
    return o.join(read_table(spark, folder, "lineitem", "l_orderkey").withColumnRenamed("l_orderkey", "k"), "k", how)


def confusion(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs that share a row against pairs whose whole traces can run: precision and recall of the coarser answer."""
    a = W.access(spark, folder).select("o", "p")
    said = a.alias("x").join(a.alias("y"), "p").where("x.o < y.o").select(F.col("x.o").alias("a"), F.col("y.o").alias("b")).distinct().withColumn("said", F.lit(1))
    true = W.feasible_pairs(spark, folder).select("a", "b", F.lit(1).alias("holds"))
    both = said.join(true, ["a", "b"], "full")
    n = lambda c: F.count_if(F.expr(c))
    return both.agg(n("said = 1 and holds = 1").alias("right"), n("said = 1 and holds is null").alias("false_alarms"), n("said is null").alias("missed"))


def session_counts(spark: SparkSession, folder: str) -> DataFrame:
    e = read_table(spark, folder, "events", "event_id", "ts", "user_id")
    return sessionize(e, "user_id", "ts", "event_id", W.GAP_SECONDS).groupBy("user_id").agg(F.max("session").cast("long").alias("n_sessions"))


def windows(spark: SparkSession, folder: str, hours: int, slide: int) -> DataFrame:
    """Events by hour window from the epoch: each falls into hours / slide of them."""
    e = read_table(spark, folder, "events", "ts")
    cell = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (slide * 3_600_000_000))
    starts = F.explode(F.sequence(cell - (hours // slide - 1), cell))
    return e.select(starts.alias("cell")).groupBy(F.col("cell").alias("slot")).agg(F.count("*").alias("n"))


def json_keys(spark: SparkSession, folder: str) -> DataFrame:
    e = read_table(spark, folder, "events", "props")
    return e.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


def array_functions(spark: SparkSession, folder: str) -> DataFrame:
    """Each order's parts as an ordered set, and how many are even."""
    s = W.access(spark, folder).groupBy("o").agg(F.sort_array(F.collect_set("p")).alias("ps"))
    return s.select("o", F.size("ps").cast("long").alias("n"), F.array_join("ps", ",").alias("parts"), F.size(F.filter("ps", lambda p: p % 2 == 0)).cast("long").alias("n_even"))


def container_size(spark: SparkSession, folder: str, fields: int = 4) -> DataFrame:
    """Path conditions that container operations log: by the key array, and with every field of every value written."""
    n = W.container_log(spark, folder)
    lean = F.size(F.split("conditions", ","))
    full = lean + F.when(F.col("op") == "put", fields).when(F.col("hit"), fields).otherwise(0)
    return n.groupBy("op").agg(F.sum(lean * F.col("n")).alias("lean"), F.sum(full * F.col("n")).alias("full_model"))


def closed_forms(spark: SparkSession, folder: str) -> DataFrame:
    """Assignments b = a * x + c chained to their symbol, one for each line of an order: v0 = s, then v(n) = 2 v(n-1) + quantity."""
    lines = read_table(spark, folder, "lineitem", "l_orderkey", "l_linenumber", "l_quantity")
    chains = lines.groupBy(F.col("l_orderkey").alias("o")).agg(F.sort_array(F.collect_list(F.struct("l_linenumber", F.col("l_quantity").cast("long").alias("q")))).alias("chain"))
    start = F.struct(F.lit(1).cast("long").alias("factor"), F.lit(0).cast("long").alias("shift"))
    form = F.aggregate("chain", start, lambda f, line: F.struct((2 * f["factor"]).alias("factor"), (2 * f["shift"] + line["q"]).alias("shift")))
    return chains.select("o", F.size("chain").cast("long").alias("steps"), form.alias("form")).select("o", "steps", "form.factor", "form.shift")


def cube(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_orderstatus", "o_orderpriority")
    return o.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def grouping_sets(spark: SparkSession, folder: str) -> DataFrame:
    """Orders by status and by priority, but not by both, and all."""
    o = read_table(spark, folder, "orders", "o_orderstatus", "o_orderpriority")
    status, priority = F.col("o_orderstatus"), F.col("o_orderpriority")
    return o.groupingSets([[status], [priority], []], status, priority).agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def unpivot(spark: SparkSession, folder: str) -> DataFrame:
    return pivot(spark, folder).unpivot("o_orderpriority", ["F", "O", "P"], "status", "n")


def unmatched(spark: SparkSession, folder: str) -> DataFrame:
    """Orders by customer, of each customer's one less."""
    o = read_table(spark, folder, "orders", "o_custkey").select(F.col("o_custkey").alias("k"))
    return o.exceptAll(read_table(spark, folder, "customer", "c_custkey").select(F.col("c_custkey").alias("k")))


def latest_orders(spark: SparkSession, folder: str) -> DataFrame:
    """Each customer with a correlated subquery over its orders."""
    c = read_table(spark, folder, "customer", "c_custkey")
    o = read_table(spark, folder, "orders", "o_custkey", "o_orderkey")
    own = o.where(F.col("o_custkey") == F.col("c_custkey").outer()).select(F.count("*").alias("n_orders"), F.max("o_orderkey").alias("latest"))
    return c.lateralJoin(own)


def ranks(spark: SparkSession, folder: str) -> DataFrame:
    """Places of a customer's orders: with ties, without gaps, by quarters, and the orders before and after."""
    o = read_table(spark, folder, "orders", "o_custkey", "o_orderkey", "o_orderpriority")
    tied, total = Window.partitionBy("o_custkey").orderBy("o_orderpriority"), Window.partitionBy("o_custkey").orderBy("o_orderkey")
    long = {"rank": F.rank().over(tied), "dense": F.dense_rank().over(tied), "quarter": F.ntile(4).over(total)}
    return o.select("o_orderkey", *(c.cast("long").alias(n) for n, c in long.items()), F.lag("o_orderkey").over(total).alias("earlier"), F.lead("o_orderkey").over(total).alias("later"))


def distinct_holders(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders", "o_orderstatus", "o_custkey")
    return o.groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("customers"))


def lock_modes(spark: SparkSession, folder: str) -> DataFrame:
    """Events by the mode of lock they ask for, by a function in SQL that the planner inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lock_mode(kind STRING) RETURNS STRING RETURN CASE WHEN kind IN ('signup', 'purchase') THEN 'X' WHEN kind = 'error' THEN 'none' ELSE 'S' END")
    return read_table(spark, folder, "events", "event_type").groupBy(F.call_function("lock_mode", "event_type").alias("mode")).agg(F.count("*").alias("n"))


class Parameters:
    """name and value of every query parameter of a url."""

    def eval(self, url: str) -> Iterator[tuple[str, str]]:
        found = re.search(r"\?([^#]*)", url or "")
        for kv in found[1].split("&") if found else ():
            if "=" in kv:
                yield tuple(kv.split("=")[:2])


def url_parameters(spark: SparkSession, folder: str) -> DataFrame:
    """Query parameters of each page by a table function, beside its page."""
    parameters = F.udtf(Parameters, returnType="name string, value string")
    return read_table(spark, folder, "pages", "page_id", "url").lateralJoin(parameters(F.col("url").outer())).select("page_id", "name", "value")


def bought_after_view(spark: SparkSession, folder: str) -> DataFrame:
    """Of each user's purchases those at or after a view of theirs: both kinds of a user in one call, neither joined."""
    e = read_table(spark, folder, "events", "user_id", "ts", "event_type").select(F.col("user_id").cast("long").alias("user_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "event_type")

    def count(key: tuple, buys: pa.Table, views: pa.Table) -> pa.Table:
        seen = np.sort(views.column("at").to_numpy())
        after = np.searchsorted(seen, buys.column("at").to_numpy(), side="right") > 0
        return pa.table({"user_id": pa.array([key[0].as_py()], pa.int64()), "n_buys": pa.array([len(after)], pa.int64()), "n_after": pa.array([int(after.sum())], pa.int64())})

    by = lambda kind: e.where(F.col("event_type") == kind).select("user_id", "at").groupBy("user_id")
    return by("purchase").cogroup(by("view")).applyInArrow(count, "user_id long, n_buys long, n_after long")


def overlaps(spark: SparkSession, folder: str) -> DataFrame:
    """Ranges around every third size against ranges around every fourth, of the same brand."""
    part = read_table(spark, folder, "part", "p_size", "p_brand")
    x = part.where("p_size % 3 = 0").select("p_brand", F.col("p_size").alias("lo"), (F.col("p_size") + 2).alias("hi")).distinct()
    y = part.where("p_size % 4 = 1").select("p_brand", F.col("p_size").alias("lo_2"), (F.col("p_size") + 1).alias("hi_2")).distinct()
    return overlap_join(x, y, ["p_brand"], "lo", "hi", "lo_2", "hi_2", 4).groupBy("p_brand").agg(F.count("*").alias("n"))


def sample(spark: SparkSession, folder: str) -> DataFrame:
    return hash_sample(read_table(spark, folder, "orders", "o_orderkey"), "o_orderkey", "07")


FIXES = {"f1": "w03_register_gap_pairs", "f2": "w04_missing_label_gaps", "f3": "w05_empty_item_gaps", "f5": "w07_cart_neighbour_pairs", "f6": "w08_address_pairs", "f9": "w01_upgrade_pairs_by_part", "f10": "w02_opposite_order_pairs"}
COUNTED = ("f1", "f2", "f3", "f9")  # rows that carry a count


def ablation(spark: SparkSession, folder: str, table: dict) -> DataFrame:
    """Conflicts without any fix, and of them those that each fix addresses. Nothing is run again with a fix in place."""
    parts = [table[q][0](spark, folder).agg(F.lit(f).alias("fix"), F.coalesce(F.sum("n_pairs") if f in COUNTED else F.count("*"), F.lit(0)).cast("long").alias("n")) for f, q in FIXES.items()]
    n = parts[0]
    for p in parts[1:]:
        n = n.unionByName(p)
    rows = F.array(F.struct(F.lit("none").alias("config"), F.col("n").alias("left")), F.struct(F.concat(F.lit("addressed by "), "fix").alias("config"), F.col("n").alias("left")))
    return n.select(F.inline(rows)).groupBy("config").agg(F.sum("left").alias("conflicts"))


def ablation_sql(table: dict) -> str:
    counts = " UNION ALL ".join(f"SELECT '{f}' AS fix, {'coalesce(sum(n_pairs), 0)' if f in COUNTED else 'count(*)'} AS n FROM ({table[q][1]})" for f, q in FIXES.items())
    return f"WITH fixes AS ({counts}) SELECT 'none' AS config, CAST(sum(n) AS BIGINT) AS conflicts FROM fixes UNION ALL SELECT 'addressed by ' || fix, CAST(n AS BIGINT) FROM fixes"


ISSUED = """, last AS (SELECT txn, arg_max(event_type || ':' || event_id, event_id) AS naive FROM t GROUP BY 1),
issued AS (SELECT txn, k, 'select' AS kind, min(event_id) AS event, 'view:' || min(event_id) AS loc, 'view:' || min(event_id) AS naive FROM t WHERE event_type = 'view' GROUP BY 1, 2
 UNION ALL SELECT txn, k, 'update', max(event_id), coalesce(arg_min(event_type || ':' || event_id, event_id) FILTER (event_type <> 'click'), arg_max(event_type || ':' || event_id, event_id)), any_value(naive)
 FROM t JOIN last USING (txn) WHERE event_type IN ('click', 'purchase', 'signup') GROUP BY 1, 2)"""
MIXED = """, q AS (SELECT txn, k, CASE WHEN event_type IN ('signup', 'purchase') THEN 'X' ELSE 'S' END AS mode, min(ts) AS first_ts FROM t WHERE event_type <> 'error' GROUP BY 1, 2, 3),
g AS (SELECT txn, k, mode, row_number() OVER (PARTITION BY txn ORDER BY {late} first_ts, k, mode) AS rk FROM q),
m AS (SELECT x.txn AS a, y.txn AS b, x.rk AS l, y.rk AS r FROM g x JOIN g y ON x.k = y.k AND x.txn < y.txn AND (x.mode = 'X' OR y.mode = 'X'))
SELECT DISTINCT u.a, u.b FROM m u JOIN m v ON u.a = v.a AND u.b = v.b AND u.l < v.l AND u.r > v.r"""


def table(sql: dict[str, str]) -> dict:
    """name -> (query, SQL); sql names the building blocks of the catalogue."""
    asof_sides = "WITH b AS (SELECT * FROM events WHERE event_type = 'purchase'), v AS (SELECT * FROM events WHERE event_type = 'view')"
    t, access = f"WITH {sql['TXN']}", f"WITH {sql['ACCESS']}"
    slot = "CAST(floor(epoch_us(ts) / ({s} * 3600000000)) AS BIGINT)"
    return {
        "m14_issue_order": (orm.issue_order, f"{t}{ISSUED} SELECT txn, row_number() OVER (PARTITION BY txn ORDER BY kind, event) AS pos, kind, k FROM issued"),
        "t05_resolve": (lambda s, d: orm.issued(s, d).select("txn", "k", "kind", "loc"), f"{t}{ISSUED} SELECT txn, k, kind, loc FROM issued"),
        "b10_naive_triggers": (orm.trigger_accuracy, f"{t}{ISSUED} SELECT kind, count(*) AS n, count(*) FILTER (loc = naive) AS n_naive_right FROM issued GROUP BY 1"),
        "w06b_program_order_pairs": (lambda s, d: orm.mixed_order_pairs(s, d, False), t + MIXED.format(late="")),
        "w06b_flush_order_pairs": (lambda s, d: orm.mixed_order_pairs(s, d, True), t + MIXED.format(late="mode = 'X',")),
        "m06_txn_lifecycle": (orm.lifecycle, f"{t} SELECT txn, min(ts) AS begin_ts, max(ts) AS end_ts, count(*) AS n_statements FROM t GROUP BY 1"),
        "op_asof_backward": (partial(asof, direction="backward"), "SELECT b.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') b ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON b.user_id = v.user_id AND b.ts >= v.ts"),
        "op_asof_forward": (partial(asof, direction="forward"), f"{asof_sides} SELECT b.event_id, v.event_id AS view_id FROM b ASOF LEFT JOIN v ON b.user_id = v.user_id AND b.ts <= v.ts"),
        "op_asof_nearest": (partial(asof, direction="nearest"), f"""{asof_sides}, x AS (SELECT b.event_id, v.event_id AS view_id, b.ts - v.ts AS far FROM b ASOF LEFT JOIN v ON b.user_id = v.user_id AND b.ts >= v.ts),
 y AS (SELECT b.event_id, v.event_id AS view_id, v.ts - b.ts AS far FROM b ASOF LEFT JOIN v ON b.user_id = v.user_id AND b.ts <= v.ts)
 SELECT event_id, CASE WHEN y.view_id IS NOT NULL AND (x.view_id IS NULL OR y.far < x.far) THEN y.view_id ELSE x.view_id END AS view_id FROM x JOIN y USING (event_id)"""),
        "op_map_fn": (user_maps, "SELECT user_id, count(*) AS n_kinds, coalesce(string_agg(event_type, ',' ORDER BY event_type) FILTER (n >= 5), '') AS often, CAST(coalesce(sum(n) FILTER (n >= 5), 0) AS BIGINT) AS total FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1"),
        "op_full_outer": (customers_and_orders, "SELECT coalesce(c.k, o.k) AS k, known, n_orders FROM (SELECT c_custkey AS k, true AS known FROM customer WHERE c_nationkey % 2 = 0) c FULL JOIN (SELECT o_custkey AS k, count(*) AS n_orders FROM orders GROUP BY 1) o ON c.k = o.k"),
        "op_range_join": (keys_in_ranges, "SELECT p.p_brand, count(*) AS n FROM part p JOIN (SELECT DISTINCT p_brand, p_size FROM part WHERE p_size % 3 = 0) s ON p.p_brand = s.p_brand AND p.p_size BETWEEN s.p_size - 1 AND s.p_size + 1 GROUP BY 1"),
        "op_islands": (islands, """WITH s AS (SELECT p_brand, p_size AS lo, p_size + 2 AS hi FROM part WHERE p_size % 4 < 2), r AS (SELECT *, max(hi) OVER (PARTITION BY p_brand ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach FROM s),
 i AS (SELECT *, sum(CASE WHEN reach IS NULL OR lo > reach THEN 1 ELSE 0 END) OVER (PARTITION BY p_brand ORDER BY lo, hi RANGE UNBOUNDED PRECEDING) AS n FROM r) SELECT p_brand, min(lo) AS lo, max(hi) AS hi FROM i GROUP BY p_brand, n"""),
        "op_rollup": (rollup, "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus, o_orderpriority) AS BIGINT) AS level FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)"),
        "op_cube": (cube, "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus, o_orderpriority) AS BIGINT) AS level FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
        "op_grouping_sets": (grouping_sets, "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus, o_orderpriority) AS BIGINT) AS level FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"),
        "op_unpivot": (unpivot, "SELECT o_orderpriority, s.status, count(*) FILTER (o_orderstatus = s.status) AS n FROM orders, (VALUES ('F'), ('O'), ('P')) s(status) GROUP BY 1, 2"),
        "op_except_all": (unmatched, "SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer"),
        "op_lateral": (latest_orders, "SELECT c_custkey, n_orders, latest FROM customer, LATERAL (SELECT count(*) AS n_orders, max(o_orderkey) AS latest FROM orders WHERE o_custkey = c_custkey)"),
        "op_ranks": (ranks, """SELECT o_orderkey, rank() OVER t AS rank, dense_rank() OVER t AS dense, ntile(4) OVER u AS quarter, lag(o_orderkey) OVER u AS earlier, lead(o_orderkey) OVER u AS later
 FROM orders WINDOW t AS (PARTITION BY o_custkey ORDER BY o_orderpriority), u AS (PARTITION BY o_custkey ORDER BY o_orderkey)"""),
        "op_distinct": (distinct_holders, "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1"),
        "op_sql_function": (lock_modes, "SELECT CASE WHEN event_type IN ('signup', 'purchase') THEN 'X' WHEN event_type = 'error' THEN 'none' ELSE 'S' END AS mode, count(*) AS n FROM events GROUP BY 1"),
        "op_udtf": (url_parameters, r"""SELECT page_id, split_part(kv, '=', 1) AS name, split_part(kv, '=', 2) AS value
 FROM (SELECT page_id, unnest(string_split(regexp_extract(url, '\?([^#]*)', 1), '&')) AS kv FROM pages) WHERE kv LIKE '%=%'"""),
        "op_cogroup": (bought_after_view, """WITH f AS (SELECT user_id, min(ts) AS seen FROM events WHERE event_type = 'view' GROUP BY 1) SELECT user_id, count(*) FILTER (event_type = 'purchase') AS n_buys,
 count(*) FILTER (event_type = 'purchase' AND seen <= ts) AS n_after FROM events LEFT JOIN f USING (user_id) WHERE event_type IN ('purchase', 'view') GROUP BY 1"""),
        "op_interval_overlap": (overlaps, """WITH x AS (SELECT DISTINCT p_brand, p_size AS lo, p_size + 2 AS hi FROM part WHERE p_size % 3 = 0), y AS (SELECT DISTINCT p_brand, p_size AS lo, p_size + 1 AS hi FROM part WHERE p_size % 4 = 1)
 SELECT x.p_brand, count(*) AS n FROM x JOIN y ON x.p_brand = y.p_brand AND x.lo <= y.hi AND y.lo <= x.hi GROUP BY 1"""),
        "op_sampling": (sample, "SELECT o_orderkey FROM orders WHERE substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 1) IN ('0', '7')"),
        "op_pivot": (pivot, """SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS "F", count(*) FILTER (o_orderstatus = 'O') AS "O", count(*) FILTER (o_orderstatus = 'P') AS "P" FROM orders GROUP BY 1"""),
        "op_intersect": (common_pairs, f"SELECT a, b FROM ({sql['PROGRAM']}) INTERSECT SELECT a, b FROM ({sql['FLUSH']})"),
        "op_topk_per_group": (first_orders, "SELECT o_custkey, o_orderkey, rank FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 2"),
        "op_semi": (lambda s, d: with_items(s, d, "left_semi"), "SELECT o_orderkey AS k FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)"),
        "op_anti": (lambda s, d: with_items(s, d, "left_anti"), "SELECT o_orderkey AS k FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
        "a05_confusion": (confusion, f"WITH {sql['FINE']}, said AS (SELECT a, b FROM ({sql['SAME_ROW']})), holds AS (SELECT a, b FROM ({sql['FEASIBLE']})) SELECT (SELECT count(*) FROM said JOIN holds USING (a, b)) AS \"right\", (SELECT count(*) FROM (FROM said EXCEPT FROM holds)) AS false_alarms, (SELECT count(*) FROM (FROM holds EXCEPT FROM said)) AS missed"),
        "op_session": (session_counts, f"{t} SELECT user_id, max(txn) - user_id * 100000 AS n_sessions FROM t GROUP BY user_id"),
        "op_tumbling": (lambda s, d: windows(s, d, 6, 6), f"SELECT {slot.format(s=6)} AS slot, count(*) AS n FROM events GROUP BY 1"),
        "op_sliding": (lambda s, d: windows(s, d, 6, 2), f"SELECT {slot.format(s=2)} - i AS slot, count(*) AS n FROM events, range(0, 3) r(i) GROUP BY 1"),
        "op_json": (json_keys, "SELECT CAST(json_extract(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1"),
        "op_array_fn": (array_functions, f"{access} SELECT o, count(DISTINCT p) AS n, string_agg(p, ',' ORDER BY p) AS parts, count(*) FILTER (p % 2 = 0) AS n_even FROM access GROUP BY 1"),
        "b09_full_container": (container_size, f"WITH c AS ({sql['CONTAINER']}) SELECT op, CAST(sum(n * len(string_split(conditions, ','))) AS BIGINT) AS lean, CAST(sum(n * (len(string_split(conditions, ',')) + CASE WHEN op = 'put' OR hit THEN 4 ELSE 0 END)) AS BIGINT) AS full_model FROM c GROUP BY 1"),
        "m03_ssa_closure": (closed_forms, "SELECT o, count(*) AS steps, CAST(power(2, count(*)) AS BIGINT) AS factor, CAST(sum(q * power(2, rest)) AS BIGINT) AS shift FROM (SELECT l_orderkey AS o, l_quantity AS q, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber DESC, l_quantity DESC) - 1 AS rest FROM lineitem) GROUP BY 1"),
    }
