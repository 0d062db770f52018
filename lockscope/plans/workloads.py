"""Lock conflicts found in rows: the reported deadlock patterns as joins over the given tables.

A transaction instance is an order, its row locks are parts. Pair lists grow with the square of contention, so results
are counts by contended row wherever the question allows it; pairs are formed only where a pair is the answer.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lockscope.functions import conflicts, pairs_of
from lockscope.operators import predecessor, range_join, sessionize
from lockscope.sources import read_table

GAP_SECONDS = 12 * 3600


def access(spark: SparkSession, folder: str) -> DataFrame:
    """(o, p, q, rk): each order locks each of its parts once; rk is the place in the order's access sequence."""
    lines = read_table(spark, folder, "lineitem", "l_orderkey", "l_partkey", "l_linenumber", "l_quantity")
    # dealt by order once: the sum, the window and joins within an order then need no other shuffle
    one = lines.repartition("l_orderkey").groupBy(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p")).agg(F.max("l_quantity").alias("q"), F.min("l_linenumber").alias("line"))
    return one.select("o", "p", "q", F.row_number().over(Window.partitionBy("o").orderBy("line", "p")).alias("rk"))


def guarded_access(spark: SparkSession, folder: str) -> DataFrame:
    """access with guard: whether the part's stock covers the request."""
    part = read_table(spark, folder, "part", "p_partkey", "p_size")
    return access(spark, folder).join(part.withColumnRenamed("p_partkey", "p"), "p").withColumn("guard", F.col("p_size") >= F.col("q"))


def shared_again(rows: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(*by, a, b, p): every part that two orders share beside a lesser one, from (*by, o, p) without repeats.

    Orders meet on two parts at once, so that none meet that share only one, however many hold it. Work grows with the
    square of an order's parts, not of a part's orders.
    """
    x, y = (rows.select(*by, "o", F.col("p").alias(c)) for c in ("p1", "p"))
    two = x.join(y, [*by, "o"]).where("p1 < p")
    met = two.withColumnRenamed("o", "a").join(two.withColumnRenamed("o", "b"), [*by, "p1", "p"]).where("a < b")
    return met.select(*by, "a", "b", "p").distinct()


def first_meets(rows: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(*by, p, n_pairs): pairs of orders that meet, each counted at its least common part, from (*by, o, p)."""
    held = rows.groupBy(*by, "p").agg(pairs_of(F.count("*")).alias("n")).where("n > 0")
    less = shared_again(rows, by).groupBy(*by, "p").agg((-F.count("*")).alias("n"))
    return held.unionByName(less).groupBy(*by, "p").agg(F.sum("n").alias("n_pairs")).where("n_pairs > 0")


def upgrade_pairs_by_part(spark: SparkSession, folder: str) -> DataFrame:
    """Order pairs that both hold a part shared and both want it exclusively, by least shared part: pairs once each."""
    return first_meets(access(spark, folder).select("o", "p")).withColumnRenamed("p", "part")


def upgrade_holders_topk(spark: SparkSession, folder: str, k: int = 20) -> DataFrame:
    """Most contended parts: holders and the pairs they make, without forming any."""
    n = access(spark, folder).groupBy(F.col("p").alias("part")).agg(F.count("*").alias("holders"))
    return n.withColumn("n_pairs", pairs_of(F.col("holders"))).orderBy(F.desc("n_pairs"), "part").limit(k)


def guarded_by_part(spark: SparkSession, folder: str) -> DataFrame:
    """As upgrade_pairs_by_part, where the stock guard lets both sides of the shared part through."""
    return first_meets(guarded_access(spark, folder).where("guard").select("o", "p")).withColumnRenamed("p", "part")


def feasible_pairs(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs where every part of both orders passes its guard: whole traces that can run to their end."""
    g = guarded_access(spark, folder)
    fine = g.groupBy("o").agg(F.bool_and("guard").alias("ok")).where("ok").select("o")
    a = g.join(fine, "o", "left_semi").select("o", "p")
    return a.alias("x").join(a.alias("y"), "p").where("x.o < y.o").groupBy(F.col("x.o").alias("a"), F.col("y.o").alias("b")).agg(F.count("*").alias("shared"))


def opposite_ranks(a: DataFrame, txn: str, key: str, mode: str | None = None) -> DataFrame:
    """(a, b) of transactions that take two common keys in opposite order, from (txn, key, rk), once each.

    Those that take the lesser key first meet those that take it last, on both keys at once: transactions that share one
    key only don't meet. Work grows with the square of a transaction's keys, not of a key's transactions. With a mode,
    a key may be taken in several, and both meetings must be of conflicting modes.
    """
    kept = [c for c in (key, mode, "rk") if c]
    one, two = (a.select(txn, *(F.col(c).alias(f"{c}_{i}") for c in kept)) for i in (1, 2))
    taken = one.join(two, txn).where("rk_1 < rk_2")
    up = taken.where(f"{key}_1 <= {key}_2").alias("x")
    down = taken.where(f"{key}_1 >= {key}_2").alias("y")
    meet = (F.col(f"x.{key}_1") == F.col(f"y.{key}_2")) & (F.col(f"x.{key}_2") == F.col(f"y.{key}_1")) & (F.col(f"x.{txn}") != F.col(f"y.{txn}"))
    if mode:
        meet &= conflicts(F.col(f"x.{mode}_1"), F.col(f"y.{mode}_2")) & conflicts(F.col(f"x.{mode}_2"), F.col(f"y.{mode}_1"))
    return up.join(down, meet).select(F.least(f"x.{txn}", f"y.{txn}").alias("a"), F.greatest(f"x.{txn}", f"y.{txn}").alias("b")).distinct()


def opposite_order_pairs(spark: SparkSession, folder: str) -> DataFrame:
    """Order pairs that lock two shared parts in opposite sequence."""
    return opposite_ranks(access(spark, folder).select("o", "p", "rk"), "o", "p")


def gap_pairs(missing: DataFrame, keys: DataFrame) -> DataFrame:
    """(gap, waiting, n_pairs): missing keys that look into one gap block each other's inserts. Both have a column k."""
    found = predecessor(missing, keys, "k", 1024)
    return found.groupBy("gap").agg(F.count("*").alias("waiting")).where("waiting > 1").select("gap", "waiting", pairs_of(F.col("waiting")).alias("n_pairs"))


def register_gaps(spark: SparkSession, folder: str) -> DataFrame:
    c = read_table(spark, folder, "customer", "c_custkey").select(F.col("c_custkey").alias("k"))
    return gap_pairs(c.where("k % 4 <> 0"), c.where("k % 4 = 0"))


def missing_label_gaps(spark: SparkSession, folder: str) -> DataFrame:
    keys = read_table(spark, folder, "labels", "doc_id").select(F.col("doc_id").alias("k"))
    return gap_pairs(read_table(spark, folder, "documents", "doc_id").select(F.col("doc_id").alias("k")).join(keys, "k", "left_anti"), keys)


def empty_item_gaps(spark: SparkSession, folder: str) -> DataFrame:
    keys = read_table(spark, folder, "lineitem", "l_orderkey").select(F.col("l_orderkey").alias("k")).distinct()
    return gap_pairs(read_table(spark, folder, "orders", "o_orderkey").select(F.col("o_orderkey").alias("k")).join(keys, "k", "left_anti"), keys)


def transactions(spark: SparkSession, folder: str) -> DataFrame:
    """events with txn, seq, k: sessions of a user are transactions."""
    e = read_table(spark, folder, "events", "event_id", "ts", "user_id", "event_type", "value", "props")
    s = sessionize(e, "user_id", "ts", "event_id", GAP_SECONDS)
    return s.select("event_id", "ts", "user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"), (F.col("user_id") * 100000 + F.col("session")).alias("txn"))


def ranked_writes(spark: SparkSession, folder: str, last: bool) -> DataFrame:
    """(txn, k, rk): rows written, in order of first touch (program) or last touch (flush)."""
    e = transactions(spark, folder).where(F.col("event_type").isin("signup", "purchase", "click"))
    t = e.groupBy("txn", "k").agg((F.max if last else F.min)("ts").alias("at"))
    return t.select("txn", "k", F.row_number().over(Window.partitionBy("txn").orderBy("at", "k")).alias("rk"))


def inverted_pairs(ranked: DataFrame) -> DataFrame:
    """Transaction pairs that lock two common rows in opposite sequence."""
    return opposite_ranks(ranked, "txn", "k")


def program_order_pairs(spark: SparkSession, folder: str) -> DataFrame:
    return inverted_pairs(ranked_writes(spark, folder, last=False))


def flush_order_pairs(spark: SparkSession, folder: str) -> DataFrame:
    return inverted_pairs(ranked_writes(spark, folder, last=True))


def cart_neighbours(spark: SparkSession, folder: str) -> DataFrame:
    """Orders of one date whose customer keys touch: a range read of one blocks the other's insert."""
    o = read_table(spark, folder, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    near = o.withColumn("cell", F.explode(F.array(F.col("o_custkey") - 1, "o_custkey", F.col("o_custkey") + 1)))
    same = (F.col("x.o_orderdate") == F.col("y.o_orderdate")) & (F.col("x.cell") == F.col("y.o_custkey")) & (F.col("x.o_orderkey") < F.col("y.o_orderkey"))
    return near.alias("x").join(o.alias("y"), same).select(F.col("x.o_orderkey").alias("a"), F.col("y.o_orderkey").alias("b"))


def address_pairs(spark: SparkSession, folder: str) -> DataFrame:
    c = read_table(spark, folder, "customer", "c_custkey", "c_nationkey").withColumn("batch", F.floor(F.col("c_custkey") / 10))
    return c.alias("x").join(c.alias("y"), "batch").where("x.c_custkey < y.c_custkey and abs(x.c_nationkey - y.c_nationkey) <= 1").select(F.col("x.c_custkey").alias("a"), F.col("y.c_custkey").alias("b"))


def enlarged_ranges(spark: SparkSession, folder: str, constant: int = 25) -> DataFrame:
    """Rows a range request on p_size asks for and rows its enlarged range locks, under both readings of the < rule."""
    p = read_table(spark, folder, "part", "p_size")
    n = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    v = F.col("p_size")
    edge = p.agg(F.max(F.when(v < constant, v)).alias("lt"), F.max(F.when(v <= constant, v)).alias("le"), F.min(F.when(v > constant, v)).alias("gt"), F.min(F.when(v >= constant, v)).alias("ge"))
    bound = lambda c, d: F.coalesce(F.col(c), F.lit(d))
    top, low = 2**31 - 1, -(2**31)
    above, above_eq, below, below_eq = v <= bound("gt", top), v <= bound("ge", top), v >= bound("lt", low), v >= bound("le", low)
    rules = [("=", v == constant, above & below, above & below), ("<", v < constant, above_eq, above), ("<=", v <= constant, above, above), (">", v > constant, below_eq, below_eq), (">=", v >= constant, below, below), ("<>", v != constant, above_eq | below_eq, above | below_eq)]
    counted = p.join(F.broadcast(edge)).agg(*(x for op, exact, sym, lit in rules for x in (n(exact).alias(f"{op} exact"), n(sym).alias(f"{op} symmetric"), n(lit).alias(f"{op} printed"))))
    rows = F.array(*(F.struct(F.lit(op).alias("op"), *(F.col(f"`{op} {k}`").alias(k) for k in ("exact", "symmetric", "printed"))) for op, *_ in rules))
    return counted.select(F.explode(rows).alias("r")).select("r.*")


def role_cube(spark: SparkSession, folder: str) -> DataFrame:
    """Conflicting order pairs by the calls of both sides (order status), cubed."""
    a = access(spark, folder).select("o", "p")
    role = read_table(spark, folder, "orders", "o_orderkey", "o_orderstatus").toDF("o", "role")
    held = a.join(role, "o").groupBy("p", "role").agg(F.count("*").alias("n"))
    x, y = (held.select("p", F.col("role").alias(f"role_{i}"), F.col("n").alias(f"n_{i}")) for i in (1, 2))
    meets = F.when(F.col("role_1") == F.col("role_2"), pairs_of(F.col("n_1"))).otherwise(F.col("n_1") * F.col("n_2"))
    met = x.join(y, "p").where("role_1 <= role_2").select("role_1", "role_2", meets.alias("n"))
    again = shared_again(a).join(role.toDF("a", "ra"), "a").join(role.toDF("b", "rb"), "b")
    less = again.select(F.least("ra", "rb").alias("role_1"), F.greatest("ra", "rb").alias("role_2"), F.lit(-1).cast("long").alias("n"))
    r = met.unionByName(less).groupBy("role_1", "role_2").agg(F.sum("n").alias("n")).where("n > 0")
    return r.cube("role_1", "role_2").agg(F.sum("n").alias("n_pairs"), F.grouping_id().cast("long").alias("level"))


CALLS_A = ("Register", "Add1", "Add2", "Add3", "Ship", "Payment", "Checkout")
CALLS_B = ("Register", "Add1", "Add2", "Add3", "Ship", "Checkout")


def api_counts(spark: SparkSession, folder: str, calls: tuple[str, ...]) -> DataFrame:
    c = read_table(spark, folder, "conversations", "turn")
    return c.groupBy(F.element_at(F.array(*map(F.lit, calls)), (F.col("turn") % len(calls)).cast("int") + 1).alias("api")).agg(F.count("*").alias("n"))


def api_transitions(spark: SparkSession, folder: str) -> DataFrame:
    c = read_table(spark, folder, "conversations", "conv_id", "turn")
    name = F.element_at(F.array(*map(F.lit, CALLS_A)), (F.col("turn") % len(CALLS_A)).cast("int") + 1)
    w = Window.partitionBy("conv_id").orderBy("turn")
    s = c.select(name.alias("api"), F.lead(name).over(w).alias("next_api"))
    return s.where("next_api is not null").groupBy("api", "next_api").agg(F.count("*").alias("n"))


def symbolic_inputs(spark: SparkSession, folder: str) -> DataFrame:
    """Query parameters of requests, each an input to mark symbolic."""
    q = read_table(spark, folder, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", r"\?([^#]*)", 1).alias("query")).where("query <> ''")
    kv = q.select("page_id", F.explode(F.split("query", "&")).alias("kv")).where("kv like '%=%'")
    return kv.groupBy(F.split("kv", "=")[0].alias("input")).agg(F.countDistinct("page_id").alias("pages"), F.countDistinct(F.split("kv", "=")[1]).alias("n_values"))


def funnel(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs left after each phase: all, same row, guard on the row, whole trace feasible. The first is a formula."""
    orders = read_table(spark, folder, "lineitem", "l_orderkey").agg(F.count_distinct("l_orderkey").alias("n")).select(F.lit("coarse").alias("phase"), pairs_of(F.col("n")).alias("n_pairs"))
    part = read_table(spark, folder, "part", "p_partkey", "p_size").toDF("p", "p_size")
    g = access(spark, folder).join(part, "p", "left").withColumn("guard", F.col("p_size") >= F.col("q"))
    g = g.withColumn("whole", F.bool_and("guard").over(Window.partitionBy("o")))
    phases = F.array_compact(F.array(F.lit("same_row"), F.when(F.col("guard"), "guarded"), F.when(F.col("guard") & F.col("whole"), "path")))
    met = first_meets(g.select("o", "p", F.explode(phases).alias("phase")), ["phase"]).select("phase", "n_pairs")
    none = spark.createDataFrame([("same_row", 0), ("guarded", 0), ("path", 0)], "phase string, n_pairs long")
    return orders.unionByName(met.unionByName(none).groupBy("phase").agg(F.sum("n_pairs").alias("n_pairs")))


def lock_requests(spark: SparkSession, folder: str) -> DataFrame:
    """(txn, k, mode, at, begin, finish): first request of each row and mode, with the transaction's span."""
    t = transactions(spark, folder)
    span = Window.partitionBy("txn")
    t = t.withColumn("begin", F.min("ts").over(span)).withColumn("finish", F.max("ts").over(span)).where("event_type <> 'error'")
    mode = F.when(F.col("event_type").isin("signup", "purchase"), "X").otherwise("S")
    return t.groupBy("txn", "k", mode.alias("mode")).agg(F.min("ts").alias("at"), F.min("begin").alias("begin"), F.min("finish").alias("finish"))


def _micros(c: str) -> Column:
    return F.unix_micros(F.col(c).cast("timestamp"))


def waits(spark: SparkSession, folder: str) -> DataFrame:
    """A request waits for an earlier one of another open transaction on the same row, if their modes conflict.

    Requests meet in cells of row and time, so that only spans about the same time meet, however long the log of a row.
    """
    r = lock_requests(spark, folder)
    asks = r.select("k", F.col("txn").alias("waiter"), F.col("mode").alias("wanted"), F.col("at").alias("asked"), F.col("begin").alias("waiter_begin"), _micros("at").alias("_ask"))
    holds = r.select("k", F.col("txn").alias("holder"), F.col("mode").alias("has"), F.col("at").alias("held"), F.col("begin").alias("holder_begin"), F.col("finish").alias("holder_finish"), _micros("at").alias("_from"), _micros("finish").alias("_to"))
    met = range_join(asks, holds, ["k"], "_ask", "_from", "_to", GAP_SECONDS * 1_000_000)
    return met.where((F.col("waiter") != F.col("holder")) & (F.col("held") < F.col("asked")) & conflicts(F.col("wanted"), F.col("has"))).drop("k", "wanted", "has", "_ask", "_from", "_to")


def wait_edges(spark: SparkSession, folder: str) -> DataFrame:
    """(waiter, holder), once each.

    A pair may meet on several rows and in several modes, and pairs outgrow the log by far: they aren't shuffled to be told
    apart. Every request carries all of its transaction, so that a meeting sees whether a lesser one of the same pair
    counts as a wait, and then yields to it. Most pairs share one row, which masks of 64 bits tell at once.
    """
    r = lock_requests(spark, folder).where("k is not null").select("txn", "k", "mode", _micros("at").alias("at"), _micros("finish").alias("finish"))
    own = Window.partitionBy("txn")
    r = r.withColumn("all", F.collect_list(F.struct("k", "mode", "at")).over(own)).withColumn("mask", F.expr("bit_or(shiftleft(1L, cast(pmod(k, 64) as int)))").over(own))
    # one request a row in all, and no two rows of one bit: a bit in common is then no more than a row in common
    r = r.withColumn("plain", F.bit_count("mask") == F.size("all"))
    asks = r.select("k", F.col("txn").alias("waiter"), F.col("mode").alias("wanted"), F.col("at").alias("asked"), F.col("all").alias("wants"), F.col("mask").alias("wants_mask"), F.col("plain").alias("wants_plain"))
    holds = r.select("k", F.col("txn").alias("holder"), F.col("mode").alias("has"), F.col("at").alias("held"), "finish", F.col("all").alias("got"), F.col("mask").alias("got_mask"), F.col("plain").alias("got_plain"))
    met = range_join(asks, holds, ["k"], "asked", "held", "finish", GAP_SECONDS * 1_000_000)
    met = met.where((F.col("waiter") != F.col("holder")) & (F.col("held") < F.col("asked")) & conflicts(F.col("wanted"), F.col("has")))
    lesser = """exists(wants, a -> a.at <= finish and exists(got, h -> h.k = a.k and h.at < a.at and (a.mode = 'X' or h.mode = 'X')
 and struct(a.k, a.mode, h.mode) < struct(k, wanted, has)))"""
    return met.where(f"(wants_plain and got_plain and bit_count(wants_mask & got_mask) = 1) or not {lesser}").select("waiter", "holder")


def two_circles(spark: SparkSession, folder: str) -> DataFrame:
    """Mutual waits where each side held before it waited.

    Both sides meet on both rows at once, what one held being what the other asked for: no single wait is formed.
    """
    r = lock_requests(spark, folder).select("txn", "k", "mode", _micros("at").alias("at"), _micros("finish").alias("finish"))
    held, asked = r.toDF("txn", "k_held", "has", "held", "finish"), r.drop("finish").toDF("txn", "k_asked", "wanted", "asked")
    taken = held.join(asked, "txn").where("held < asked")
    x = taken.select(F.col("k_held").alias("k1"), F.col("k_asked").alias("k2"), F.col("txn").alias("a"), *(F.col(c).alias(f"{c}_a") for c in ("has", "held", "wanted", "asked", "finish")))
    y = taken.select(F.col("k_asked").alias("k1"), F.col("k_held").alias("k2"), F.col("txn").alias("b"), *(F.col(c).alias(f"{c}_b") for c in ("has", "held", "wanted", "asked", "finish")))
    met = range_join(x, y, ["k1", "k2"], "asked_a", "held_b", "finish_b", GAP_SECONDS * 1_000_000)
    met = met.where("a < b and held_b < asked_a and held_a < asked_b and asked_b <= finish_a")
    return met.where(conflicts(F.col("wanted_a"), F.col("has_b")) & conflicts(F.col("wanted_b"), F.col("has_a"))).select("a", "b").distinct()


def victims(spark: SparkSession, folder: str, policy: str, limit_seconds: int = 3600) -> DataFrame:
    """Transactions that a prevention policy aborts.

    wait_die: a younger waiter dies. wound_wait: an older waiter wounds the holder. timeout: who would wait longer than
    the limit for the holder's last statement gives up.
    """
    w = waits(spark, folder)
    older = (F.col("waiter_begin") < F.col("holder_begin"))
    younger = (F.col("waiter_begin") > F.col("holder_begin"))
    if policy == "wait_die":
        return w.where(younger).select(F.col("waiter").alias("txn")).distinct()
    if policy == "wound_wait":
        return w.where(older).select(F.col("holder").alias("txn")).distinct()
    if policy == "timeout":
        wait = F.unix_micros(F.col("holder_finish").cast("timestamp")) - F.unix_micros(F.col("asked").cast("timestamp"))
        return w.where(wait > limit_seconds * 1_000_000).select(F.col("waiter").alias("txn")).distinct()
    raise ValueError(f"unknown policy {policy}")


def sibling_edges(spark: SparkSession, folder: str) -> DataFrame:
    """Successive statements of a transaction: edges by row locks in access order."""
    a = access(spark, folder)
    s = a.select("o", F.col("rk").alias("seq"), F.lead("rk").over(Window.partitionBy("o").orderBy("rk")).alias("next_seq"))
    return s.where("next_seq is not null").groupBy("seq", "next_seq").agg(F.count("*").alias("n"))


def read_locations(spark: SparkSession, folder: str) -> DataFrame:
    t = transactions(spark, folder).where("event_type = 'view'")
    return t.select("event_id", F.when(F.col("value") < 10, "lazy_read").otherwise("eager").alias("kind"), F.concat_ws(":", "event_type", F.col("event_id").cast("string")).alias("loc"))


def write_triggers(spark: SparkSession, folder: str, explicit: bool) -> DataFrame:
    """Flushed writes with the code that caused them: the last change of a tracked row, or the first explicit save."""
    kinds = ("purchase", "signup") if explicit else ("click",)
    t = transactions(spark, folder).where(F.col("event_type").isin(*kinds))
    pick = F.min_by if explicit else F.max_by
    return t.groupBy("txn", "k").agg(pick(F.concat_ws(":", "event_type", F.col("event_id").cast("string")), F.struct("ts", "event_id")).alias("loc"))


def container_log(spark: SparkSession, folder: str) -> DataFrame:
    """Path conditions of map operations, by kind: what get, put and remove tell about the key array."""
    t = transactions(spark, folder)
    op = F.when(F.col("event_type") == "view", "get").when(F.col("event_type") == "error", "remove").otherwise("put")
    change = F.when(F.col("event_type") == "error", F.lit(False)).when(F.col("event_type") != "view", F.lit(True))
    w = Window.partitionBy("user_id", "k").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    hit = F.coalesce(F.last(change, ignorenulls=True).over(w), F.lit(False))
    rows = t.select(op.alias("op"), hit.alias("hit"))
    said = (
        F.when((F.col("op") == "get") & F.col("hit"), "key_equal").when((F.col("op") == "get"), "read_false")
        .when((F.col("op") == "put") & F.col("hit"), "key_equal").when(F.col("op") == "put", "read_false,write_true")
        .when(F.col("hit"), "key_equal,write_false").otherwise("read_false")
    )
    return rows.groupBy("op", "hit", said.alias("conditions")).agg(F.count("*").alias("n"))
