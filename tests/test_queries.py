"""Every engine query against its SQL twin, and the regression counts of the workloads."""

import duckdb
import pytest
from pyspark.sql import functions as F

from lockscope import catalogue

FOLDER = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUERIES, SQL = catalogue.queries(), catalogue.oracle_sql()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{FOLDER}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(SQL))
def test_twin(spark, duck, name):
    df = QUERIES[name](spark, FOLDER)
    other = duck.sql(SQL[name])
    assert sorted(df.columns) == sorted(other.columns)
    names = sorted(df.columns)
    place = [other.columns.index(n) for n in names]
    assert sorted((tuple(r[n] for n in names) for r in df.collect()), key=repr) == sorted((tuple(r[i] for i in place) for r in other.fetchall()), key=repr)


def test_counts(spark):
    from lockscope.plans import workloads as W

    phases = {r["phase"]: r["n_pairs"] for r in W.funnel(spark, FOLDER).collect()}
    assert phases == {"coarse": 1084128, "same_row": 84761, "guarded": 26621, "path": 361}
    assert W.opposite_order_pairs(spark, FOLDER).count() == 1598
    assert W.register_gaps(spark, FOLDER).selectExpr("sum(n_pairs)").first()[0] == 111
    assert W.wait_edges(spark, FOLDER).count() == 59


def test_asof_and_intervals(spark):
    from lockscope.operators import asof_join, merge_intervals, range_join

    left = spark.createDataFrame([("a", 1, 10), ("a", 5, 11), ("b", 2, 12)], "k string, t int, x int")
    right = spark.createDataFrame([("a", 2, "p"), ("a", 5, "q")], "k string, u int, v string")
    assert sorted(map(tuple, asof_join(left, right, ["k"], "t", "u", ["v"]).collect())) == [("a", 1, 10, None), ("a", 5, 11, "q"), ("b", 2, 12, None)]
    assert ("a", 5, 11, "p") in map(tuple, asof_join(left, right, ["k"], "t", "u", ["v"], strict=True).collect())
    spans = spark.createDataFrame([("a", 1, 3), ("a", 3, 5), ("a", 7, 8)], "k string, lo int, hi int")
    assert sorted(map(tuple, merge_intervals(spans, ["k"], "lo", "hi").collect())) == [("a", 1, 5), ("a", 7, 8)]
    points = spark.createDataFrame([("a", 3), ("a", 6), ("a", 8)], "k string, p int")
    assert sorted(r["p"] for r in range_join(points, spans, ["k"], "p", "lo", "hi", 2).collect()) == [3, 3, 8]


def test_operator_edges(spark):
    from lockscope.operators import overlap_join, predecessor, range_join

    import random

    rng = random.Random(5)
    keys, asked = sorted(rng.sample(range(-5000, 5000), 60)), sorted(rng.sample(range(-5000, 5000), 90))
    frame = lambda xs: spark.createDataFrame([(x,) for x in [*xs, None]], "k long")
    got = {r["k"]: r["gap"] for r in predecessor(frame(asked), frame(keys), "k", 4).collect()}
    assert got == {a: max((k for k in keys if k < a), default=None) for a in asked}
    span = lambda n: [("a", lo, lo + rng.randrange(9)) for lo in (rng.randrange(40) for _ in range(n))]
    left, right = span(30), span(30)
    x = spark.createDataFrame([*left, ("a", None, 3), ("a", 9, 2)], "k string, lo int, hi int")
    y = spark.createDataFrame([*right, ("a", 1, None)], "k string, lo_2 int, hi_2 int")
    want = sorted((l[1], l[2], r[1], r[2]) for l in left for r in right if l[1] <= r[2] and r[1] <= l[2])
    assert sorted((r["lo"], r["hi"], r["lo_2"], r["hi_2"]) for r in overlap_join(x, y, ["k"], "lo", "hi", "lo_2", "hi_2", 4).collect()) == want
    assert range_join(spark.createDataFrame([("a", 1), ("a", None)], "k string, p int"), x, ["k"], "p", "lo", "hi", 4).where("lo is null or hi < lo or p is null").count() == 0


def test_first_meets_by_hand(spark):
    """Random orders against all pairs; opposite orders with modes, one key in two modes included."""
    import random
    from itertools import combinations

    from lockscope.plans import workloads as W

    rng = random.Random(7)
    held = {o: set(rng.sample(range(9), rng.randrange(1, 5))) for o in range(40)}
    rows = spark.createDataFrame([(o, p) for o, ps in held.items() for p in ps], "o long, p long")
    want: dict[int, int] = {}
    for a, b in combinations(held, 2):
        if held[a] & held[b]:
            p = min(held[a] & held[b])
            want[p] = want.get(p, 0) + 1
    assert {r["p"]: r["n_pairs"] for r in W.first_meets(rows).collect()} == want
    taken = {t: rng.sample([(k, m) for k in range(4) for m in "SX"], rng.randrange(1, 5)) for t in range(30)}
    rows = spark.createDataFrame([(t, k, m, i) for t, xs in taken.items() for i, (k, m) in enumerate(xs)], "t long, k long, m string, rk int")
    clash = lambda x, y: x[0] == y[0] and "X" in (x[1], y[1])
    opposite = {
        (a, b) for a, b in combinations(taken, 2)
        if any(clash(x, v) and clash(y, u) for x, y in combinations(taken[a], 2) for u, v in combinations(taken[b], 2))
    }
    assert {(r["a"], r["b"]) for r in W.opposite_ranks(rows, "t", "k", "m").collect()} == opposite


def test_mixed_order_counts(spark):
    from lockscope.plans import orm

    assert orm.mixed_order_pairs(spark, FOLDER, False).count() == 41
    assert orm.mixed_order_pairs(spark, FOLDER, True).count() == 56


def test_simulator(spark):
    from lockscope.plans import simulate

    opposite = [[(1, "X"), (2, "X")], [(2, "X"), (1, "X")]]
    assert simulate.run(opposite, 2, "detect", 50)[1] > 0
    assert simulate.run([sorted(s) for s in opposite], 2, "detect", 50)[1] == 0
    rows = {(r["config"], r["policy"], r["clients"]): r for r in simulate.client_scaling(spark, FOLDER).collect()}
    for clients in (8, 32, 128):
        for kind in ("row order", "upgrade"):
            assert rows[f"{kind}, not fixed", "detect", clients]["aborts"] > 0
            assert rows[f"{kind}, fixed", "detect", clients]["aborts"] == 0
    assert all(r["commits"] > 0 for r in rows.values() if r["clients"] == 1)


def test_streams(spark, tmp_path):
    from lockscope import streaming

    schema = spark.read.parquet(f"{FOLDER}/events.parquet")
    schema.unionByName(schema).write.parquet(str(tmp_path / "in"))
    stream = streaming.once(streaming.shaped(spark.readStream.schema(streaming.EVENTS).parquet(str(tmp_path / "in"))).withWatermark("ts", "1 hour"))
    run = stream.writeStream.foreachBatch(streaming.replayable(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    run.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.count() == streaming.shaped(schema).count()
    want = {tuple(r) for r in streaming.contention(streaming.shaped(schema), "6 hours").collect()}
    run = streaming.contention(streaming.requests(spark, FOLDER), "6 hours").writeStream.format("memory").queryName("windows").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    done = {tuple(r) for r in spark.sql("select * from windows").collect()}
    assert done <= want and len(done) >= len(want) - 2
    assert streaming.sessions(streaming.shaped(schema)).count() > 0


def test_no_query_over_a_share_of_the_orders():
    from lockscope import catalogue

    assert "w18_client_scaling" not in catalogue.queries()


@pytest.mark.parametrize("name", ["w16_wait_edges", "w16_two_cycles", "op_intersect"])
def test_waits_on_many_rows_without_pairs_in_a_shuffle(spark, tmp_path, name):
    """Transactions that share several rows, rows of one bit among them, against SQL; no pair of waits is told apart by a shuffle."""
    import random
    from datetime import datetime, timedelta

    rng = random.Random(3)
    kinds = ["signup", "purchase", "click", "view", "error"]
    rows = [(i, datetime(2024, 1, 1) + timedelta(minutes=rng.randrange(0, 3000)), rng.randrange(12), rng.choice(kinds), 1.0, f'{{"k": {rng.choice([1, 2, 65, 66, 129])}}}') for i in range(400)]
    types = spark.read.parquet(f"{FOLDER}/events.parquet").schema
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").select(*(F.col(f.name).cast(f.dataType) for f in types)).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    df = QUERIES[name](spark, str(tmp_path))
    got = [tuple(r) for r in df.collect()]
    assert len(got) > 20 and sorted(got) == sorted(con.sql(SQL[name]).fetchall())
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate [waiter" not in plan and "Join Inner, ((waiter" not in plan and "LeftSemi" not in plan


@pytest.mark.parametrize("name", ["a10_solver_effort", "b02_all_at_once", "c05_range_rules", "c09_ablations", "c01_unified_reader", "c02_alias_disjunction", "c03_association", "c06_range_conflicts", "m03_ssa_closure", "m04_path_log"])
def test_reads_a_table(spark, name):
    df = QUERIES[name](spark, FOLDER)
    assert any(f.endswith("lineitem.parquet") for f in df.inputFiles()) and df.count()
