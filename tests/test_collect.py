"""The collector: worked example, branches, opaque calls, driver hooks, and the suite of seven tests."""

import pytest

from lockscope import collect
from lockscope.collect import Recorder, concrete, shop
from lockscope.plans.affine import satisfies, solve_affine


def test_symbols_and_branches():
    rec = Recorder("t")
    with rec.recording():
        a = rec.symbol("a", 4)
        b = a + 1
        assert b != 8 and not a > 5
        assert 2 * (b - a) == 2
        product = a * b
        assert product >= 20
    assert [c[4] for c in rec.conditions] == ["a <> 7", "a <= 5", "fresh1 >= 20"]
    assert all(satisfies(x, {"a": 4, "fresh1": 20}) for x in rec.affine)
    verdict, model = solve_affine(rec.affine, ["a"])
    assert verdict == "sat" and model["a"] != 7 and model["a"] <= 5
    assert a > 0 and len(rec.conditions) == 3  # outside, nothing is logged


def test_text_and_opaque():
    rec = Recorder("t")
    with rec.recording():
        s = rec.symbol("s", "it's")
        assert s == "it's" and s != "x" and s != 3
        up = rec.opaque("builtin", str.upper, s)
        assert concrete(up) == "IT'S" and up.name == "fresh1"
        assert rec.opaque("builtin", max, 1, 2) == 2
    assert [c[4] for c in rec.conditions] == ["s = 'it''s'", "s <> 'x'"]


def test_driver_hooks():
    [*_, payment, checkout] = collect.run_suite(shop.TESTS, shop.database())
    assert [s[3].split()[0] for s in payment.statements] == ["SELECT", "UPDATE"]
    assert payment.statements[1][4] == ["-1*amount + q1.r1.c1", "1"] and {s[6] for s in payment.statements} == {"commit"}
    # state is carried over: two of the three parts had stock when they were added
    assert checkout.statements[0][5] == 2 and len(checkout.statements) == 3
    assert [c[4] for c in checkout.conditions] == ["-1*q1.r1.c2 + q1.r1.c3 >= 0", "-1*q1.r2.c2 + q1.r2.c3 >= 0"]
    assert [c[2] for c in checkout.conditions] == [2, 3]


@pytest.mark.parametrize("ignore,origins", [(collect.IGNORED, {"app"}), ((), {"app", "builtin"})])
def test_pruning(ignore, origins):
    traces = collect.run_suite(shop.TESTS, shop.database(), ignore)
    assert {c[3] for t in traces for c in t.conditions} == origins


def test_frames_and_counts(spark):
    statements, conditions, cells = collect.frames(spark, collect.run_suite(shop.TESTS, shop.database(), ()))
    # statements of register, three adds, ship, payment, checkout
    assert statements.count() == 2 + (5 + 3 + 2) + 2 + 2 + 3 and cells.where("symbol is null").count() == 0
    counts = {r.trace: (r.uncut, r.kept) for r in collect.condition_counts(conditions).collect()}
    assert counts["ship"] == (3, 1) and counts["payment"] == (1, 1)
    assert collect.prune(conditions).where("origin <> 'app'").count() == 0 and collect.prune(conditions, ()).count() == conditions.count()
    empty = collect.frames(spark, [])
    assert [f.count() for f in empty] == [0, 0, 0]


def test_overhead():
    took = collect.overhead(shop.register, shop.database)
    assert set(took) == {"plain", "recorded", "uncut"} and min(took.values()) > 0


def test_collected_traces_are_diagnosed(spark):
    from lockscope.collect import run_suite, shop, traces
    from lockscope.plans.cases import SHOP_INDEXES

    def bump(part):
        def test(rec, db):
            db.begin()
            rows = db.submit("SELECT stock FROM part WHERE id = ?", part)
            db.submit("UPDATE part SET stock = ? WHERE id = ?", rows[0][0] - 1, part)
            db.commit()

        return test

    found = traces.diagnose(spark, run_suite([("one", bump(1)), ("two", bump(2))], shop.database()), SHOP_INDEXES)
    assert found["cycles"].count() == 3  # tables alone can't tell the two apart
    assert {(r["api_a"], r["api_b"]) for r in found["report"].collect()} == {("one", "one"), ("two", "two")}

    whole = traces.diagnose(spark, run_suite(shop.TESTS, shop.database()), SHOP_INDEXES, sorts={("customer", "name"): "str", ("cart", "status"): "str"})
    met = {(r["api_a"], r["api_b"]) for r in whole["report"].collect()}
    assert {("register", "register"), ("payment", "payment"), ("checkout", "checkout")} <= met
    assert ("register", "payment") not in met and not any("add3" in m for m in met)


def test_rows_answer_for_the_database():
    rows = shop.Rows({1: (5, 10), 2: (9, 20), 3: (0, 30)})
    register, *adds, ship, payment, checkout = collect.run_suite(shop.TESTS, rows, ())
    assert [len(t.statements) for t in (register, *adds, ship, payment, checkout)] == [2, 5, 3, 2, 2, 2, 3]
    assert payment.statements[1][4] == ["-1*amount + q1.r1.c1", "1"] and {s[6] for s in payment.statements} == {"commit"}
    assert [c[4] for c in checkout.conditions] == ["-1*q1.r1.c2 + q1.r1.c3 >= 0", "-1*q1.r2.c2 + q1.r2.c3 >= 0"]
    assert [c[3] for c in ship.conditions] == ["builtin", "builtin", "app"]
    assert rows.customers == {1: ("ann", 940)} and rows.carts == {1: (1, "shipping")} and rows.items == {1: (1, 1, 2), 2: (1, 2, 2)} and rows.parts == {1: (3, 10), 2: (7, 20), 3: (0, 30)}
    rows.execute("UPDATE part SET stock = ? WHERE id = ?", (1, 1)).execute("INSERT INTO cart (customer, status) VALUES (?, ?)", (2, "open")).rollback()
    assert rows.parts[1] == (3, 10) and list(rows.carts) == [1]
    with pytest.raises(KeyError):
        rows.execute("DELETE FROM cart", ())


def test_remembered_runs_equal_the_suite_in_order():
    import random

    rng = random.Random(4)
    for _ in range(300):
        items = [{"n": n, "part": rng.randrange(1, 4), "quantity": rng.choice([None, -1.0, 0.0, 1.0, 2.5, 9.0])} for n in range(1, rng.randrange(1, 8))]
        stock = {p: rng.choice([None, 0, 2, 50]) for p in (1, 2, 3)}
        items = [x | {"stock": stock[x["part"]]} for x in items]
        balance, amount = rng.choice([-1.5, 0.0, 99.25]), rng.choice([0.0, 99.25, 100.0])
        assert sorted(shop.logged_lines(items)) == sorted(shop.logged(*shop.of_order(items)))
        assert sorted([*shop.logged_lines(items), *shop.logged_payment(balance, amount)]) == sorted(shop.logged(*shop.of_order(items, balance, amount)))


def test_conditions_are_counted_on_orders(spark, tmp_path):
    """Odd orders: a part twice, parts unknown or without stock, quantities null, zero or not a number, no lines, no customer, lines of no order."""
    import duckdb

    from lockscope import catalogue

    nan = float("nan")
    tables = {
        "customer": ("c_custkey long, c_acctbal double", [(1, 100.0), (2, None), (3, nan)]),
        "part": ("p_partkey long, p_size int", [(10, 5), (11, None), (12, 0)]),
        "orders": ("o_orderkey long, o_custkey long, o_totalprice double", [(1, 1, 50.0), (2, 2, 10.0), (3, 3, 10.0), (4, 1, 500.0), (5, 9, 1.0), (6, 1, nan), (7, None, 1.0)]),
        "lineitem": (
            "l_orderkey long, l_linenumber int, l_partkey long, l_quantity double",
            [(1, 1, 10, 2.0), (1, 2, 10, 5.0), (1, 3, 12, 1.0), (1, 4, 11, 1.0), (1, 5, 99, 1.0), (1, 6, 10, None), (1, 7, 10, nan), (1, 8, None, 1.0), (3, 1, 12, 0.0), (4, 1, 12, 1.0), (77, 1, 10, 1.0), (None, 1, 10, 1.0)],
        ),
    }
    con = duckdb.connect()
    for name, (schema, rows) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / f"{name}.parquet"))
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    df = catalogue.queries()["a01_condition_counts"](spark, str(tmp_path))
    got = sorted(map(tuple, df.collect()))
    assert got == [("add1", 3, 3), ("add2", 1, 1), ("add3", 1, 1), ("checkout", 3, 3), ("payment", 2, 2), ("ship", 4, 1)]
    assert got == sorted(con.sql(catalogue.oracle_sql()["a01_condition_counts"]).fetchall())
    assert all(any(f"/{name}.parquet/" in f for f in df.inputFiles()) for name in tables)
    spark.createDataFrame([], tables["orders"][0]).write.mode("overwrite").parquet(str(tmp_path / "orders.parquet"))
    assert catalogue.queries()["a01_condition_counts"](spark, str(tmp_path)).collect() == []
