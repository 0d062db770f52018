"""A small shop with the seven calls of the workload, as tests for the collector: on SQLite, or on the rows of one order at hand."""

from __future__ import annotations

import sqlite3
from collections import Counter
from collections.abc import Callable, Sequence
from functools import lru_cache, partial

from lockscope.collect import Recorder, TracedConnection, run_suite

TABLES = """CREATE TABLE customer (id INTEGER PRIMARY KEY, name TEXT UNIQUE, balance INTEGER);
CREATE TABLE part (id INTEGER PRIMARY KEY, stock INTEGER, price INTEGER);
CREATE TABLE cart (id INTEGER PRIMARY KEY, customer INTEGER, status TEXT);
CREATE TABLE item (id INTEGER PRIMARY KEY, cart INTEGER, part INTEGER, quantity INTEGER);
INSERT INTO part VALUES (1, 5, 10), (2, 9, 20), (3, 0, 30);"""


def database() -> sqlite3.Connection:
    c = sqlite3.connect(":memory:")
    c.executescript(TABLES)
    return c


def total(amounts: list) -> object:
    """A library routine with a branch for each row, of the kind that floods an uncut run."""
    out = 0
    for a in amounts:
        out = out + (a if a > 0 else 0)
    return out


def register(rec: Recorder, db: TracedConnection, balance: float | None = 1000) -> None:
    name = rec.symbol("name", "ann")
    db.begin()
    if not db.submit("SELECT id FROM customer WHERE name = ?", name):
        db.submit("INSERT INTO customer (name, balance) VALUES (?, ?)", name, balance)
    db.commit()


def add(rec: Recorder, db: TracedConnection, part: int | None, quantity: float | None = 2) -> None:
    which, quantity = rec.symbol("part", part), rec.symbol("quantity", quantity)
    db.begin()
    carts = db.submit("SELECT id FROM cart WHERE customer = ?", 1)
    if not carts:
        db.submit("INSERT INTO cart (customer, status) VALUES (?, ?)", 1, "open")
        carts = db.submit("SELECT id FROM cart WHERE customer = ?", 1)
    stock = db.submit("SELECT stock FROM part WHERE id = ?", which)
    if stock and stock[0][0] >= quantity:
        db.submit("INSERT INTO item (cart, part, quantity) VALUES (?, ?, ?)", carts[0][0], which, quantity)
    db.commit()


def ship(rec: Recorder, db: TracedConnection) -> None:
    db.begin()
    rows = db.submit("SELECT i.quantity, p.price FROM item i JOIN part p ON p.id = i.part WHERE i.cart = ?", 1)
    if rec.opaque("builtin", total, [q for q, _ in rows]) > 0:
        db.submit("UPDATE cart SET status = ? WHERE id = ?", "shipping", 1)
    db.commit()


def pay(rec: Recorder, db: TracedConnection, amount: float = 60) -> None:
    amount = rec.symbol("amount", amount)
    db.begin()
    balance = db.submit("SELECT balance FROM customer WHERE id = ?", 1)
    if balance[0][0] - amount >= 0:
        db.submit("UPDATE customer SET balance = ? WHERE id = ?", balance[0][0] - amount, 1)
        db.commit()
    else:
        db.abort()


def checkout(rec: Recorder, db: TracedConnection) -> None:
    db.begin()
    for part, quantity, stock in db.submit("SELECT i.part, i.quantity, p.stock FROM item i JOIN part p ON p.id = i.part WHERE i.cart = ? ORDER BY i.id", 1):
        if stock >= quantity:
            db.submit("UPDATE part SET stock = ? WHERE id = ?", stock - quantity, part)
    db.commit()


TESTS = [("register", register), *((f"add{n}", partial(add, part=n)) for n in (1, 2, 3)), ("ship", ship), ("payment", pay), ("checkout", checkout)]


class Rows:
    """A connection that answers the statements of the tests, and no others, from rows it holds; there is no database. parts: stock and price by id."""

    def __init__(self, parts: dict[int, tuple]):
        self.parts, self.customers, self.carts, self.items = dict(parts), {}, {}, {}
        self.undo: list[tuple] = []
        self.found: list[tuple] = []

    def write(self, table: dict, key: int, row: tuple) -> list:
        self.undo.append((table, key, table.get(key)))
        table[key] = row
        return []

    def execute(self, template: str, params: Sequence) -> Rows:
        self.found = ANSWERS[template](self, *params)
        return self

    def fetchall(self) -> list[tuple]:
        return self.found

    def commit(self) -> None:
        self.undo.clear()

    def rollback(self) -> None:
        while self.undo:
            table, key, old = self.undo.pop()
            if old is None:
                del table[key]
            else:
                table[key] = old


#: what Rows does on each statement; rows are customers (name, balance), carts (customer, status), items (cart, part, quantity), parts (stock, price)
ANSWERS: dict[str, Callable] = {
    "SELECT id FROM customer WHERE name = ?": lambda r, name: [(i,) for i, c in r.customers.items() if c[0] == name],
    "INSERT INTO customer (name, balance) VALUES (?, ?)": lambda r, name, balance: r.write(r.customers, len(r.customers) + 1, (name, balance)),
    "SELECT id FROM cart WHERE customer = ?": lambda r, customer: [(i,) for i, c in r.carts.items() if c[0] == customer],
    "INSERT INTO cart (customer, status) VALUES (?, ?)": lambda r, customer, status: r.write(r.carts, len(r.carts) + 1, (customer, status)),
    "SELECT stock FROM part WHERE id = ?": lambda r, part: [r.parts[part][:1]] if part in r.parts else [],
    "INSERT INTO item (cart, part, quantity) VALUES (?, ?, ?)": lambda r, *item: r.write(r.items, len(r.items) + 1, item),
    "SELECT i.quantity, p.price FROM item i JOIN part p ON p.id = i.part WHERE i.cart = ?": lambda r, cart: [(q, r.parts[p][1]) for c, p, q in r.items.values() if c == cart and p in r.parts],
    "UPDATE cart SET status = ? WHERE id = ?": lambda r, status, i: r.write(r.carts, i, (r.carts[i][0], status)) if i in r.carts else [],
    "SELECT balance FROM customer WHERE id = ?": lambda r, i: [r.customers[i][1:]] if i in r.customers else [],
    "UPDATE customer SET balance = ? WHERE id = ?": lambda r, balance, i: r.write(r.customers, i, (r.customers[i][0], balance)) if i in r.customers else [],
    "SELECT i.part, i.quantity, p.stock FROM item i JOIN part p ON p.id = i.part WHERE i.cart = ? ORDER BY i.id": lambda r, cart: [(p, q, r.parts[p][0]) for c, p, q in r.items.values() if c == cart and p in r.parts],
    "UPDATE part SET stock = ? WHERE id = ?": lambda r, stock, i: r.write(r.parts, i, (stock, r.parts[i][1])) if i in r.parts else [],
}


def of_order(items: Sequence[dict], balance: float | None = None, amount: float | None = None) -> tuple[list[tuple[str, Callable]], Rows]:
    """The tests as one order asks for them, an add for each of its lines (n, part, quantity, stock), and the rows they run on.

    A part without a stock isn't there. Without balance or amount nothing is paid. Prices are null: no branch asks for them.
    """
    adds = [(f"add{x['n']}", partial(add, part=x["part"], quantity=x["quantity"])) for x in items]
    paid = [("payment", partial(pay, amount=amount))] if balance is not None and amount is not None else []
    tests = [("register", partial(register, balance=balance)), *adds, ("ship", ship), *paid, ("checkout", checkout)]
    return tests, Rows({x["part"]: (x["stock"], None) for x in items if x["stock"] is not None})


def logged(tests: Sequence[tuple[str, Callable]], rows: Rows) -> tuple[tuple[str, str, int], ...]:
    """(trace, origin, n): conditions of an uncut run."""
    return tuple((*k, n) for k, n in Counter((c[0], c[3]) for t in run_suite(tests, rows, ()) for c in t.conditions).items())


@lru_cache(1 << 14)
def logged_add(quantity: float | None, stock: int | None) -> tuple[tuple, bool]:
    """What an add logs, and whether it put the line into the cart."""
    rows = Rows({} if stock is None else {1: (stock, None)})
    return logged([("add", partial(add, part=1, quantity=quantity))], rows), bool(rows.items)


@lru_cache(1 << 14)
def logged_cart(cart: tuple[tuple[int, float, int], ...]) -> tuple[tuple, ...]:
    """What ship and checkout log on a cart of (part, quantity, stock)."""
    rows = Rows({part: (stock, None) for part, _, stock in cart})
    rows.carts, rows.items = {1: (1, "open")}, {i: (1, part, quantity) for i, (part, quantity, _) in enumerate(cart, 1)}
    return logged([("ship", ship), ("checkout", checkout)], rows)


def logged_lines(items: Sequence[dict]) -> list[tuple[str, str, int]]:
    """What the tests log on an order's lines, payment aside; equal adds and equal carts run once while they are remembered."""
    adds = [logged_add(x["quantity"], x["stock"]) for x in items]
    cart = tuple((x["part"], x["quantity"], x["stock"]) for x, (_, put) in zip(items, adds, strict=True) if put)
    return [(f"add{x['n']}", origin, n) for x, (log, _) in zip(items, adds, strict=True) for _, origin, n in log] + list(logged_cart(cart))


def logged_payment(balance: float, amount: float) -> tuple[tuple[str, str, int], ...]:
    """What the payment of a registered customer logs."""
    rows = Rows({})
    rows.customers = {1: ("ann", balance)}
    return logged([("payment", partial(pay, amount=amount))], rows)
