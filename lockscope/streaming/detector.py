"""Detection and recovery at run time: holders and waits by key, a victim whenever a request closes a circle.

Requests are rows (part, txn, k, mode, ts); mode S or X asks for a lock, E ends the transaction. `part` names a set of keys and
transactions that never conflict with others, so that parts run apart. One step function serves batch and stream.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "part long, ts timestamp, txn long, k long, event string, blockers array<long>"
OUT = ["part", "ts", "txn", "k", "event", "blockers"]


class LockTable:
    """Locks of one part. Rules: shared agrees with shared; a sole holder may upgrade; the victim is the transaction that began
    last, of equal ones that of greater number. What a waiting transaction asks for next is kept until it goes on; what a
    victim still asks for is ignored until its end."""

    def __init__(self) -> None:
        self.holders: dict[int, dict[int, str]] = {}
        self.waiting: dict[int, tuple[int, str]] = {}  # in order of arrival
        self.later: dict[int, list[tuple[int, str]]] = {}
        self.begun: dict[int, object] = {}
        self.dead: set[int] = set()

    def blockers(self, txn: int, k: int, mode: str) -> list[int]:
        return sorted(t for t, m in self.holders.get(k, {}).items() if t != txn and "X" in (m, mode))

    def step(self, txn: int, k: int, mode: str, ts: object) -> list[tuple]:
        """(ts, txn, k, event, blockers) of one request: grant, wait, victim or release, and what follows from it."""
        if txn in self.dead:
            if mode == "E":
                self.dead.discard(txn)
            return []
        self.begun.setdefault(txn, ts)
        if txn in self.waiting:
            self.later.setdefault(txn, []).append((k, mode))
            return []
        if mode == "E":
            return self._release(txn, ts, "release", k)
        by = self.blockers(txn, k, mode)
        if not by:
            return self._grant(txn, k, mode, ts)
        self.waiting[txn] = (k, mode)
        out = [(ts, txn, k, "wait", by)]
        while txn in self.waiting and (circle := self._circle(txn)):
            victim = max(circle, key=lambda t: (self.begun[t], t))
            ended = any(m == "E" for _, m in self.later.get(victim, []))
            if not ended:
                self.dead.add(victim)
            out += self._release(victim, ts, "victim", self.waiting[victim][0])
        return out

    def _grant(self, txn: int, k: int, mode: str, ts: object) -> list[tuple]:
        held = self.holders.setdefault(k, {})
        held[txn] = "X" if "X" in (mode, held.get(txn)) else "S"
        return [(ts, txn, k, "grant", [])]

    def _circle(self, start: int) -> list[int]:
        """Transactions on a way of waits from start back to it."""
        came: dict[int, int] = {}
        stack = [start]
        while stack:
            t = stack.pop()
            if t not in self.waiting:
                continue
            for b in self.blockers(t, *self.waiting[t]):
                if b == start:
                    way = [t]
                    while way[-1] != start:
                        way.append(came[way[-1]])
                    return way
                if b not in came:
                    came[b] = t
                    stack.append(b)
        return []

    def _release(self, txn: int, ts: object, event: str, k: int) -> list[tuple]:
        out = [(ts, txn, k, event, [])]
        self.waiting.pop(txn, None)
        self.later.pop(txn, None)
        self.begun.pop(txn, None)
        for key in [key for key, held in self.holders.items() if txn in held]:
            del self.holders[key][txn]
            if not self.holders[key]:
                del self.holders[key]
        for t in list(self.waiting):
            if t in self.waiting and not self.blockers(t, *self.waiting[t]):
                out += self._grant(t, *self.waiting.pop(t), ts)
                for key, mode in self.later.pop(t, []):
                    out += self.step(t, key, mode, ts)
        return out


def _run(table: LockTable, part: int, rows: pd.DataFrame) -> pd.DataFrame:
    rows = rows.sort_values(["ts", "txn", "k"], kind="stable")
    out = [e for r in rows.itertuples() for e in table.step(int(r.txn), int(r.k), r.mode, r.ts)]
    return pd.DataFrame([(part, *e) for e in out], columns=OUT)


def detect(requests: DataFrame) -> DataFrame:
    """Events of all requests at once, part by part in order of time."""
    return requests.groupBy("part").applyInPandas(lambda key, rows: _run(LockTable(), int(key[0]), rows), EVENTS)


def detect_stream(requests: DataFrame) -> DataFrame:
    """The same as requests arrive; those of one micro-batch are taken in order of time. State holds open transactions only."""

    def go(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        table = pickle.loads(state.get[0]) if state.exists else LockTable()
        yield _run(table, int(key[0]), pd.concat(list(batches)))
        state.update((pickle.dumps(table),))

    return requests.groupBy("part").applyInPandasWithState(go, EVENTS, "locks binary", "append", GroupStateTimeout.NoTimeout)


def waits(requests: DataFrame, grants: DataFrame, longest: str = "12 hours") -> DataFrame:
    """Requests that meet a lock granted to another transaction on their key no longer than `longest` before: a stream-stream
    join within bounds of time. requests (txn, k, mode, ts) and grants (holder, k, held_mode, since), both with watermarks."""
    near = f"k = held_k AND txn <> holder AND (mode = 'X' OR held_mode = 'X') AND since < ts AND ts <= since + INTERVAL {longest}"
    return requests.join(grants.withColumnRenamed("k", "held_k"), on=F.expr(near)).select("txn", "holder", "k", "ts", "since")
