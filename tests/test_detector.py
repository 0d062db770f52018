"""The run-time detector: step by step, random schedules, and batch against stream."""

import random

import pytest

from lockscope.streaming import detector
from lockscope.streaming.detector import LockTable


def _events(table, steps):
    return [(t, k, e) for i, (txn, k0, mode) in enumerate(steps) for _, t, k, e, _ in table.step(txn, k0, mode, i)]


def test_circle_has_a_victim():
    got = _events(LockTable(), [(1, 7, "X"), (2, 8, "X"), (1, 8, "X"), (2, 7, "X"), (1, 0, "E"), (2, 0, "E")])
    assert got == [(1, 7, "grant"), (2, 8, "grant"), (1, 8, "wait"), (2, 7, "wait"), (2, 7, "victim"), (1, 8, "grant"), (1, 0, "release")]


def test_upgrade_and_shared():
    got = _events(LockTable(), [(1, 7, "S"), (2, 7, "S"), (1, 7, "X"), (2, 7, "X")])
    assert got[-3:] == [(2, 7, "wait"), (2, 7, "victim"), (1, 7, "grant")]
    assert _events(LockTable(), [(1, 7, "S"), (1, 7, "X"), (1, 0, "E"), (2, 7, "X")])[-1] == (2, 7, "grant")


@pytest.mark.parametrize("seed", range(100))
def test_every_schedule_ends(seed):
    rng = random.Random(seed)
    scripts = {t: [(rng.randint(0, 4), rng.choice("SX")) for _ in range(rng.randint(1, 5))] + [(0, "E")] for t in range(1, 7)}
    table, ended, at = LockTable(), set(), 0
    while scripts:
        t = rng.choice(sorted(scripts))
        k, mode = scripts[t].pop(0)
        for _, txn, _, event, _ in table.step(t, k, mode, at):
            if event in ("release", "victim"):
                assert txn not in ended
                ended.add(txn)
        at += 1
        for k, held in table.holders.items():
            assert len(held) == 1 or "X" not in held.values()
        if not scripts[t]:
            del scripts[t]
    assert ended == set(range(1, 7)) and not table.holders and not table.waiting and not table.dead


def test_batch_and_stream(spark, tmp_path):
    rng = random.Random(5)
    rows = [(p, t, rng.randint(0, 5), rng.choice("SX")) for p in (1, 2) for t in range(1, 9) for _ in range(4)]
    rng.shuffle(rows)
    rows += [(p, t, 0, "E") for p in (1, 2) for t in range(1, 9)]
    df = spark.createDataFrame([(*r, i) for i, r in enumerate(rows)], "part long, txn long, k long, mode string, i long").selectExpr("part", "txn", "k", "mode", "timestamp_seconds(i) as ts")
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    want = sorted(map(repr, detector.detect(df).collect()))
    stream = detector.detect_stream(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")))
    stream.writeStream.format("memory").queryName("detected").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    got = spark.sql("select * from detected").collect()
    assert sorted(map(repr, got)) == want and any(r.event == "victim" for r in got)


def test_stream_waits(spark):
    a = spark.createDataFrame([(1, 7, "X", 10), (2, 7, "S", 10), (3, 8, "X", 10), (1, 7, "S", 90_000)], "txn long, k long, mode string, s long").selectExpr("txn", "k", "mode", "timestamp_seconds(s) as ts")
    b = spark.createDataFrame([(2, 7, "S", 5), (1, 7, "X", 20)], "holder long, k long, held_mode string, s long").selectExpr("holder", "k", "held_mode", "timestamp_seconds(s) as since")
    assert [(r.txn, r.holder) for r in detector.waits(a, b).collect()] == [(1, 2)]
