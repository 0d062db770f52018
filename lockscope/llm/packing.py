"""Best-fit packing of token sequences by bulk-synchronous supersteps.

1. Tasks tokenize, cut what is longer than a sequence, and number their pieces.
2. Pieces go in classes of halving length, long ones first. Those of more than half a sequence open one each. For every
   other class, supersteps: its documents and the gaps that may hold one are range-sorted together by size; a sweep over
   each range gives every document, largest first, the gap that follows it, and a gap several documents of one length if
   they fit; what a gap has left takes part again, until nothing moves in the range.
3. Documents that no gap of their range is left for go on to the gaps left in higher ranges. How many each range has of
   both is all the driver sees, a row a range; it resolves the ranks on either side that meet, and a join on those ranks
   places the documents. Supersteps repeat until none finds a gap. Then the rest of the class opens sequences, range by
   range, longest first.

A sequence is named after the piece that opens it, so that no numbering is needed. Every step's rows are written to the
shared folder and read again: a lost executor repeats a task of one step.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from lockscope.llm import exchange as X
from lockscope.llm.tokens import encoder

SEQUENCE = 4096
END_ID = 1


#: Rows that a range of a sweep has, about; beyond MOST_RANGES ranges, ranges grow instead.
RANGE_ROWS = 20_000
MOST_RANGES = 16_384
#: Classes halve as often as this; the last one takes all shorter documents.
HALVINGS = 7

_PLACED, _DOC, _GAP = 0, 1, 2
_MOVED = "what int, uid long, size long, seq long, at long, part int, rank long, room long"


def best_fit_sweep(length: np.ndarray, gap: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sequence gap or -1, offset) of each document and what each gap has left. Both come sorted, least first.

    From small to large, a gap takes the largest documents before it that no gap has taken: of one length, as many as fit.
    That is the best fit of every document, largest first, when each gap takes part once. Repeated until nothing moves.
    """
    to = np.full(len(length), -1, dtype=np.int64)
    offset = np.zeros(len(length), dtype=np.int64)
    left = gap.astype(np.int64)
    while True:
        docs = np.flatnonzero(to < 0)
        gaps = np.argsort(left, kind="stable")
        gaps = gaps[left[gaps] > 0]
        if not len(docs) or not len(gaps):
            return to, offset, left
        value, first = np.unique(length[docs], return_index=True)
        runs = list(zip(value.tolist(), first.tolist(), [*first[1:].tolist(), len(docs)], strict=True))
        room, begin = np.unique(left[gaps], return_index=True)
        stack: list[list[int]] = []
        at, moved = 0, False
        for g, a, b in zip(room.tolist(), begin.tolist(), [*begin[1:].tolist(), len(gaps)], strict=True):
            while at < len(runs) and runs[at][0] <= g:
                stack.append(list(runs[at]))
                at += 1
            while a < b and stack:
                n, lo, hi = stack[-1]
                each = g // n
                take = min(hi - lo, each * (b - a))
                own = docs[hi - take : hi]
                nth = np.arange(take)
                into = gaps[a + nth // each]
                to[own] = into
                offset[own] = size - g + nth % each * n
                np.subtract.at(left, into, n)
                a += -(-take // each)
                moved = True
                if take == hi - lo:
                    stack.pop()
                else:
                    stack[-1][2] = hi - take
        if not moved:
            return to, offset, left


def best_fit_open(length: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(first document of its sequence, offset) of each document, longest first, in new sequences: each goes to the
    tightest gap that holds it, or opens another. Gaps are kept by their size, of which there are at most as many as tokens."""
    opener, offset = np.empty(len(length), dtype=np.int64), np.empty(len(length), dtype=np.int64)
    by: dict[int, list[int]] = {}
    sizes: list[int] = []
    for i, n in enumerate(length.tolist()):
        at = bisect_left(sizes, n)
        if at == len(sizes):
            first, gap = i, size
        else:
            gap = sizes[at]
            first = by[gap].pop()
            if not by[gap]:
                del by[gap], sizes[at]
        opener[i], offset[i] = first, size - gap
        if gap > n:
            if gap - n not in by:
                by[gap - n] = []
                insort(sizes, gap - n)
            by[gap - n].append(first)
    return opener, offset


def _ranges(rows: DataFrame, count: int, range_rows: int) -> DataFrame:
    """rows (what, uid, size) sorted by size, documents before gaps of their size, in as many ranges as they need.

    Rows of one size may go to several ranges: ids and sequence numbers part them.
    """
    parts = min(MOST_RANGES, -(-count // range_rows))
    keys = ["size", "what", F.xxhash64("uid"), "uid"]
    return (rows.coalesce(1) if parts <= 1 else rows.repartitionByRange(parts, *keys)).sortWithinPartitions(*keys)


def _one_batch(batches: Iterator[pa.RecordBatch]) -> list[np.ndarray] | None:
    held = [b for b in batches if b.num_rows]
    if not held:
        return None
    table = pa.Table.from_batches(held)
    return [table.column(n).to_numpy() for n in table.column_names]


def _sweep(rows: DataFrame, count: int, size: int, top: int, range_rows: int) -> DataFrame:
    """One sweep over all ranges: documents placed, documents left (rank from the largest), gaps left (rank: room before it)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        own = _one_batch(batches)
        if own is None:
            return
        what, uid, n = own
        is_doc = what == _DOC
        docs, gaps, length, gap = uid[is_doc], uid[~is_doc], n[is_doc], n[~is_doc]
        to, offset, left = best_fit_sweep(length, gap, size)
        done = np.flatnonzero(to >= 0)
        yield _batch(_PLACED, docs[done], length[done], gaps[to[done]], offset[done], part)
        rest = np.flatnonzero(to < 0)
        yield _batch(_DOC, docs[rest], length[rest], docs[rest], 0, part, np.arange(len(rest))[::-1])
        some = np.flatnonzero(left > 0)
        some = some[np.argsort(left[some], kind="stable")]
        # a gap that has become less than its range takes no document of the ranges below
        room = np.where(left[some] >= n[0], np.maximum(1, left[some] // top), 0)
        yield _batch(_GAP, gaps[some], left[some], gaps[some], 0, part, np.cumsum(room) - room, room)

    return X.stored(X.mapped(_ranges(rows, count, range_rows), run, _MOVED))


def _batch(what: int, uid: np.ndarray, size: np.ndarray, seq: np.ndarray, at, part: int, rank=0, room=0) -> pa.RecordBatch:
    n = len(uid)
    wide = lambda x, t: pa.array(np.broadcast_to(np.asarray(x, dtype=t), n))
    return pa.record_batch([wide(what, np.int32), wide(uid, np.int64), wide(size, np.int64), wide(seq, np.int64), wide(at, np.int64), wide(part, np.int32), wide(rank, np.int64), wide(room, np.int64)], names=[f.split()[0] for f in _MOVED.split(", ")])


def meeting_ranks(docs: dict[int, int], room: dict[int, int]) -> list[tuple[int, int, int, int, int]]:
    """(document range, first rank, how many, gap range, first place): each range's gaps take the nearest documents below.

    docs: documents left by range, their ranks counted from the largest. room: documents that the gaps left of a range
    hold. Ranges are numbered by size.
    """
    stack: list[list[int]] = []
    out = []
    for part in sorted(docs.keys() | room.keys()):
        place, left = 0, room.get(part, 0)
        while left and stack:
            below, rank, many = stack[-1]
            take = min(many, left)
            out.append((below, rank, take, part, place))
            place, left = place + take, left - take
            if take == many:
                stack.pop()
            else:
                stack[-1] = [below, rank + take, many - take]
        if docs.get(part):
            stack.append([part, 0, docs[part]])
    return out


def _across(moved: DataFrame, runs: list[tuple[int, int, int, int, int]], size: int) -> DataFrame:
    """Documents left in a range placed in gaps left in higher ones, by rank; rows as of a sweep."""
    spark = moved.sparkSession
    runs_df = F.broadcast(spark.createDataFrame(runs, "doc_part int, first long, many long, gap_part int, place long"))
    docs = moved.where(F.col("what") == _DOC).join(runs_df, (F.col("part") == F.col("doc_part")) & (F.col("rank") >= F.col("first")) & (F.col("rank") < F.col("first") + F.col("many")))
    docs = docs.select("uid", F.col("size").alias("length"), "gap_part", (F.col("place") + F.col("rank") - F.col("first")).alias("unit"))
    used = runs_df.groupBy(F.col("gap_part").alias("part")).agg(F.max(F.col("place") + F.col("many")).alias("used"))
    gaps = moved.where(F.col("what") == _GAP).join(F.broadcast(used), "part").where("room > 0 and rank < used")
    units = gaps.select(F.col("part").alias("gap_part"), F.col("uid").alias("seq"), F.col("size").alias("gap"), F.explode(F.sequence("rank", F.least(F.col("rank") + F.col("room"), F.col("used")) - 1)).alias("unit"))
    order = Window.partitionBy("seq").orderBy("unit").rowsBetween(Window.unboundedPreceding, -1)
    met = docs.join(units, ["gap_part", "unit"]).withColumn("before", F.coalesce(F.sum("length").over(order), F.lit(0)))
    placed = X.stored(met.select(F.lit(_PLACED).alias("what"), "uid", F.col("length").alias("size"), "seq", (size - F.col("gap") + F.col("before")).alias("at")))
    taken = placed.groupBy("seq").agg(F.sum("size").alias("taken"))
    gaps = moved.where(F.col("what") == _GAP).select("uid", "size").join(taken.withColumnRenamed("seq", "uid"), "uid", "left")
    gaps = gaps.select(F.lit(_GAP).alias("what"), "uid", (F.col("size") - F.coalesce("taken", F.lit(0))).alias("size"), F.col("uid").alias("seq"), F.lit(0).cast("long").alias("at")).where("size > 0")
    docs = moved.where(F.col("what") == _DOC).select("what", "uid", "size", "seq", "at").join(placed.select("uid"), "uid", "left_anti").select("what", "uid", "size", "seq", "at")
    return X.stored(docs.unionByName(gaps)).unionByName(placed)


def _opened(docs: DataFrame, count: int, size: int, range_rows: int) -> DataFrame:
    """New sequences for documents that no gap holds, filled in order of length: documents placed, and the gaps left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _one_batch(batches)
        if own is None:
            return
        _, uid, n = (c[::-1] for c in own)
        opener, offset = best_fit_open(n, size)
        yield _batch(_PLACED, uid, n, uid[opener], offset, 0)
        first, of = np.unique(opener, return_inverse=True)
        left = size - np.bincount(of, weights=n).astype(np.int64)
        some = left > 0
        yield _batch(_GAP, uid[first[some]], left[some], uid[first[some]], 0, 0)

    return X.stored(X.mapped(_ranges(docs.select("what", "uid", "size"), count, range_rows), run, _MOVED))


def placements(pieces: DataFrame, size: int, range_rows: int = RANGE_ROWS) -> DataFrame:
    """(uid, sequence_id, offset) of pieces (uid, length), length 1 to size."""
    rows = pieces.select(F.lit(_DOC).alias("what"), "uid", F.col("length").alias("size"))
    half = size // 2
    of = lambda df, what: df.where(F.col("what") == what)
    big = rows.where(F.col("size") > half)
    placed = [big.select("uid", F.col("uid").alias("seq"), F.lit(0).cast("long").alias("at"))]
    gaps = big.select(F.lit(_GAP).alias("what"), "uid", (size - F.col("size")).alias("size")).where("size > 0")
    tops = [half]
    while tops[-1] > 1 and len(tops) < HALVINGS:
        tops.append(tops[-1] // 2)
    within = lambda top, low: (F.col("size") > low) & (F.col("size") <= top)
    classes = [(top, low) for top, low in zip(tops, [*tops[1:], 0], strict=True) if top]
    if not classes:
        return placed[0].select("uid", F.col("seq").alias("sequence_id"), F.col("at").alias("offset"))
    many = rows.agg(*(F.count_if(within(*c)).alias(f"c{i}") for i, c in enumerate(classes))).first()
    for (top, low), left in zip(classes, many, strict=True):
        if not left:
            continue
        docs = rows.where(within(top, low))
        gaps = X.stored(gaps)
        idle, live = gaps.where(F.col("size") <= low), gaps.where(F.col("size") > low)
        while left and (n_gaps := live.count()):
            moved = _sweep(docs.unionByName(live), left + n_gaps, size, top, range_rows)
            by = moved.groupBy("what", "part").agg(F.count("*").alias("n"), F.sum("room").alias("room")).collect()  # at most three rows a range
            runs = meeting_ranks({r["part"]: r["n"] for r in by if r["what"] == _DOC}, {r["part"]: r["room"] for r in by if r["what"] == _GAP})
            before, left = left, sum(r["n"] for r in by if r["what"] == _DOC) - sum(r[2] for r in runs)
            placed.append(of(moved, _PLACED).select("uid", "seq", "at"))
            if runs:
                moved = _across(moved, runs, size)
                placed.append(of(moved, _PLACED).select("uid", "seq", "at"))
            docs = of(moved, _DOC).select("what", "uid", "size")
            found = of(moved, _GAP).select("what", "uid", "size")
            idle, live = idle.unionByName(found.where(F.col("size") <= low)), found.where(F.col("size") > low)
            if left == before or (not runs and len({r["part"] for r in by}) == 1):
                break
        gaps = idle.unionByName(live)
        if left:
            opened = _opened(docs, left, size, range_rows)
            placed.append(of(opened, _PLACED).select("uid", "seq", "at"))
            gaps = gaps.unionByName(of(opened, _GAP).select("what", "uid", "size"))
    out = placed[0]
    for p in placed[1:]:
        out = out.unionByName(p)
    return out.select("uid", F.col("seq").alias("sequence_id"), F.col("at").alias("offset"))


def tokenized(docs: DataFrame, tokenizer: str, size: int, end_id: int, id_col: str, text_col: str, with_ids: bool) -> DataFrame:
    """A row for each piece, with a number of its own (uid: task and place in it)."""
    kind = docs.schema[id_col].dataType
    fields = [T.StructField(id_col, kind)] + [T.StructField(n, T.IntegerType() if n == "piece" else T.LongType()) for n in ("piece", "start", "length", "ids_crc32", "uid")]
    if with_ids:
        fields.append(T.StructField("ids", T.BinaryType()))
    schema = T.StructType(fields)
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)
    end = int(end_id).to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        uid = TaskContext.get().partitionId() << 40
        enc = encoder(tokenizer)
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                out: list[list] = [[] for _ in fields]
                for id_, ids in zip(part.column(0).to_pylist(), enc.ids(part.column(1).to_pylist()), strict=True):
                    ids += end
                    view = memoryview(ids)
                    for p, start in enumerate(range(0, len(ids) // 4, size)):
                        own = view[4 * start : 4 * (start + size)]
                        n = len(own) // 4
                        row = [id_, p, start, n, zlib.crc32(own), uid]
                        if with_ids:
                            row.append(bytes(own))
                        uid += 1
                        for c, v in zip(out, row, strict=True):
                            c.append(v)
                yield pa.record_batch([pa.array(c, type=f.type) for c, f in zip(out, arrow, strict=True)], schema=arrow)

    return X.mapped(docs.select(F.col(id_col), F.col(text_col).cast("string")), run, schema)


def pack(docs: DataFrame, tokenizer: str | None = None, size: int = SEQUENCE, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, range_rows: int = RANGE_ROWS) -> DataFrame:
    """Place all documents in sequences of at most size tokens.

    A document is its token ids and end_id; one longer than size is cut into pieces of size, the last as long as it
    comes. Returns for each piece: the id, piece, start, length, ids_crc32, sequence_id, offset and, if with_ids, ids (binary,
    little-endian unsigned 32-bit). A null or empty text is end_id alone. Repeated and null ids are rows like any other;
    an empty table gives no rows. Other columns are left out.
    """
    if tokenizer is None:
        from lockscope import _tokenizer_assets

        tokenizer = _tokenizer_assets.path("word_bpe_49k.json")
    # written once to the shared folder: tokenizing twice would cost more, and piece numbers must not change
    pieces = X.stored(tokenized(docs, tokenizer, size, end_id, id_col, text_col, with_ids))
    found = placements(pieces.select("uid", "length"), size, range_rows)
    columns = [f"`{id_col}`", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    return pieces.join(found, "uid").select(*columns, *(["ids"] if with_ids else []))
