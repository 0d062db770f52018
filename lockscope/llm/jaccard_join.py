"""Similarity join of word-shingle sets by PartEnum signatures, and the components of its links.

Sets are filed in bands of similar size. In a band, two linked sets differ in at most k elements. The element domain is
cut into n1 parts by hash, and each part into n2 = 3. If n1 > k / 2, some part holds at most one of the differing
elements, so that one of the three pairs of its thirds is the same in both sets: each set is filed under every such
pair, and linked sets share a signature. Thirds without elements say nothing; layouts get so many parts that a set with
few empty ones need not be filed under those, and a set with too many is filed under a further layout as well (see
`Layout`), which keeps the join exact.

Signatures meet in the task of their hash; sets with equal signatures form a group. Groups aren't expanded into pairs.
In rounds, every set is compared on whole sets with one hub, the member of most groups in the groups it is in (of several
the one it shares most groups with), as long as the two aren't in one component. Groups that are still divided then make
up families, all groups with one hub a family: a set may be in several, and linked sets, which share a group, share one.
Each family is compared within: in pairs of blocks of bounded size, by matrix products that give back no more than one
link for each set. Sketches of the sets come first, here and with hubs, and only sets whose sketches may be of linked ones
are compared whole. So every link between different sets is either verified or within a component in the end, and no list
of pairs outgrows the sets.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockscope.llm import exchange as X
from lockscope.llm.textbytes import U64, RangeHash, Words, chunks, mix

SHINGLE = 4
PERCENT = 85
BAND_RATIO = 1.4
#: Parts beyond the pigeonhole's need, so that few sets run out of non-empty ones and need further layouts. Below this
#: similarity parts hold fewer elements, and more of them are spare.
SLACK, SLACK_BELOW, SPARE_BELOW = 1.06, 1.15, 85
LAYOUTS = 8
#: A task signs about so much text at once, and hands signatures on after about so much: they take two to three times its bytes, and copies of them on the way more.
SIGN_BYTES, FLUSH_BYTES = 1 << 18, 4 << 20

_SETS = ("i8", "i4", "u8", "u8")  # key, size, two halves of the set's digest
_SIGNED = ("u8", "i8")  # signature, key
_META, _SIGNATURE, _GROUP, _COPY = 0, 1, 2, 3
HUB_ROUNDS = 2
MARKS = 1 << 24  # bits that sift texts by key
STRIP = 512  # elements of one matrix product
BLOCK = 1024  # sets that a task compares with as many others
ELEMENTS = 1 << 19  # about as many elements in a block of sets that are compared whole
PACK = 2048  # rows of small families that one call compares, each family by itself
BITS_EACH, LEAST_BITS = 2, 64  # a sketch has the least power of two of bits that is no less than either, for each element and in all
TAIL_EDGES = 1 << 18  # edges, 16 bytes each, that one task settles instead of further rounds


class Bands:
    """Band b holds sizes low[b] to high[b]; a set is filed in its own band and in the next if a link may reach there."""

    def __init__(self, percent: int, ratio: float = BAND_RATIO, most: int = 1 << 31):
        self.percent = percent
        self.slack = SLACK if percent >= SPARE_BELOW else SLACK_BELOW
        low = [1]
        while low[-1] <= most:
            low.append(max(low[-1] + 1, int(low[-1] * ratio)))
        self.low = np.array(low, dtype=np.int64)

    def of(self, size: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.low, size, side="right") - 1

    def next_too(self, size: np.ndarray, band: np.ndarray) -> np.ndarray:
        """Whether a set of the next band can be linked: its size is at most 100 / percent times this one."""
        return 100 * size >= self.percent * self.low[band + 1]

    def differences(self, band: np.ndarray) -> np.ndarray:
        """The most elements in which two linked sets filed in the band can differ.

        From 100 i >= p (a + b - i): a + b - 2 i <= (a + b) (100 - p) / (100 + p). Both are at most the band's top, and a
        set from below the band only makes it less.
        """
        top = self.low[band + 1] - 1
        return (2 * top * (100 - self.percent)) // (100 + self.percent)


class Layout:
    """How many parts a band has. need: non-empty parts that make sure of a shared signature."""

    @staticmethod
    def need(differences: np.ndarray) -> np.ndarray:
        return differences // 2 + 1

    @staticmethod
    def parts(differences: np.ndarray, slack: float) -> np.ndarray:
        need = differences // 2 + 1
        return np.where(need == 1, 1, np.ceil(need * slack).astype(np.int64) + 1)


def sign(row: np.ndarray, element: np.ndarray, sizes: np.ndarray, bands: Bands) -> tuple[np.ndarray, np.ndarray]:
    """(signature, row) of sets given as (row, element) pairs ordered by row, sizes for each row."""
    own = bands.of(np.maximum(sizes, 1))
    jobs = [(np.flatnonzero(sizes > 0), own), (np.flatnonzero((sizes > 0) & bands.next_too(sizes, own)), own + 1)]
    first = np.r_[0, np.cumsum(sizes)]
    out_sig, out_row = [], []
    for rows, band in jobs:
        for layout in range(LAYOUTS):
            if not len(rows):
                break
            b = band[rows]
            k = bands.differences(b)
            n1, need = Layout.parts(k, bands.slack), Layout.need(k)
            size = sizes[rows]
            begin = np.r_[0, np.cumsum(3 * n1)]
            at = np.repeat(first[rows] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(int(size.sum()))
            of = np.repeat(np.arange(len(rows)), size)
            h = mix(element[at] + U64(0x9E3779B97F4A7C15 * (layout + 1) % (1 << 64)))
            third = ((h >> U64(32)) % (3 * n1[of]).astype(np.uint64)).astype(np.int64) + begin[of]
            body = mix(h + U64(layout))
            n = int(begin[-1])
            low = np.bincount(third, weights=(body & U64(0xFFFFFFFF)).astype(float), minlength=n)
            high = np.bincount(third, weights=(body >> U64(32)).astype(float), minlength=n)
            value = low.astype(np.uint64) + (high.astype(np.uint64) << U64(32))
            filled = np.bincount(third, minlength=n) > 0
            a, c, d = value[0::3], value[1::3], value[2::3]
            fa, fc, fd = filled[0::3], filled[1::3], filled[2::3]
            owner = np.repeat(np.arange(len(rows)), n1)
            part = np.arange(n // 3) - (begin[:-1] // 3)[owner]
            safe_part = (fa.astype(int) + fc + fd) >= 2  # no pair of its thirds is empty
            safe = np.bincount(owner[safe_part], minlength=len(rows)) >= need
            tag = (b[owner].astype(np.uint64) << U64(40)) + (part.astype(np.uint64) << U64(4)) + U64(layout << 56)
            last = layout == LAYOUTS - 1
            for j, (pair, full) in enumerate(((a + mix(c), fa | fc), (a + mix(d), fa | fd), (c + mix(d), fc | fd))):
                use = full | (last & ~safe[owner])
                out_sig.append(mix(mix(pair[use]) ^ mix(tag[use] + U64(j))))
                out_row.append(rows[owner[use]])
            rows = rows[~safe]
    if not out_sig:
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)
    return np.concatenate(out_sig), np.concatenate(out_row)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, hash) of the distinct shingles of each row, ordered, and how many each row has."""
    words = Words(data, offsets, lower=True)
    sums = RangeHash(words.hash)
    starts = np.flatnonzero(words.windows(width))
    short = np.flatnonzero((words.counts > 0) & (words.counts < width))
    h = np.concatenate([mix(sums.raw(starts, starts + width)), mix(sums.raw(words.row_first[short], words.row_first[short + 1]) + U64(1))])
    row = np.concatenate([words.row[starts], short])
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    new = np.ones(len(h), dtype=bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    h, row = h[new], row[new]
    return row, h, np.bincount(row, minlength=len(offsets) - 1).astype(np.int64)


def _set_digests(row: np.ndarray, h: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    first = np.r_[0, np.cumsum(sizes)[:-1]]
    some = sizes > 0
    out = []
    for salt in (U64(1), U64(0x51ED270B)):
        total = np.zeros(len(sizes), dtype=np.uint64)
        if len(h):
            total[some] = np.add.reduceat(mix(h * U64(3) + salt), first[some])
        out.append(mix(total + salt))
    return out[0], out[1]


def _grouped(columns: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
    """(key, size, digests) ordered by set, and the least key of each one's set; empty sets stand alone."""
    key, n, d1, d2 = columns
    order = np.lexsort((key, n, d2, d1))
    key, n, d1, d2 = (c[order] for c in (key, n, d1, d2))
    new = np.ones(len(key), dtype=bool)
    new[1:] = (d1[1:] != d1[:-1]) | (d2[1:] != d2[:-1]) | (n[1:] != n[:-1])
    rep = key[np.flatnonzero(new)][np.cumsum(new) - 1] if len(key) else key
    return [key, n, d1, d2], np.where(n > 0, rep, key)


def _candidates(docs: DataFrame, width: int, percent: int, parts: int) -> DataFrame:
    """Blobs: size and representative of every key; groups of equal signatures."""
    bands = Bands(percent)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        signed: list[tuple] = []
        sets: list[tuple] = []
        known: set[tuple[int, int]] = set()
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            if signed:
                sig, key = (np.concatenate(c) for c in zip(*signed, strict=True))
                order = np.argsort(key, kind="stable")
                sig, key = sig[order], key[order]
                yield X.scatter(X.part_of(sig, parts), [sig, key], _SIGNATURE)
            if sets:
                # of copies, the least goes on; the others point to it
                columns, rep = _grouped([np.concatenate(c) for c in zip(*sets, strict=True)])
                least = columns[0] == rep
                yield X.scatter(X.part_of(columns[2][least], parts), [c[least] for c in columns], _META)
                rest = ~least
                yield X.scatter(X.part_of(columns[0][rest], parts), [columns[0][rest], columns[1][rest], rep[rest]], _COPY)
            signed.clear()
            sets.clear()
            known.clear()

        for b in batches:
            keys = b.column("key").to_numpy()
            for rows, data, offsets in chunks(b, "text", SIGN_BYTES):
                row, h, sizes = shingle_sets(data, offsets, width)
                d1, d2 = _set_digests(row, h, sizes)
                key = keys[rows]
                sets.append((key, sizes.astype(np.int32), d1, d2))
                # copies of one set within a task are signed once
                new = np.zeros(len(sizes), dtype=bool)
                for i, d in enumerate(zip(d1.tolist(), d2.tolist(), strict=True)):
                    if sizes[i] and d not in known:
                        known.add(d)
                        new[i] = True
                keep = new[row]
                sig, of = sign(row[keep], h[keep], np.where(new, sizes, 0), bands)
                signed.append((sig, key[of]))
                size += len(data)
                if size >= FLUSH_BYTES:
                    yield from flush()
                    size = 0
        yield from flush()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blobs = X.gathered(batches)
        (key, n, _, _), rep = _grouped(X.unpack_all(blobs.get(_META, []), _SETS))
        yield X.scatter(np.zeros(len(key), dtype=np.int32), [key, n, rep], _META)
        key, n, rep = X.unpack_all(blobs.get(_COPY, []), ("i8", "i4", "i8"))
        yield X.scatter(np.zeros(len(key), dtype=np.int32), [key, n, rep], _COPY)
        sig, key = X.unpack_all(blobs.get(_SIGNATURE, []), _SIGNED)
        order = np.lexsort((key, sig))
        sig, key = sig[order], key[order]
        if not len(sig):
            return
        first = np.flatnonzero(np.r_[True, sig[1:] != sig[:-1]])
        count = np.diff(np.r_[first, len(sig)])
        # groups of equal members become one of more weight
        digest = np.add.reduceat(mix(key.astype(np.uint64) + U64(77)), first)
        many = np.flatnonzero(count > 1)
        _, one, weight = np.unique(digest[many], return_index=True, return_counts=True)
        chosen = many[one]
        size = count[chosen]
        at = np.repeat(first[chosen] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(int(size.sum())) if len(chosen) else chosen
        yield X.scatter(np.zeros(len(at), dtype=np.int32), [np.repeat(digest[chosen], size).astype(np.int64), key[at], np.repeat(weight, size).astype(np.int32)], _GROUP)

    return X.mapped(X.deal(X.mapped(docs.select("key", "text"), find, X.BLOBS), parts), meet, X.BLOBS)


def _rows(blobs: DataFrame, kind: int, types: tuple[str, ...], schema: str) -> DataFrame:
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for blob in b.column("blob").to_pylist():
                columns = X.unpack(blob, types)
                for at in range(0, len(columns[0]), 50_000):
                    yield pa.record_batch([pa.array(c[at : at + 50_000]) for c in columns], names=names)

    return X.mapped(blobs.where(F.col("kind") == kind), run, schema)


def _marks(keys: DataFrame) -> np.ndarray:
    """A bit for each remainder that some key leaves: 2 MB, whatever the number of keys."""
    bit = F.pmod("key", F.lit(MARKS))
    rows = keys.groupBy(F.shiftright(bit, 5).alias("word")).agg(F.bit_or(F.expr(f"shiftleft(1L, int(pmod(key, {MARKS}L) & 31))")).alias("bits")).toArrow()
    out = np.zeros(MARKS >> 5, dtype=np.uint32)
    out[rows.column("word").to_numpy()] = rows.column("bits").to_numpy().astype(np.uint32)
    return out


def _sifted(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """rows without most of those whose key isn't among keys, so that they don't reach a shuffle.

    Marks are of fixed size: they spare less the more keys there are, and a join decides in any case.
    """
    marks = rows.sparkSession.sparkContext.broadcast(_marks(keys))

    def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            bit = b.column("key").to_numpy() % MARKS
            yield b.filter(pa.array((marks.value[bit >> 5] >> (bit & 31).astype(np.uint32)) & 1 == 1))

    return X.mapped(rows, sift, rows.schema)


def _sketches(h: np.ndarray, sizes: np.ndarray) -> list[bytes]:
    """Of each set a bit for each remainder of its elements' hashes, set if an odd number of elements leave it.

    An element more or less turns one bit, so that two sets differ in at least as many elements as sketches of one width
    do in bits. Widths grow with the set, and parity doesn't fill up: unlike sets of any size have unlike sketches. They
    are powers of two, so that the two halves of a sketch, added bit by bit, are the sketch of half the width.
    """
    least = np.maximum(BITS_EACH * sizes.astype(np.int64), LEAST_BITS)
    width = np.int64(1) << np.ceil(np.log2(least)).astype(np.int64)
    first = np.r_[0, np.cumsum(width)]
    bit = (mix(h + U64(13)) & np.repeat(width - 1, sizes).astype(np.uint64)).astype(np.int64) + np.repeat(first[:-1], sizes)
    packed = np.packbits((np.bincount(bit, minlength=int(first[-1])) & 1).astype(np.uint8)).tobytes()
    return [packed[i >> 3 : j >> 3] for i, j in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]


def _unlike(x: bytes, y: bytes) -> int:
    """In how many bits two sketches differ, in the width of the narrower."""
    if len(x) < len(y):
        x, y = y, x
    wide = int.from_bytes(x, "little")
    for half in (4 * len(x) >> i for i in range((len(x) // len(y)).bit_length() - 1)):
        wide = (wide >> half) ^ (wide & ((1 << half) - 1))
    return (wide ^ int.from_bytes(y, "little")).bit_count()


def _sets_of(docs: DataFrame, keys: DataFrame, width: int) -> DataFrame:
    """(key, elements, bits) of the documents named. Rows of one key hold one text; one of them is read."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows, data, offsets in chunks(b, "text"):
                _, h, sizes = shingle_sets(data, offsets, width)
                elements = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), pa.array(h.view(np.int64)))
                yield pa.record_batch([b.column("key")[rows], elements, pa.array(_sketches(h, sizes), type=pa.binary())], names=["key", "elements", "bits"])

    some = _sifted(docs.select("key", "text"), keys).join(keys.hint("shuffle_hash"), "key", "left_semi")
    return X.mapped(some.dropDuplicates(["key"]), run, "key long, elements array<long>, bits binary")


def _likely(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs (a, b) that sketches don't rule out."""
    sets = _sifted(sets.select("key", F.size("elements").alias("n"), "bits"), pairs.select(F.explode(F.array("a", "b")).alias("key")))
    of = lambda c: sets.select(F.col("key").alias(c), F.col("n").alias(f"n_{c}"), F.col("bits").alias(f"bits_{c}"))

    def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            unlike = np.array([_unlike(x, y) for x, y in zip(b.column("bits_a").to_pylist(), b.column("bits_b").to_pylist(), strict=True)], dtype=np.int64)
            both = b.column("n_a").to_numpy().astype(np.int64) + b.column("n_b").to_numpy()
            yield b.select(["a", "b"]).filter(pa.array(unlike * (100 + percent) <= both * (100 - percent)))

    return X.mapped(pairs.join(of("b"), "b").join(of("a"), "a"), sift, "a long, b long")


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs (a, b) whose sets are similar enough. Sets go whole only where their sketches may be of such."""
    pairs = X.stored(_likely(pairs, sets, percent))
    sets = _sifted(sets.select("key", "elements"), pairs.select(F.explode(F.array("a", "b")).alias("key")))
    left = sets.select(F.col("key").alias("a"), F.col("elements").alias("x"))
    right = sets.select(F.col("key").alias("b"), F.col("elements").alias("y"))
    both = F.size(F.array_intersect("x", "y"))
    return pairs.join(right, "b").join(left, "a").where(100 * both >= percent * (F.size("x") + F.size("y") - both)).select("a", "b")


def _ordered(a: str, b: str) -> list[Column]:
    """Two nodes as a, b in the order of their hashes."""
    swap = F.struct(F.xxhash64(a), a) > F.struct(F.xxhash64(b), b)
    return [F.when(swap, F.col(b)).otherwise(F.col(a)).alias("a"), F.when(swap, F.col(a)).otherwise(F.col(b)).alias("b")]


def components(edges: DataFrame) -> DataFrame:
    """(node, label): the least node that edges (a, b) connect each node with.

    In rounds, every node goes over to its neighbour of least hash, if that is less than its own; edges follow, and
    those within a node and repeated ones vanish, so that each round joins fewer. With the last edge, all nodes of a
    component have come to one. Rounds are written and read again: a checkpoint keeps the planner's size estimates,
    whose product over the joins of all rounds outgrows the driver. Once no more than TAIL_EDGES are left, whatever their
    number was, one task settles them. Nodes without edges are left out.
    """
    edges = X.stored(edges.where("a <> b").select(*_ordered("a", "b")).distinct())
    places = None
    while True:
        if edges.count() <= TAIL_EDGES:
            moves = X.mapped(edges.coalesce(1), _settle, "node long, to long")
            places = moves.withColumnRenamed("to", "place") if places is None else _moved(places, moves)
            places = X.stored(places)
            break
        ends = edges.select(F.col("b").alias("node"), F.col("a").alias("to")).unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("to")))
        moves = X.stored(ends.groupBy("node").agg(F.min(F.struct(F.xxhash64("to").alias("h"), "to")).alias("least")).select("node", F.col("least.to").alias("to")))
        if places is None:
            places = moves.select("node", F.col("to").alias("place"))
        else:
            places = X.stored(_moved(places, moves))
        for c in ("a", "b"):
            edges = edges.join(moves.select(F.col("node").alias(c), F.col("to").alias(f"{c}_to")), c)
        edges = X.stored(edges.where("a_to <> b_to").select(*_ordered("a_to", "b_to")).distinct())
    return places.join(places.groupBy("place").agg(F.min("node").alias("label")), "place").select("node", "label")


def _moved(places: DataFrame, moves: DataFrame) -> DataFrame:
    """places (node, place) after the nodes that are places went over: moves (node, to)."""
    return places.join(moves.withColumnRenamed("node", "place"), "place", "left").select("node", F.coalesce("to", "place").alias("place"))


def _settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, to) of all nodes of edges (a, b): the least node connected with each. No more edges than TAIL_EDGES."""
    found = list(batches)
    if not sum(b.num_rows for b in found):
        return
    a, b = (np.concatenate([x.column(c).to_numpy() for x in found]) for c in ("a", "b"))
    nodes, at = np.unique(np.r_[a, b], return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        u, v = root[x], root[y]
        apart = u != v
        if not apart.any():
            break
        np.minimum.at(root, np.maximum(u, v)[apart], np.minimum(u, v)[apart])
        while (root[root] != root).any():
            root = root[root]
    yield pa.record_batch([pa.array(nodes), pa.array(nodes[root])], names=["node", "to"])


def _relabel(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Labels after more edges between nodes."""
    of = lambda c: labels.select(F.col("node").alias(c), F.col("label").alias(f"{c}_label"))
    short = edges.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("a_label", "a").alias("a"), F.coalesce("b_label", "b").alias("b"))
    new = components(short)
    old = labels.join(new.select(F.col("node").alias("label"), F.col("label").alias("up")), "label", "left").select("node", F.coalesce("up", "label").alias("label"))
    return X.stored(old.unionByName(new.join(labels.select("node"), "node", "left_anti")))


def _linked(groups: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(node, label) of all sets that links connect, from groups (group, key, weight, degree, n)."""
    empty = groups.sparkSession.createDataFrame([], "node long, label long")
    tried = groups.sparkSession.createDataFrame([], "a long, b long")
    labels = empty

    def divided() -> DataFrame:
        """Members of groups with more than one label, with label and the group's hub."""
        known = groups.join(labels.withColumnRenamed("node", "key"), "key", "left").withColumn("label", F.coalesce("label", "key"))
        split = known.groupBy("group").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.max(F.struct("degree", (-F.col("key")).alias("late"), "key", "label", "n")).alias("hub"))
        return known.join(split.where("lo <> hi").select("group", "hub"), "group")

    near = 100 * F.least("n", "hub.n") >= percent * F.greatest("n", "hub.n")
    for _ in range(HUB_ROUNDS):
        votes = divided().where(near & (F.col("label") != F.col("hub.label"))).groupBy("key", F.col("hub.key").alias("other")).agg(F.sum("weight").alias("votes"))
        votes = votes.select("key", "other", "votes", F.least("key", "other").alias("a"), F.greatest("key", "other").alias("b")).join(tried, ["a", "b"], "left_anti")
        picked = votes.groupBy("key").agg(F.max(F.struct("votes", (-F.col("other")).alias("late"), "other")).alias("best"))
        fresh = X.stored(picked.select(F.least("key", "best.other").alias("a"), F.greatest("key", "best.other").alias("b")).distinct())
        if not fresh.limit(1).count():
            break
        links = X.stored(_verified(fresh, sets, percent))
        tried = tried.unionByName(fresh)
        if links.limit(1).count():
            labels = _relabel(labels, links)
    # what is still divided: families of sets that share groups, each compared within, block by block
    known = X.stored(_families(divided()))
    if not known.limit(1).count():
        return labels
    placed = X.stored(_placed(known))
    near = X.stored(_packed(placed.join(sets.select("key", "bits"), "key")).applyInArrow(lambda table: _each(table, _near_by_sketch, percent), "a long, b long").distinct())
    if not near.limit(1).count():
        return labels
    named = X.stored(components(near).select(F.col("node").alias("key"), F.col("label").alias("family")).join(known.select("key", "label", "n").distinct(), "key"))
    placed = X.stored(_placed(named, elements=ELEMENTS))
    whole = _sifted(sets.select("key", "elements"), named.select("key"))
    links = X.stored(placed.select("key", "family", "x", "y").join(whole, "key").groupBy("family", "x", "y").applyInArrow(lambda table: _block_links(table, percent), "a long, b long").distinct())
    return _relabel(labels, links) if links.limit(1).count() else labels


def _families(divided: DataFrame) -> DataFrame:
    """(key, family, label, n) of divided groups, those with one hub a family.

    Whatever hangs together by shared groups would be less rows, but grows into one family of most sets.
    """
    return divided.select("key", F.col("hub.key").alias("family"), "label", "n").distinct()


def _packed(placed: DataFrame):
    """placed grouped so that small families share a call; a pair of blocks stays together."""
    packs = max(1, placed.count() // PACK)
    return placed.withColumn("pack", F.pmod(F.xxhash64("family", "x", "y"), F.lit(packs))).groupBy("pack")


def _each(table: pa.Table, compare, percent: int) -> pa.Table:
    """compare on every pair of blocks in a table of several."""
    table = table.sort_by([(c, "ascending") for c in ("family", "x", "y")])
    place = [table.column(c).to_numpy() for c in ("family", "x", "y")]
    new = np.flatnonzero(np.r_[True, np.logical_or.reduce([c[1:] != c[:-1] for c in place])])
    return pa.concat_tables([compare(table.slice(a, b - a), percent) for a, b in zip(new, np.r_[new[1:], len(table)], strict=True)])


def _placed(families: DataFrame, block: int = BLOCK, elements: int = 0) -> DataFrame:
    """(key, family, label, n, x, y): where the sets of families (key, family, label, n) are compared.

    Blocks hold about as many sets as block says, and no more elements than elements says, if it does, unless in one set.

    The component with most members in a family needs no comparison within. Its members meet the others of the family,
    those with any other label, in pairs of a block of either; others meet others in pairs of blocks of theirs, and
    within a block beside the first block of members. Work on a family grows with its size times its others, not with
    the square of its size.
    """
    n = families.groupBy("family", "label").agg(F.count("*").alias("c"), F.sum("n").alias("e"))
    main = n.groupBy("family").agg(F.max(F.struct("c", (-F.col("label")).alias("late"), "e")).alias("most"), F.sum("c").alias("all_c"), F.sum("e").alias("all_e"))
    blocks = lambda c, e: F.greatest(F.ceil(c / block), F.ceil(e / elements) if elements else F.lit(1), F.lit(1)).cast("int")
    main = main.select(
        "family", (-F.col("most.late")).alias("main"), blocks(F.col("most.c"), F.col("most.e")).alias("mains"),
        blocks(F.col("all_c") - F.col("most.c"), F.col("all_e") - F.col("most.e")).alias("others"),
    )
    own = families.join(main, "family").withColumn("is_main", F.col("label") == F.col("main"))
    own = own.withColumn("own", F.pmod(F.xxhash64("key"), F.when(F.col("is_main"), F.col("mains")).otherwise(F.col("others"))).cast("int"))
    # blocks of members are numbered down from -1, blocks of others up from 0
    meets = F.when(F.col("is_main"), F.sequence(F.lit(0), F.col("others") - 1)).otherwise(F.array_remove(F.sequence(-F.col("mains"), F.col("others") - 1), F.col("own")))
    own = own.withColumn("own", F.when(F.col("is_main"), -1 - F.col("own")).otherwise(F.col("own"))).withColumn("other", F.explode(meets))
    return own.select("key", "family", "label", "n", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"))


def _near_by_sketch(table: pa.Table, percent: int) -> pa.Table:
    """Sets of a pair of blocks that may be linked, though of different components so far, as stars over a component each.

    Two sets differ in at least as many elements as their sketches do in bits. Where that is more than linked sets of
    their sizes can differ in, they aren't linked. A sketch is a small part of a set, and what it leaves decides which
    sets are compared whole. Sketches of one width are compared with those of their width and above, folded to theirs.
    """
    table = table.combine_chunks()
    keys, label, sizes = (table.column(c).to_numpy() for c in ("key", "label", "n"))
    sizes = sizes.astype(np.int64)
    sketch = table.column("bits").to_pylist()
    width = np.array([len(x) for x in sketch])
    linked = np.zeros((len(keys), len(keys)), dtype=bool)
    widths = np.unique(width)
    rows = {w: np.flatnonzero(width == w) for w in widths}
    for i, w in enumerate(widths):
        own = rows[w]
        x = np.frombuffer(b"".join(sketch[k] for k in own), dtype=np.uint8).reshape(len(own), w)
        for v in widths[i:]:
            other = rows[v]
            if 100 * sizes[own].max() < percent * sizes[other].min():
                continue
            y = x if v == w else np.bitwise_xor.reduce(np.frombuffer(b"".join(sketch[k] for k in other), dtype=np.uint8).reshape(len(other), v // w, w), axis=1)
            common = np.zeros((len(own), len(other)), dtype=np.float32)
            for at in range(0, w, STRIP // 8):
                left, right = (np.unpackbits(z[:, at : at + STRIP // 8], axis=1).astype(np.float32) for z in (x, y))
                common += left @ right.T
            held = np.bitwise_count(x).sum(axis=1, dtype=np.int64), np.bitwise_count(y).sum(axis=1, dtype=np.int64)
            for k, r in enumerate(own):
                apart = held[0][k] + held[1] - 2 * common[k].astype(np.int64)
                linked[r, other] = (apart * (100 + percent) <= (sizes[r] + sizes[other]) * (100 - percent)) & (label[r] != label[other])
    return _stars(keys, linked | linked.T)


def _block_links(table: pa.Table, percent: int) -> pa.Table:
    """Links among the sets of a pair of blocks, as pairs of a set and the least of its component here: no more than sets.

    Common elements are counted by products of 0/1 matrices over the frequent ones, some thousand columns at a time, and
    pair by pair over those that few sets hold.
    """
    table = table.combine_chunks()
    keys = table.column("key").to_numpy()
    lists = table.column("elements").combine_chunks()
    flat, bounds = lists.flatten().to_numpy(), lists.offsets.to_numpy() - lists.offsets[0].as_py()
    sizes = np.diff(bounds)
    _, element, times = np.unique(flat, return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(len(keys)), sizes)
    n = len(keys)
    common = np.zeros((n, n), dtype=np.float32)
    rare = (times > 1) & (times <= 32)
    at = np.flatnonzero(rare[element])
    at = at[np.argsort(element[at], kind="stable")]
    own, holder = element[at], row[at]
    for step in range(1, 32):
        same = np.flatnonzero(own[step:] == own[:-step])
        if not len(same):
            break
        cell, met = np.unique(holder[same] * n + holder[same + step], return_counts=True)
        common.reshape(-1)[cell] += met
    for i in range(n):
        common[i, i:] += common[i:, i]
        common[i:, i] = common[i, i:]
    frequent = times > 32
    at = np.flatnonzero(frequent[element])
    number = np.cumsum(frequent) - 1
    at = at[np.argsort(element[at], kind="stable")]
    own, holder = number[element[at]], row[at]
    for lo in range(0, int(frequent.sum()), STRIP):
        i, j = np.searchsorted(own, (lo, lo + STRIP))
        part = np.zeros((n, STRIP), dtype=np.float32)
        part[holder[i:j], own[i:j] - lo] = 1
        common += part @ part.T
    np.fill_diagonal(common, sizes)
    linked = np.empty((n, n), dtype=bool)
    for i in range(n):
        linked[i] = 100 * common[i].astype(np.int64) >= percent * (sizes[i] + sizes - common[i].astype(np.int64))
    del common
    return _stars(keys, linked)


def _stars(keys: np.ndarray, linked: np.ndarray) -> pa.Table:
    """(a, b): each key with the least of its component, if that is another."""
    n = len(keys)
    order = np.argsort(keys)
    label = np.empty(n, dtype=np.int64)
    label[order] = np.arange(n)
    while True:
        new = np.array([label[linked[i]].min(initial=label[i]) for i in range(n)], dtype=np.int64)
        if (new == label).all():
            break
        label = new
    least = keys[order][label]
    apart = keys != least
    return pa.table({"a": pa.array(keys[apart], type=pa.int64()), "b": pa.array(least[apart], type=pa.int64())})


def link(docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row for each input row: the id, n_shingles, component_id.

    The set of a text holds its distinct width-word shingles (words: runs of anything but space and control characters
    9 to 13, A-Z lower-cased); of a text of fewer words, all words as one shingle; of a null or blank text, nothing. Sets
    are linked when 100 * common >= percent * united, empty ones with nothing. component_id is the least id reachable
    by links, own id included. Rows that repeat an id and text are one document; see exchange.keyed for null ids. Other
    columns are left out. Elements are 64-bit hashes, as they are throughout.
    """
    rows = X.keyed(docs, id_col, text_col)
    result = _components_of(rows, width, percent)
    ids = rows.select("key", "id")
    names = ids.dropDuplicates(["key"]).select(F.col("key").alias("component"), F.col("id").alias("component_id"))
    kind = docs.schema[id_col].dataType
    return ids.join(result, "key").join(names, "component").select(F.col("id").cast(kind).alias(id_col), "n_shingles", F.col("component_id").cast(kind).alias("component_id"))


def representatives(docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input rows, whole, that stay if one document of each component does: that of least id (null ids last).

    Of rows that repeat an id and text one stays, of documents without words every one.
    """
    kept = [f"_keep_{i}" for i in range(len(docs.columns))]
    rows = X.keyed(docs.toDF(*kept).select("*", F.col(kept[docs.columns.index(id_col)]).alias("_id"), F.col(kept[docs.columns.index(text_col)]).alias("_text")), "_id", "_text", kept)
    result = _components_of(rows, width, percent)
    gone = result.where("key <> component").select("key")
    stay = rows.join(gone.hint("shuffle_hash"), "key", "left_anti").dropDuplicates(["key"])
    return stay.select(*(F.col(k).alias(c) for k, c in zip(kept, docs.columns, strict=True)))


def _components_of(rows: DataFrame, width: int, percent: int) -> DataFrame:
    """(key, n_shingles, component): a row a key of keyed rows, component the least key that links reach."""
    X.use_checkpoints(rows.sparkSession)
    parts = X.partitions(rows.sparkSession)
    found = _candidates(rows, width, percent, parts).checkpoint()
    least = _rows(found, _META, ("i8", "i4", "i8"), "key long, n int, rep long")
    others = _rows(found, _COPY, ("i8", "i4", "i8"), "key long, n int, near long")
    others = others.join(least.select(F.col("key").alias("near"), "rep"), "near").select("key", "n", "rep")
    meta = X.stored(least.unionByName(others).dropDuplicates(["key"]))
    copies = meta.where("key <> rep").select("key", "rep")
    groups = _rows(found, _GROUP, ("i8", "i8", "i4"), "group long, key long, weight int")
    groups = groups.join(copies, "key", "left").withColumn("key", F.coalesce("rep", "key")).groupBy("group", "key").agg(F.sum("weight").alias("weight"))
    degrees = groups.groupBy("key").agg(F.sum("weight").alias("degree"))
    groups = X.stored(groups.join(degrees, "key").join(meta.select("key", "n"), "key"))
    sets = _sets_of(rows, groups.select("key").distinct(), width).checkpoint()
    labels = _linked(groups, sets, percent)
    return meta.join(labels.select(F.col("node").alias("rep"), "label"), "rep", "left").select("key", F.col("n").cast("long").alias("n_shingles"), F.coalesce("label", "rep").alias("component"))
