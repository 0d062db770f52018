"""Benchmark decontamination: an FM-index per shard of the corpus, searched backwards for every test phrase.

The phrases (windows of `width` words of the items) are known before the corpus is read. A shard is a few megabytes of
whole documents. Its words become numbers of the phrase vocabulary; stretches of vocabulary words too short for the
shortest phrase can't hold one and are left out. Over the remaining stretches the shard builds a suffix array, the
Burrows-Wheeler transform, a wavelet matrix for rank queries, and a sample of suffix positions. All phrases step
backwards through the ranks together; their occurrences are located by walking to the next sampled position, and the
word spans are merged. Nothing is shuffled: a document is judged in the task that reads it.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from lockscope.llm import exchange as X
from lockscope.llm.textbytes import ALNUM, Words, chunks, covered

WIDTH = 13
SHARD_BYTES = 2 << 20
BLOCK_WORDS = 2_000_000


@dataclass
class Phrases:
    """Distinct windows of a block of items. vocabulary: sorted word hashes; word w has number position + 1."""

    vocabulary: np.ndarray
    words: np.ndarray  # (phrase, width), right-aligned, 0 before the phrase
    length: np.ndarray
    items: list[list[str]]  # item ids of each phrase

    @property
    def shortest(self) -> int:
        return int(self.length.min()) if len(self.length) else 0


def compile_phrases(items: list[tuple[str, str | None]], width: int) -> Phrases:
    batch = pa.record_batch([pa.array([t for _, t in items], type=pa.string())], names=["text"])
    seen: dict[tuple[int, ...], set[str]] = {}
    for rows, data, offsets in chunks(batch, "text"):
        words = Words(data, offsets, ALNUM, lower=True)
        for r, (item, _) in enumerate(items[rows]):
            own = words.hash[words.row_first[r] : words.row_first[r + 1]].tolist()
            n = min(width, len(own))
            for p in range(len(own) - n + 1) if n else ():
                seen.setdefault(tuple(own[p : p + n]), set()).add(item)
    phrases = list(seen)
    vocabulary = np.unique(np.array([h for p in phrases for h in p], dtype=np.uint64))
    table = np.zeros((len(phrases), width), dtype=np.int64)
    for i, p in enumerate(phrases):
        table[i, width - len(p) :] = np.searchsorted(vocabulary, np.array(p, dtype=np.uint64)) + 1
    return Phrases(vocabulary, table, np.array([len(p) for p in phrases], dtype=np.int64), [sorted(v) for v in seen.values()])


class WaveletMatrix:
    """Rank of any symbol in any prefix of a sequence, one bit vector with running counts for each bit of a symbol."""

    def __init__(self, sequence: np.ndarray, sigma: int):
        self.bits = max(1, int(sigma - 1).bit_length())
        self.ones: list[np.ndarray] = []
        self.zeros: list[int] = []
        for b in reversed(range(self.bits)):
            bit = (sequence >> b) & 1
            self.ones.append(np.r_[0, np.cumsum(bit)])
            self.zeros.append(int(len(bit) - bit.sum()))
            sequence = np.concatenate([sequence[bit == 0], sequence[bit == 1]])

    def rank(self, symbol: np.ndarray, end: np.ndarray) -> np.ndarray:
        """How many times symbol stands in the first end places."""
        begin = np.zeros_like(end)
        for level, b in enumerate(reversed(range(self.bits))):
            one = ((symbol >> b) & 1).astype(bool)
            ones = self.ones[level]
            p, q = ones[begin], ones[end]
            begin = np.where(one, self.zeros[level] + p, begin - p)
            end = np.where(one, self.zeros[level] + q, end - q)
        return end - begin


class ShardIndex:
    """FM-index of stretches of symbols 1..sigma-1. Each stretch ends with 0; such ends differ and sort by place."""

    SAMPLE = 8

    def __init__(self, text: np.ndarray, sigma: int):
        n = len(text)
        end = text == 0
        rank = np.where(end, np.cumsum(end) - 1, text + int(end.sum()))
        rank = np.unique(rank, return_inverse=True)[1].astype(np.int64)
        step = 1
        while step < n and int(rank.max()) < n - 1:
            tail = np.zeros(n, dtype=np.int64)
            tail[: n - step] = rank[step:] + 1
            rank = np.unique(rank * (n + 1) + tail, return_inverse=True)[1].astype(np.int64)
            step *= 2
        suffix = np.empty(n, dtype=np.int64)
        suffix[rank] = np.arange(n)
        self.bwt = text[suffix - 1]
        self.first = np.r_[0, np.cumsum(np.bincount(text, minlength=sigma))]
        self.ranks = WaveletMatrix(self.bwt, sigma)
        begins = np.r_[True, end[:-1]]
        self.marked = begins[suffix] | (suffix % self.SAMPLE == 0)
        self.sampled = np.cumsum(self.marked) - 1
        self.samples = suffix[self.marked]
        self.n = n

    def search(self, phrases: Phrases) -> tuple[np.ndarray, np.ndarray]:
        """Suffix-array ranges [lo, hi) of every phrase."""
        lo = np.zeros(len(phrases.length), dtype=np.int64)
        hi = np.full(len(phrases.length), self.n, dtype=np.int64)
        width = phrases.words.shape[1]
        live = np.arange(len(lo))
        for back in range(width):
            live = live[(phrases.length[live] > back) & (lo[live] < hi[live])]
            if not len(live):
                break
            symbol = phrases.words[live, width - 1 - back]
            both = self.ranks.rank(np.r_[symbol, symbol], np.r_[lo[live], hi[live]])
            lo[live] = self.first[symbol] + both[: len(live)]
            hi[live] = self.first[symbol] + both[len(live) :]
        return lo, hi

    def locate(self, places: np.ndarray) -> np.ndarray:
        """Text positions of suffix-array places."""
        steps = np.zeros(len(places), dtype=np.int64)
        places = places.copy()
        walk = np.flatnonzero(~self.marked[places])
        while len(walk):
            at = places[walk]
            symbol = self.bwt[at]
            places[walk] = self.first[symbol] + self.ranks.rank(symbol, at)
            steps[walk] += 1
            walk = walk[~self.marked[places[walk]]]
        return self.samples[self.sampled[places]] + steps


def find_phrases(words: Words, phrases: Phrases) -> tuple[np.ndarray, np.ndarray]:
    """(first word, phrase) of every occurrence among the words of a shard."""
    none = np.zeros(0, dtype=np.int64)
    if not len(phrases.length) or not len(words.hash):
        return none, none
    place = np.minimum(np.searchsorted(phrases.vocabulary, words.hash), len(phrases.vocabulary) - 1)
    number = np.where(phrases.vocabulary[place] == words.hash, place + 1, 0)
    known = number > 0
    edge = np.ones(len(known), dtype=bool)
    edge[1:] = ~known[:-1] | (words.row[1:] != words.row[:-1])
    begin = np.flatnonzero(known & edge)
    stop = np.flatnonzero(known & np.r_[edge[1:] | ~known[1:], True]) + 1
    keep = stop - begin >= phrases.shortest
    begin, size = begin[keep], (stop - begin)[keep]
    if not len(begin):
        return none, none
    total = int(size.sum())
    at = np.repeat(begin - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(total)
    shift = np.repeat(np.arange(len(size)), size)
    text = np.zeros(total + len(size), dtype=np.int64)
    text[np.arange(total) + shift] = number[at]
    source = np.zeros(len(text), dtype=np.int64)
    source[np.arange(total) + shift] = at
    index = ShardIndex(text, len(phrases.vocabulary) + 1)
    lo, hi = index.search(phrases)
    found = np.flatnonzero(hi > lo)
    count = (hi - lo)[found]
    if not len(found):
        return none, none
    places = np.repeat(lo[found] - np.r_[0, np.cumsum(count)[:-1]], count) + np.arange(int(count.sum()))
    return source[index.locate(places)], np.repeat(found, count)


def _scan(batches: Iterator[pa.RecordBatch], phrases: Phrases) -> Iterator[tuple[pa.RecordBatch, slice, Words, np.ndarray, list[set[str]]]]:
    """For each shard: its batch and rows, its words, which of them are hit, the items met by each row."""
    for b in batches:
        for rows, data, offsets in chunks(b, "text", SHARD_BYTES):
            words = Words(data, offsets, ALNUM, lower=True)
            at, phrase = find_phrases(words, phrases)
            hit = covered(at, phrases.length[phrase], len(words.hash))
            met: list[set[str]] = [set() for _ in range(len(offsets) - 1)]
            pairs = np.unique(words.row[at] * (len(phrases.length) + 1) + phrase) if len(at) else at
            for x in pairs.tolist():
                met[x // (len(phrases.length) + 1)].update(phrases.items[x % (len(phrases.length) + 1)])
            yield b, rows, words, hit, met


def item_blocks(items: DataFrame, id_col: str, text_col: str, width: int, block_words: int) -> list:
    """Compiled phrases of the benchmark, in blocks of about block_words words at most: what a task holds at once."""
    rows = items.select(F.col(id_col).cast("string").alias("item"), F.col(text_col).cast("string").alias("text")).where("item is not null")
    size = rows.agg(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("n")).first()["n"]
    blocks = 1 + size // (4 * block_words)
    return [
        compile_phrases([tuple(r) for r in rows.where(F.pmod(F.xxhash64("item"), F.lit(blocks)) == k).collect()], width)
        for k in range(blocks)
    ]


def measure(docs: DataFrame, items: DataFrame, width: int = WIDTH, block_words: int = BLOCK_WORDS, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", with_spans: bool = False, keep: list[str] | None = None) -> DataFrame:
    """Words of every document covered by an occurrence of a phrase of some item.

    Words are runs of letters, digits and non-ASCII characters after lower-casing A-Z. Returns a row for each input row:
    the id, n_words, n_hit, n_items, items_sha256, contaminated (n_hit > 0 and 20 * n_hit >= n_words), and, if
    with_spans, spans: the merged hit spans as (start, end) in words. A null or wordless text has zeros. Items without
    words or id take no part; an id that several items share is one item. keep: input columns to carry along, as
    _keep_<name>; others are left out, so names can't clash. Each row is judged by its own text, whatever its id. A text
    longer than a shard is a shard of its own. A benchmark of more than block_words words is taken in several passes over the corpus, each with a bounded
    block, whose word spans are then united for each document.
    """
    blocks = item_blocks(items, item_col, item_text_col, width, block_words)
    kind = docs.schema[id_col].dataType
    keep = keep or []
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), *(F.col(c).alias(f"_keep_{c}") for c in keep))
    kept = [f"_keep_{c}" for c in keep]
    schema = f"`{id_col}` {kind.simpleString()}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean" + (", spans array<struct<start:int,end:int>>" if with_spans else "")
    schema += "".join(f", `_keep_{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    if len(blocks) > 1:
        return _in_passes(rows, blocks, id_col, kind, schema, with_spans, kept)
    shared = docs.sparkSession.sparkContext.broadcast(blocks[0])
    id_type = to_arrow_type(kind)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b, part, words, hit, met in _scan(batches, shared.value):
            sums = np.r_[0, np.cumsum(hit)]
            n_hit = sums[words.row_first[1:]] - sums[words.row_first[:-1]]
            yield _result(b.column("id")[part].cast(id_type), words.counts, n_hit, met, _hit_spans(words, hit) if with_spans else None, id_col, {c: b.column(c)[part] for c in kept})

    return X.mapped(rows, judge, schema)


def _hit_spans(words: Words, hit: np.ndarray) -> list[list[dict]]:
    out: list[list[dict]] = [[] for _ in words.counts]
    edge = np.ones(len(hit) + 1, dtype=bool)
    edge[1:-1] = words.row[1:] != words.row[:-1]
    begin = np.flatnonzero(hit & (edge[:-1] | ~np.r_[False, hit[:-1]]))
    stop = np.flatnonzero(hit & (edge[1:] | ~np.r_[hit[1:], False])) + 1
    for s, e in zip(begin.tolist(), stop.tolist(), strict=True):
        r = int(words.row[s])
        first = int(words.row_first[r])
        out[r].append({"start": s - first, "end": e - first})
    return out


def _result(ids: pa.Array, n_words: np.ndarray, n_hit: np.ndarray, met: list, spans: list | None, id_col: str, kept: dict[str, pa.Array]) -> pa.RecordBatch:
    columns = [
        ids, pa.array(n_words, type=pa.int64()), pa.array(n_hit, type=pa.int64()), pa.array([len(m) for m in met], type=pa.int64()),
        pa.array([hashlib.sha256(",".join(sorted(m)).encode()).hexdigest() for m in met], type=pa.string()),
        pa.array((n_hit > 0) & (20 * n_hit >= n_words)),
    ]
    names = [id_col, "n_words", "n_hit", "n_items", "items_sha256", "contaminated"]
    if spans is not None:
        columns.append(pa.array(spans, type=pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))))
        names.append("spans")
    return pa.record_batch([*columns, *kept.values()], names=[*names, *kept])


def _in_passes(rows: DataFrame, blocks: list[Phrases], id_col: str, kind, schema: str, with_spans: bool, kept: list[str]) -> DataFrame:
    keyed = X.keyed(rows, "id", "text", kept)
    found = None
    for block in blocks:
        shared = rows.sparkSession.sparkContext.broadcast(block)

        def hits(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b, part, words, hit, met in _scan(batches, shared.value):
                keys = b.column("key")[part].to_pylist()
                spans = _hit_spans(words, hit)
                some = [i for i, m in enumerate(met) if m]
                yield pa.record_batch([pa.array([keys[i] for i in some], type=pa.int64()), pa.array([spans[i] for i in some], type=pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))), pa.array([sorted(met[i]) for i in some], type=pa.list_(pa.string()))], names=["key", "spans", "items"])

        one = X.mapped(keyed.select("key", "text"), hits, "key long, spans array<struct<start:int,end:int>>, items array<string>").dropDuplicates(["key"])
        found = one if found is None else found.unionByName(one)
    found = found.groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))
    id_type = to_arrow_type(kind)

    def unite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            spans_all, items_all = b.column("spans").to_pylist(), b.column("items").to_pylist()
            for part, data, offsets in chunks(b, "text", SHARD_BYTES):
                words = Words(data, offsets, ALNUM, lower=True)
                spans = spans_all[part]
                starts = np.array([s["start"] + words.row_first[r] for r, x in enumerate(spans) for s in x or ()], dtype=np.int64)
                size = np.array([s["end"] - s["start"] for x in spans for s in x or ()], dtype=np.int64)
                hit = covered(starts, size, len(words.hash))
                sums = np.r_[0, np.cumsum(hit)]
                n_hit = sums[words.row_first[1:]] - sums[words.row_first[:-1]]
                yield _result(b.column("id")[part].cast(id_type), words.counts, n_hit, [x or [] for x in items_all[part]], _hit_spans(words, hit) if with_spans else None, id_col, {c: b.column(c)[part] for c in kept})

    return X.mapped(keyed.join(found, "key", "left").select("id", "text", "spans", "items", *kept), unite, schema)
