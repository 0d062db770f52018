"""Word-window deduplication by level-wise doubling.

A window of `width` words can repeat only if every shorter window inside it repeats. So lengths are taken in levels of
start, 2 * start, 4 * start, ... and width at last, and a level looks only at what repeated at the one before:

1. First level: one `start`-word gram for each window, the leftmost least hash in it, is filed by hash. Grams that occur
   in one document only end all windows over them. Stretches of windows around one gram that are copies of each other
   as a whole are settled here: the least document keeps them.
2. Grams with several different stretches ask for the words of those, and the higher levels run over them: windows that
   repeat at one length are extended to twice that length, until the width is reached or nothing survives.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from lockscope.llm import exchange as X
from lockscope.llm.textbytes import U64, RangeHash, Words, chunks, leftmost_minimum, mix

WIDTH = 13
START = 4
FLUSH_BYTES = 48 << 20
_GRAMS = ("u8", "u4", "i8", "i4", "u2")  # gram hash, stretch hash, key, first window, windows - 1
_SPANS = ("i8", "i4", "i4")
_ASKED, _REMOVED = 0, 1


def levels(start: int, width: int) -> list[int]:
    out = [start]
    while out[-1] < width:
        out.append(min(2 * out[-1], width))
    return out


def _grams(words: Words, keys: np.ndarray, width: int, start: int) -> list[np.ndarray]:
    n = len(words.hash) - width + 1
    if n <= 0:
        return [np.zeros(0, dtype=t) for t in _GRAMS]
    sums = RangeHash(words.hash)
    gram = mix(sums.fixed(start))
    owner = leftmost_minimum(gram, width - start + 1)
    inside = words.windows(width)[:n]
    change = np.ones(n, dtype=bool)
    change[1:] = (owner[1:] != owner[:-1]) | (words.row[1:n] != words.row[: n - 1])
    lo = np.flatnonzero(change & inside)
    stop = np.flatnonzero(np.r_[(change | ~inside)[1:], True] & inside)
    at = owner[lo]
    body = mix(sums.raw(lo, stop + width) ^ (at - lo).astype(np.uint64))
    row = words.row[lo]
    return [gram[at], (body >> U64(32)).astype(np.uint32), keys[row], (lo - words.row_first[row]).astype(np.int32), (stop - lo).astype(np.uint16)]


def _collapse(columns: list[np.ndarray], width: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Of each stretch the occurrences in its least document, and the spans of all others."""
    gram, body, key, lo, more = columns
    order = np.lexsort((lo, key, body, gram))
    gram, body, key, lo, more = (c[order] for c in columns)
    if not len(gram):
        return columns, [np.zeros(0, dtype=t) for t in _SPANS]
    first = np.ones(len(gram), dtype=bool)
    first[1:] = (gram[1:] != gram[:-1]) | (body[1:] != body[:-1])
    least = key[np.flatnonzero(first)][np.cumsum(first) - 1]
    kept = key == least
    rest = ~kept
    return [c[kept] for c in (gram, body, key, lo, more)], [key[rest], lo[rest], (lo[rest] + more[rest].astype(np.int32) + width).astype(np.int32)]


def _extend(hashes: np.ndarray, begin: np.ndarray, size: np.ndarray, key: np.ndarray, lo: np.ndarray, lengths: list[int]) -> list[np.ndarray]:
    """Level by level over stretches of word hashes: spans of windows of the last length that a smaller key has too."""
    sums = RangeHash(hashes)
    width = lengths[-1]
    count = size - width + 1
    window = np.repeat(begin - np.r_[0, np.cumsum(count)[:-1]], count) + np.arange(int(count.sum()))
    stretch = np.repeat(np.arange(len(size)), count)
    for length in lengths[1:]:
        # windows of this length grow out of those that survived the shorter one
        body = mix(sums.raw(window, window + length))
        owner = key[stretch]
        order = np.lexsort((owner, body))
        body, owner = body[order], owner[order]
        new = np.r_[True, body[1:] != body[:-1]] if len(body) else np.zeros(0, dtype=bool)
        group = np.cumsum(new) - 1
        first = np.flatnonzero(new)
        least = owner[first]
        most = owner[np.r_[first[1:], len(body)] - 1] if len(body) else owner
        alive = (most > least)[group] if length < width else owner > least[group]
        window, stretch = window[order[alive]], stretch[order[alive]]
        if not len(window):
            break
    place = lo[stretch] + window - begin[stretch]
    return [key[stretch], place, place + width]


def repeat_spans(docs: DataFrame, width: int = WIDTH, start: int = START) -> DataFrame:
    """(key, blob) for keyed docs: merged word spans covered by windows that also start in a document of smaller key."""
    parts = X.partitions(docs.sparkSession)
    start = min(start, width)
    lengths = levels(start, width) if start < width else [start, width]

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                first, spans = _collapse([np.concatenate(c) for c in zip(*held, strict=True)], width)
                by_doc = np.argsort(first[2], kind="stable")
                first = [c[by_doc] for c in first]
                yield X.scatter(X.part_of(first[0], parts), first, _ASKED)
                spans = X.merge_spans(*spans)
                yield X.scatter(X.part_of(spans[0], parts), [c.astype(t) for c, t in zip(spans, _SPANS, strict=True)], _REMOVED)
            held.clear()

        for b in batches:
            keys = b.column("key").to_numpy()
            for rows, data, offsets in chunks(b, "text"):
                held.append(_grams(Words(data, offsets), keys[rows], width, start))
                size += len(data)
                if size >= FLUSH_BYTES:
                    yield from flush()
                    size = 0
        yield from flush()

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blobs = X.gathered(batches)
        (gram, body, key, lo, more), spans = _collapse(X.unpack_all(blobs.get(_ASKED, []), _GRAMS), width)
        new = np.ones(len(gram), dtype=bool)
        new[1:] = gram[1:] != gram[:-1]
        first = np.flatnonzero(new)
        several = np.zeros(len(gram), dtype=bool)
        if len(gram):
            differs = np.r_[0, np.cumsum((body[1:] != body[:-1]) & ~new[1:])]
            last = np.r_[first[1:], len(gram)] - 1
            several = (differs[last] > differs[first])[np.cumsum(new) - 1]
        yield X.scatter(X.part_of(key[several], parts), [key[several], lo[several], more[several].astype(np.int32), gram[several]], _ASKED)
        sent = X.unpack_all(blobs.get(_REMOVED, []), _SPANS)
        spans = X.merge_spans(*(np.concatenate([a, b]) for a, b in zip(spans, sent, strict=True)))
        zero = np.zeros(len(spans[0]), dtype=np.uint64)
        yield X.scatter(X.part_of(spans[0], parts), [spans[0], spans[1].astype(np.int32), -spans[2].astype(np.int32), zero], _ASKED)

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys, blobs = b.column("key").to_numpy(), b.column("blob").to_pylist()
            for rows, data, offsets in chunks(b, "text"):
                words = Words(data, offsets)
                asks, spans = [], []
                for i, (key, blob) in enumerate(zip(keys[rows].tolist(), blobs[rows], strict=True)):
                    lo, more, gram = X.unpack(blob, ("i4", "i4", "u8"))
                    done = more < 0
                    if done.any():
                        spans.append([np.full(int(done.sum()), key, dtype=np.int64), lo[done], -more[done]])
                    if not done.all():
                        ask = ~done
                        asks.append([gram[ask], np.full(int(ask.sum()), key, dtype=np.int64), lo[ask], more[ask] + width, words.row_first[i] + lo[ask].astype(np.int64)])
                if spans:
                    c = [np.concatenate(c) for c in zip(*spans, strict=True)]
                    yield X.scatter(X.part_of(c[0], parts), c, _REMOVED)
                if asks:
                    gram, key, lo, size, at = (np.concatenate(c) for c in zip(*asks, strict=True))
                    part = X.part_of(gram, parts)
                    order = np.argsort(part, kind="stable")
                    key, lo, size, at, part = key[order], lo[order], size[order], at[order], part[order]
                    body = words.hash[np.repeat(at - np.r_[0, np.cumsum(size[:-1])], size) + np.arange(int(size.sum()))]
                    cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
                    ends = np.r_[cut[1:], len(part)]
                    reach = np.r_[0, np.cumsum(size)]
                    out = [X.pack([key[x:y], lo[x:y], size[x:y]]) + body[reach[x] : reach[y]].tobytes() for x, y in zip(cut, ends, strict=True)]
                    yield pa.record_batch([pa.array(part[cut]), pa.array(np.full(len(cut), _ASKED, dtype=np.int32)), pa.array(out, type=pa.binary())], schema=X._BLOB_SCHEMA)

    def extend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blobs = X.gathered(batches)
        spans = X.unpack_all(blobs.get(_REMOVED, []), _SPANS)
        columns, bodies = [], []
        for blob in blobs.get(_ASKED, []):
            c = X.unpack(blob, ("i8", "i4", "i4"))
            columns.append(c)
            bodies.append(np.frombuffer(blob, dtype=np.uint64, offset=8 + 16 * len(c[0])))
        if columns:
            key, lo, size = (np.concatenate(c) for c in zip(*columns, strict=True))
            size = size.astype(np.int64)
            found = _extend(np.concatenate(bodies), np.r_[0, np.cumsum(size)[:-1]], size, key, lo.astype(np.int64), lengths)
            spans = [np.concatenate([a, b]) for a, b in zip(spans, found, strict=True)]
        spans = X.merge_spans(*spans)
        yield X.scatter(X.part_of(spans[0], parts), [c.astype(t) for c, t in zip(spans, _SPANS, strict=True)], _REMOVED)

    asked = X.by_key(X.mapped(X.deal(X.mapped(docs.select("key", "text"), find, X.BLOBS), parts), compare, X.BLOBS), parts, ("i8", "i4", "i4", "u8"))
    sent = X.mapped(docs.select("key", "text").join(asked.hint("shuffle_hash"), "key"), send, X.BLOBS)
    return X.by_key(X.mapped(X.deal(sent, parts), extend, X.BLOBS), parts, _SPANS, X.merge_spans)


def deduplicate(docs: DataFrame, width: int = WIDTH, start: int = START, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """Remove every word covered by a width-word window that also starts in a document of smaller id.

    Words are runs of anything but space and the control characters 9 to 13. Returns a row for each input row: the id,
    n_words, n_removed, kept_sha256 and, if with_text, kept (the words left, joined by single spaces). Null and blank
    texts have no words; texts of fewer than width words keep all. Rows that repeat an id and text count as one document
    and all get its result; see exchange.keyed for null ids. Other columns are left out.
    """
    rows = X.keyed(docs, id_col, text_col)
    kind = docs.schema[id_col].dataType
    schema = f"`{id_col}` {kind.simpleString()}, n_words long, n_removed long, kept_sha256 string" + (", kept string" if with_text else "")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            total, removed, digests, kept = [], [], [], []
            for text, blob in zip(b.column("text").cast(pa.large_binary()).to_pylist(), b.column("blob").to_pylist(), strict=True):
                words = (text or b"").split()
                total.append(len(words))
                if blob:
                    at, rest = 0, []
                    for s, e in zip(*(x.tolist() for x in X.unpack(blob, ("i4", "i4"))), strict=True):
                        rest += words[at:s]
                        at = e
                    words = rest + words[at:]
                removed.append(total[-1] - len(words))
                joined = b" ".join(words)
                digests.append(hashlib.sha256(joined).hexdigest())
                if with_text:
                    kept.append(joined.decode("utf-8", "replace"))
            columns = [b.column("id").cast(_arrow(kind)), pa.array(total, type=pa.int64()), pa.array(removed, type=pa.int64()), pa.array(digests, type=pa.string())]
            names = [id_col, "n_words", "n_removed", "kept_sha256"]
            if with_text:
                columns.append(pa.array(kept, type=pa.string()))
                names.append("kept")
            yield pa.record_batch(columns, names=names)

    return X.mapped(X.attach(rows, repeat_spans(rows, width, start)).select("id", "text", "blob"), cut, schema)


def _arrow(kind) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)
