"""Language identification by segmentation-marginalised unigrams.

A language is a distribution over the pieces of a fixed public vocabulary. The likelihood of a word sums over all ways
to cut it into pieces, by a forward pass over its characters; a text's is the product over its words. Distributions are
fitted by expectation-maximisation over the words of a bounded sample of labelled rows.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from lockscope.llm import exchange as X
from lockscope.llm.textbytes import U64, RangeHash, Words, chunks, mix

#: Labelled rows of each language that the fit may read (about; taken by hash). Corpus size does not change it.
TRAIN_ROWS = 300
ROUNDS = 4
LONGEST_PIECE = 12
SHORT = 40  # characters of a word that is taken in one go; a longer one goes in blocks of as many, with the same result
FIT_LENGTH = 24  # characters of a word that the fit takes together; the fit alone cuts longer words
UNKNOWN = 1e-7  # of a character that no piece covers, in every language
EVIDENCE = 20  # words' worth of likelihood that a score may rest on
WORDS_KEPT = 200_000
CELLS = 1_000_000  # numbers in the forward pass of one batch of words

LETTER_BYTES = np.zeros(256, dtype=bool)
LETTER_BYTES[[*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True


def read_pieces(path: str) -> list[str]:
    """Text pieces of a vocabulary file; control and byte pieces are left out."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    pieces = (model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i)))
    return [p for p in pieces if len(p) <= LONGEST_PIECE and p == p.lower()]


def _letters(texts: list[str]) -> np.ndarray:
    """A number for each character of the texts, end to end."""
    return mix(np.frombuffer("".join(texts).encode("utf-32-le"), dtype="<u4").astype(np.uint64) + U64(1))


class Segmenter:
    """Finds the pieces at all places of many words at once."""

    def __init__(self, pieces: list[str]):
        by: dict[int, list[str]] = {}
        for p in pieces:
            by.setdefault(len(p), []).append(p)
        self.pieces = [p for v in by.values() for p in v]
        sums = RangeHash(_letters(self.pieces))
        size = np.array([len(p) for p in self.pieces], dtype=np.int64)
        ends = np.cumsum(size)
        hashes = mix(sums.raw(ends - size, ends))
        order = np.argsort(hashes)
        self.hashes, self.number = hashes[order], order

    def find(self, sums: RangeHash, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Piece numbers of characters start to end; len(pieces) where there is none, and one more for a single such character."""
        none = len(self.pieces)
        alone = none + (end - start == 1)
        if not none:
            return alone
        h = mix(sums.raw(start, end))
        at = np.minimum(np.searchsorted(self.hashes, h), none - 1)
        return np.where(self.hashes[at] == h, self.number[at], alone)

    def lattice(self, words: list[str]) -> dict[tuple[int, int], np.ndarray]:
        """For words of one length: piece numbers of characters i to j, where any word has a piece."""
        n = len(words[0])
        sums = RangeHash(_letters(words))
        first = np.arange(len(words), dtype=np.int64) * n
        out = {}
        for j in range(1, n + 1):
            for i in range(max(0, j - LONGEST_PIECE), j):
                number = self.find(sums, first + i, first + j)
                if j - i == 1 or (number < len(self.pieces)).any():
                    out[i, j] = number
        return out


def segments(words: list[str]) -> tuple[dict[int, list[str]], dict[int, list[int]]]:
    """Words for the fit, marked at their start and cut to at most FIT_LENGTH characters, by length; and whose they are."""
    by: dict[int, list[str]] = {}
    of: dict[int, list[int]] = {}
    for k, w in enumerate(words):
        w = "▁" + w
        for at in range(0, len(w), FIT_LENGTH):
            s = w[at : at + FIT_LENGTH]
            by.setdefault(len(s), []).append(s)
            of.setdefault(len(s), []).append(k)
    return by, of


@dataclass
class LanguageModel:
    languages: list[str]
    pieces: list[str]
    probability: np.ndarray  # (pieces + 2, languages): then nothing, then an unknown character

    def segmenter(self) -> Segmenter:
        return Segmenter(self.pieces)


def forward(lattice: dict, n: int, probability: np.ndarray) -> np.ndarray:
    """(characters + 1, words, languages): probability of all segmentations of each prefix."""
    count = len(next(iter(lattice.values())))
    alpha = np.zeros((n + 1, count, probability.shape[1]))
    alpha[0] = 1
    for (i, j), number in lattice.items():
        alpha[j] += alpha[i] * probability[number]
    return alpha


def word_likelihoods(words: list[str], model: LanguageModel, segmenter: Segmenter) -> np.ndarray:
    """(words, languages): log-likelihood, all segmentations summed, whatever the length of a word."""
    out = np.zeros((len(words), len(model.languages)))
    if not len(model.languages):
        return out
    size = np.array([len(w) + 1 for w in words], dtype=np.int64)
    order = np.argsort(size, kind="stable")
    brief = order[: np.searchsorted(size[order], SHORT, side="right")]
    step = max(1, CELLS // (LONGEST_PIECE * len(model.languages)))
    for at in range(0, len(brief), step):
        own = brief[at : at + step]
        out[own] = _short_words([words[i] for i in own.tolist()], size[own], model, segmenter)
    for i in order[len(brief) :].tolist():
        out[i] = _long_word(words[i], model, segmenter)
    return out


def _short_words(words: list[str], size: np.ndarray, model: LanguageModel, segmenter: Segmenter) -> np.ndarray:
    """The forward pass over words in order of length. It keeps the sums of the last LONGEST_PIECE prefixes, in a ring."""
    sums = RangeHash(_letters(["▁" + w for w in words]))
    first = np.r_[0, np.cumsum(size)[:-1]]
    ring = np.zeros((LONGEST_PIECE, len(words), len(model.languages)))
    ring[0] = 1
    total = np.zeros((len(words), len(model.languages)))
    for t in range(int(size[-1])):
        lo = int(np.searchsorted(size, t, side="right"))
        new = np.zeros((len(words) - lo, len(model.languages)))
        for d in range(1, min(LONGEST_PIECE, t + 1) + 1):
            new += ring[(t + 1 - d) % LONGEST_PIECE, lo:] * model.probability[segmenter.find(sums, first[lo:] + t + 1 - d, first[lo:] + t + 1)]
        ring[(t + 1) % LONGEST_PIECE, lo:] = new
        done = int(np.searchsorted(size, t + 1, side="right"))
        total[lo:done] = new[: done - lo]
    return np.log(np.maximum(total, 1e-300))


def _long_word(word: str, model: LanguageModel, segmenter: Segmenter) -> np.ndarray:
    """Log-likelihoods of one long word.

    A block of characters maps the sums of the last LONGEST_PIECE prefixes before it to those at its end, linearly: the
    map is the forward pass from each of them alone, for all blocks at once. Then the maps are applied one after another.
    """
    word = "▁" + word
    n, deep, many = len(word), LONGEST_PIECE, len(model.languages)
    sums = RangeHash(_letters([word]))
    state = np.zeros((deep, many))
    state[0] = 1
    log = np.zeros(many)
    starts = np.arange(0, n, SHORT, dtype=np.int64)
    step = max(1, CELLS // (deep * deep * many))
    for at in range(0, len(starts), step):
        own = starts[at : at + step]
        ring = np.zeros((deep, len(own), deep, many))  # place modulo deep, block, which prefix before it, language
        for k in range(deep):
            ring[-k % deep, :, k] = 1
        scale = np.zeros((len(own), many))
        length = np.minimum(SHORT, n - own)
        for t in range(int(length.max())):
            live = int(np.count_nonzero(length > t))  # only the last block may be shorter
            new = np.zeros((live, deep, many))
            for d in range(1, deep + 1):
                begin = own[:live] + t + 1 - d
                p = model.probability[segmenter.find(sums, np.maximum(begin, 0), own[:live] + t + 1)]
                p[begin < 0] = 0
                new += ring[(t + 1 - d) % deep, :live] * p[:, None, :]
            ring[(t + 1) % deep, :live] = new
            if t % 8 == 7:
                top = ring[:, :live].max(axis=(0, 2))
                ring[:, :live] /= top[None, :, None, :]
                scale[:live] += np.log(top)
        for b in range(len(own)):
            last = int(length[b])
            state = np.stack([(ring[(last - k) % deep, b] * state).sum(axis=0) for k in range(deep)])
            top = state.max(axis=0)
            state /= top
            log += np.log(top) + scale[b]
    return log + np.log(np.maximum(state[0], 1e-300))


def fit(counts: dict[str, Counter], pieces: list[str], rounds: int = ROUNDS) -> LanguageModel:
    """Expectation-maximisation of piece probabilities, for each language over its word counts."""
    languages = sorted(counts)
    segmenter = Segmenter(pieces)
    table = np.zeros((len(pieces) + 2, len(languages)))
    for k, language in enumerate(languages):
        words = sorted(counts[language])
        weight = np.array([counts[language][w] for w in words], dtype=float)
        by, of = segments(words)
        lattices = [(n, segmenter.lattice(g), weight[of[n]]) for n, g in by.items()]
        p = np.full((len(pieces) + 2, 1), 1 / max(1, len(pieces)))
        p[-2], p[-1] = 0, UNKNOWN
        for _ in range(rounds):
            expected = np.zeros(len(pieces) + 2)
            for n, lattice, w in lattices:
                alpha = forward(lattice, n, p)[:, :, 0]
                beta = np.zeros_like(alpha)
                beta[n] = 1
                for (i, j), number in reversed(lattice.items()):
                    step = p[number, 0] * beta[j]
                    beta[i] += step
                    expected += np.bincount(number, weights=w * alpha[i] * step / alpha[n], minlength=len(expected))
            expected[-2:] = 0
            p[:-2, 0] = (expected[:-2] + 0.01) / (expected.sum() + 0.01 * len(pieces))
        table[:, k] = p[:, 0]
    return LanguageModel(languages, segmenter.pieces, table[:])


def _words_of(text: str) -> list[str]:
    batch = pa.record_batch([pa.array([text])], names=["text"])
    out = []
    for _, data, offsets in chunks(batch, "text"):
        w = Words(data, offsets, LETTER_BYTES, lower=True)
        raw = data.tobytes()
        out += [raw[a:b].decode("utf-8", "replace") for a, b in zip(w.start.tolist(), w.end.tolist(), strict=True)]
    return out


def held_out(id_col: str) -> F.Column:
    """True for rows kept from the fit: crc32 of the id as text leaves 2 modulo 4. False for null ids."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def train(docs: DataFrame, pieces_path: str | None = None, train_rows: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel:
    """Fit on about train_rows labelled rows of each language, chosen by a hash of the id among those not held out."""
    if pieces_path is None:
        from lockscope import _tokenizer_assets

        pieces_path = _tokenizer_assets.path("piece_bpe_32k.model")
    rows = docs.where(~held_out(id_col) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.xxhash64(F.col(id_col), F.lit(1)).alias("h"), F.col(lang_col).cast("string").alias("lang"), F.lower(F.col(text_col)).alias("text"))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row a language
    if not sizes:
        return LanguageModel([], [], np.zeros((2, 0)))
    wanted = F.lit(False)
    for lang, n in sizes.items():
        share = min(1.0, train_rows / n)
        wanted = wanted | ((F.col("lang") == lang) & (F.pmod("h", F.lit(1 << 30)) < F.lit(int(share * (1 << 30)))))
    counts: dict[str, Counter] = {lang: Counter() for lang in sizes}
    for r in rows.where(wanted).select("lang", "text").toLocalIterator():
        counts[r["lang"]].update(_words_of(r["text"]))
    counts = {k: v for k, v in counts.items() if v}
    pieces = Segmenter(read_pieces(pieces_path)).pieces  # in the order that the tables use
    return fit(counts, pieces)


class _Scorer:
    """Word scores of this worker, by word hash."""

    def __init__(self, model: LanguageModel):
        self.model, self.segmenter = model, model.segmenter()
        self.clear()

    def clear(self) -> None:
        self.hashes = np.zeros(0, dtype=np.uint64)
        self.scores = np.zeros((0, len(self.model.languages)))

    def rows(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rows, languages) log-likelihoods and words of each row."""
        words = Words(data, offsets, LETTER_BYTES, lower=True)
        distinct, first, inverse = np.unique(words.hash, return_index=True, return_inverse=True)
        if len(self.hashes) > WORDS_KEPT:
            self.clear()
        new = distinct[~np.isin(distinct, self.hashes, assume_unique=True)] if len(self.hashes) else distinct
        if len(new):
            at = first[np.searchsorted(distinct, new)]
            raw = data.tobytes()
            text = [raw[a:b].lower().decode("utf-8", "replace") for a, b in zip(words.start[at].tolist(), words.end[at].tolist(), strict=True)]
            hashes = np.concatenate([self.hashes, new])
            scores = np.concatenate([self.scores, word_likelihoods(text, self.model, self.segmenter)])
            order = np.argsort(hashes)
            self.hashes, self.scores = hashes[order], scores[order]
        score = self.scores[np.searchsorted(self.hashes, distinct)]
        n = len(offsets) - 1
        out = np.zeros((n, score.shape[1]))
        for k in range(score.shape[1]):
            out[:, k] = np.bincount(words.row, weights=score[inverse, k], minlength=n)
        return out, words.counts


def predict(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """A row for each input row: the id, held_out, lang_pred, score.

    lang_pred is the likeliest language of the model for the whole text, `und` where the text is null or has no letter or
    the model knows no language; ties go to the first in order. score is its posterior among equal priors, resting on at
    most EVIDENCE average words, 0 for `und`. keep: input columns to carry along; others are left out.
    """
    kind = docs.schema[id_col].dataType
    keep = keep or []
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col(id_col).alias("_id"), held_out(id_col).alias("_held"), F.lower(F.col(text_col).cast("string")).alias("_text"), *[F.col(c).alias(f"_keep_{c}") for c in keep])
    schema = f"`{id_col}` {kind.simpleString()}, held_out boolean, lang_pred string, score double" + "".join(f", `_keep_{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        scorer = _Scorer(model) if model.languages else None
        names = np.array([*model.languages, "und"], dtype=object)
        for b in batches:
            texts = b.column("_text")
            for part, data, offsets in chunks(b, "_text"):
                n = len(offsets) - 1
                letter = np.zeros(len(data) + 1, dtype=np.int64)
                ascii_letter = LETTER_BYTES[data] & (data < 0x80)
                np.cumsum(ascii_letter, out=letter[1:])
                has = letter[offsets[1:]] > letter[offsets[:-1]]
                for i in np.flatnonzero(~has & (np.diff(offsets) > 0)).tolist():
                    has[i] = any(c.isalpha() for c in texts[part.start + i].as_py())
                pick = np.full(n, len(model.languages))
                score = np.zeros(n)
                if scorer:
                    total, counts = scorer.rows(data, offsets)
                    mean = total / np.maximum(counts, 1)[:, None] * np.minimum(counts, EVIDENCE)[:, None]
                    odds = np.exp(mean - mean.max(axis=1, keepdims=True))
                    best = total.argmax(axis=1)
                    share = odds[np.arange(n), best] / odds.sum(axis=1)
                    pick, score = np.where(has, best, pick), np.where(has, share, score)
                yield pa.record_batch(
                    [b.column("_id")[part].cast(to_arrow_type(kind)), b.column("_held")[part], pa.array(names[pick], type=pa.string()), pa.array(score), *(b.column(f"_keep_{c}")[part] for c in keep)],
                    names=[id_col, "held_out", "lang_pred", "score", *(f"_keep_{c}" for c in keep)],
                )

    return X.mapped(rows, run, schema)


def identify(docs: DataFrame, pieces_path: str | None = None, train_rows: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Train and predict on one table; see train and predict."""
    return predict(docs, train(docs, pieces_path, train_rows, id_col, text_col, lang_col), id_col, text_col)
