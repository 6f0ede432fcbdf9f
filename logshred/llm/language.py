"""Operator 10: language identification by segmentation-marginalised unigrams.

Each language has a probability for every piece of a fixed public vocabulary, single bytes among them. A word's
probability is the sum, by the forward algorithm, over all its segmentations; a text's is the product over its words.
Probabilities come from expectation-maximisation: expected piece counts by forward and backward sums, as Spark jobs
over a bounded number of labelled texts a language.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold_is
from .lattice import DEFAULT_MODEL, Vocabulary, match_arcs
from .text import NOT_SPACE, Hasher, cuts, lean, row_index, string_buffers, word_spans

#: words up to so many bytes are summed as products, which stay above the least double; longer ones as logarithms
PLAIN_BYTES = 32
_FLOOR = 1e-8


def spans_of_words(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Spans of words, and their row."""
    start, end, counts = word_spans(buf, offs, NOT_SPACE)
    return start, end, row_index(counts)


def gather(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The given spans behind one space each, joined, and their offsets."""
    n = end - start
    offs = np.concatenate([[0], np.cumsum(n + 1)])
    out = np.full(int(offs[-1]), 0x20, np.uint8)
    at = np.repeat(start - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
    out[np.repeat(offs[:-1] + 1 - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))] = buf[at]
    return out, offs


class Lattice:
    """Arcs of a set of words, walked by end position."""

    def __init__(self, buf: np.ndarray, offs: np.ndarray, vocab: Vocabulary, hasher: Hasher) -> None:
        begin, end, piece = match_arcs(buf, offs, vocab, hasher)
        every = np.arange(len(buf))
        begin, end = np.concatenate([begin, every]), np.concatenate([end, every + 1])
        piece = np.concatenate([piece, vocab.byte_id[buf]])
        unit = np.searchsorted(offs, begin, side="right") - 1
        step = end - offs[unit]
        order = np.lexsort((begin, end, step))
        self.src, self.dst, self.piece = (begin + unit)[order], (end + unit)[order], piece[order]
        self.at = np.concatenate([[0], np.cumsum(np.bincount(step, minlength=1))])
        self.first = offs[:-1] + np.arange(len(offs) - 1)
        self.last = offs[1:] + np.arange(len(offs) - 1)
        self.size = len(buf) + len(offs) - 1

    def forward(self, p: np.ndarray) -> np.ndarray:
        """Sums over all paths from the start, by node and column of p (pieces x columns)."""
        alpha = np.zeros((self.size, p.shape[1]))
        alpha[self.first] = 1
        for lo, hi in zip(self.at[1:-1], self.at[2:]):
            dst = self.dst[lo:hi]
            heads = np.flatnonzero(np.concatenate([[True], dst[1:] != dst[:-1]]))
            alpha[dst[heads]] = np.add.reduceat(alpha[self.src[lo:hi]] * p[self.piece[lo:hi]], heads)
        return alpha

    def log_forward(self, log_p: np.ndarray) -> np.ndarray:
        """The logarithms of forward(), for words of any length."""
        alpha = np.full((self.size, log_p.shape[1]), -np.inf)
        alpha[self.first] = 0
        for lo, hi in zip(self.at[1:-1], self.at[2:]):
            dst = self.dst[lo:hi]
            heads = np.flatnonzero(np.concatenate([[True], dst[1:] != dst[:-1]]))
            alpha[dst[heads]] = np.logaddexp.reduceat(alpha[self.src[lo:hi]] + log_p[self.piece[lo:hi]], heads)
        return alpha

    def log_expected(self, log_p: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """expected() for words of any length."""
        alpha = self.log_forward(log_p)[:, 0]
        beta = np.full(self.size, -np.inf)
        beta[self.last] = np.log(weight) - alpha[self.last]
        out = np.zeros(len(log_p))
        for lo, hi in zip(self.at[-2:0:-1], self.at[:1:-1]):
            through = beta[self.dst[lo:hi]] + log_p[self.piece[lo:hi], 0]
            np.add.at(out, self.piece[lo:hi], np.exp(through + alpha[self.src[lo:hi]]))
            np.logaddexp.at(beta, self.src[lo:hi], through)
        return out

    def expected(self, p: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Expected piece counts under p (one column) of words that occur weight times."""
        alpha = self.forward(p)[:, 0]
        beta = np.zeros(self.size)
        beta[self.last] = weight / np.maximum(alpha[self.last], 1e-300)
        out = np.zeros(len(p))
        for lo, hi in zip(self.at[-2:0:-1], self.at[:1:-1]):
            through = beta[self.dst[lo:hi]] * p[self.piece[lo:hi], 0]
            np.add.at(out, self.piece[lo:hi], through * alpha[self.src[lo:hi]])
            np.add.at(beta, self.src[lo:hi], through)
        return out


def by_length(start: np.ndarray, end: np.ndarray) -> list[np.ndarray]:
    """Numbers of the words that are summed as products, and of those that are summed as logarithms."""
    long = end - start > PLAIN_BYTES
    return [np.flatnonzero(~long), np.flatnonzero(long)]


def expected_counts(buf: np.ndarray, start: np.ndarray, end: np.ndarray, weight: np.ndarray, vocab: Vocabulary, p: np.ndarray, hasher: Hasher) -> np.ndarray:
    """Expected piece counts, under p (one column), of words that occur weight times."""
    total = np.zeros(len(p))
    for at, log in zip(by_length(start, end), (False, True)):
        if len(at):
            lattice = Lattice(*gather(buf, start[at], end[at]), vocab, hasher)
            total += lattice.log_expected(np.log(p), weight[at]) if log else lattice.expected(p, weight[at])
    return total


def log_sums(buf: np.ndarray, start: np.ndarray, end: np.ndarray, vocab: Vocabulary, p: np.ndarray, hasher: Hasher) -> np.ndarray:
    """The logarithm of each word's probability, over all its segmentations, by column of p."""
    out = np.empty((len(start), p.shape[1]))
    for at, log in zip(by_length(start, end), (False, True)):
        if len(at):
            lattice = Lattice(*gather(buf, start[at], end[at]), vocab, hasher)
            out[at] = lattice.log_forward(np.log(p))[lattice.last] if log else np.log(lattice.forward(p)[lattice.last])
    return out


def _expect(vocab: Vocabulary, langs: list[str], p: np.ndarray):
    """Expected counts (lang, piece, count) of a partition of (lang, text)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, total = Hasher(), np.zeros((len(vocab.pieces), len(langs)))
        code = {x: i for i, x in enumerate(langs)}
        for batch in batches:
            lang = np.array([code[x] for x in batch.column(0).to_pylist()], np.int64)
            buf, offs = string_buffers(batch.column(1))
            for lo, hi in cuts(offs, 1 << 19):
                b = buf[offs[lo] : offs[hi]]
                start, end, row = spans_of_words(b, offs[lo : hi + 1] - offs[lo])
                h = hasher.load(b).spans(start, end)
                own = lang[lo:hi][row]
                for k in np.unique(own):
                    at = np.flatnonzero(own == k)
                    _, one, times = np.unique(h[at], return_index=True, return_counts=True)
                    words, word_offs = gather(b, start[at[one]], end[at[one]])
                    total[:, k] += Lattice(words, word_offs, vocab, hasher).expected(p[:, [k]], times.astype(float))
        piece, k = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(piece, pa.int32()), pa.array(total[piece, k])], ["lang", "piece", "n"])

    return run


def _scored(vocab: Vocabulary, langs: list[str], p: np.ndarray, names: list[str], cache_rows: int = 400_000):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        width = len(langs)
        known, values = np.zeros(0, np.uint64), np.zeros((0, width + 1))
        labels = np.array([*langs, "und"], dtype=object)
        for batch in batches:
            buf, offs = string_buffers(batch.column("_text"))
            for lo, hi in cuts(offs, 1 << 19):
                b = buf[offs[lo] : offs[hi]]
                start, end, row = spans_of_words(b, offs[lo : hi + 1] - offs[lo])
                h, one, inverse = np.unique(hasher.load(b).spans(start, end), return_index=True, return_inverse=True)
                at = np.searchsorted(known, h)
                at[at == len(known)] = 0
                new = known[at] != h if len(known) else np.ones(len(h), bool)
                if new.any():
                    s, e = start[one[new]], end[one[new]]
                    got = np.empty((len(s), width + 1))
                    got[:, :width] = log_sums(b, s, e, vocab, p, hasher)
                    got[:, width] = _letters(b, s, e)
                    if len(known) + len(s) > cache_rows:
                        held = at[~new] if len(known) else at[:0]  # only this chunk's words stay
                        known, values = known[held], values[held]
                    known, values = np.concatenate([known, h[new]]), np.concatenate([values, got])
                    order = np.argsort(known, kind="stable")
                    known, values = known[order], values[order]
                    at = np.searchsorted(known, h)
                n = np.bincount(row, minlength=hi - lo)
                total = np.zeros((hi - lo, width + 1))
                if len(row):
                    rows = values[at[inverse]]
                    some = np.flatnonzero(n)
                    total[some] = np.add.reduceat(rows, (np.cumsum(n) - n)[some])
                if width:
                    like = total[:, :width] / np.sqrt(np.maximum(n, 1))[:, None]
                    best = like.argmax(axis=1)
                    score = 1 / np.exp(like - like.max(axis=1)[:, None]).sum(axis=1)
                    best = np.where(total[:, width] > 0, best, width)
                    score = np.where(best == width, 0.0, score)
                else:
                    best, score = np.zeros(hi - lo, np.int64), np.zeros(hi - lo)
                own = batch.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*[own.column(c) for c in names], pa.array(labels[best], pa.string()), pa.array(score)], [*names, "lang_pred", "score"])

    return run


def _letters(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """1 where a word has a letter."""
    ascii_letter = ((buf | 0x20) >= 0x61) & ((buf | 0x20) <= 0x7A)
    upto = np.concatenate([[0], np.cumsum(ascii_letter)])
    wide = np.concatenate([[0], np.cumsum(buf >= 0x80)])
    out = (upto[end] > upto[start]).astype(float)
    for i in np.flatnonzero((out == 0) & (wide[end] > wide[start])):
        out[i] = any(c.isalpha() for c in bytes(buf[start[i] : end[i]]).decode("utf-8", "ignore"))
    return out


def train(df: DataFrame, model_path: str = DEFAULT_MODEL, texts_per_language: int = 2000, rounds: int = 2) -> tuple[Vocabulary, list[str], np.ndarray]:
    """Piece probabilities of each language of df (doc_id, lang, text), rows with a null lang or text left out.

    texts_per_language is the expected number of texts that are fitted on, taken by a hash of doc_id; all where there
    are fewer. Texts are whole. rounds: of expectation-maximisation.
    """
    vocab = Vocabulary.load(model_path)
    known = df.where("lang is not null and text is not null").select("doc_id", F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
    counts = {r["lang"]: r["count"] for r in known.groupBy("lang").count().collect()}
    langs = sorted(counts)
    start = 1.0 / (np.arange(len(vocab.pieces)) + 100.0)
    p = np.repeat((start / start.sum())[:, None], max(1, len(langs)), axis=1)
    if not langs:
        return vocab, langs, p[:, :0]
    rate = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(min(1.0, texts_per_language / counts[k])))])
    fitted = known.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 20)) < rate[F.col("lang")] * (1 << 20)).select("lang", "text")
    for _ in range(rounds):
        got = fitted.mapInArrow(_expect(vocab, langs, p), "lang int, piece int, n double").groupBy("lang", "piece").agg(F.sum("n").alias("n")).toArrow()
        c = np.zeros((len(vocab.pieces), len(langs)))
        c[got.column("piece").to_numpy(), got.column("lang").to_numpy()] = got.column("n").to_numpy()
        whole = c.sum(axis=1, keepdims=True) / max(1.0, c.sum())
        p = (c + 50 * whole + 0.01) / (c.sum(axis=0, keepdims=True) + 50 + 0.01 * len(c))
        p = np.maximum(p, _FLOOR)
    return vocab, langs, p


def identify(df: DataFrame, model: tuple[Vocabulary, list[str], np.ndarray]) -> DataFrame:
    """The rows of df, all columns, with lang_pred and score (0 to 1) from their text alone.

    und and 0 for a null text, one without a letter, or where no language was learned. score is the share of the best
    language after each total is divided by the root of the word count. Ties go to the first language by name. Words of
    any length are summed over all their segmentations; the time of a very long one grows in proportion. Repeated rows
    get equal results. Input columns named lang_pred or score are replaced.
    """
    names = [c for c in df.columns if c not in ("lang_pred", "score")]
    plain = df.select(*[F.col(f"`{c}`") for c in names], F.col("text").cast("string").alias("_text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields if f.name != "_text")
    return plain.mapInArrow(_scored(*model, names), f"{schema}, lang_pred string, score double")


def learn_and_identify(df: DataFrame, model_path: str = DEFAULT_MODEL, texts_per_language: int = 2000) -> DataFrame:
    """identify() with a model of the rows of df whose crc32 fold isn't 0; held_out marks the others."""
    model = train(df.where(~fold_is(0)), model_path, texts_per_language)
    return identify(df, model).withColumn("held_out", fold_is(0))
