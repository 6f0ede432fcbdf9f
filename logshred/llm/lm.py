"""Operator 1: language-model scores by deleted interpolation of bigrams.

Maximum-likelihood estimates of bigrams and unigrams and a uniform share are mixed with weights by bucket of the context's
count. The weights come from expectation-maximisation on held-out counts: every training token in turn is deleted from
the counts that predict it.

Counts cover all training texts. Texts are numbered into chunks once, and the chunks are written as a table that all later
steps read, so a chunk is the same rows whatever becomes of the input's files, splits and executors. Chunks send their
distinct words and bigrams, as hashes with counts in packed arrays, to fragments of the hash space; the fragments sum
them and answer each chunk in its own order, and the answers are joined with the chunks once. A frequent word costs a
chunk one entry, and fragments are even because bigrams are dealt by the hash of both words. A context's count is its
word's count, as every word has one successor and every text one end.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold_is, parts, written
from .text import LOWER, NOT_SPACE, Hasher, cuts, lean, mix, string_buffers, word_spans

_END = np.uint64(0xE7D0E7D0E7D0E7D1)
_BUCKETS = 48
#: bits of a bigram's hash that are sent besides the number of its fragment
_LOCAL_BITS = 44
_BLOB = "chunk long, fragment int, blob binary"
_EVIDENCE = "chunk long, tokens long, types long, blob binary"


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of 64-bit numbers as one blob, byte by byte of all values, so that leading zeros vanish when compressed."""
    out = [np.array([len(arrays), *map(len, arrays)], np.int64).tobytes()]
    out += [np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(-1, 8).T).tobytes() if len(a) else b"" for a in arrays]
    return pa.compress(b"".join(out), codec="zstd", asbytes=True) + np.int64(sum(map(len, out))).tobytes()


def unpack(blob) -> list[np.ndarray]:
    """The arrays of pack(), as unsigned numbers."""
    raw = pa.decompress(memoryview(blob)[:-8], decompressed_size=int(np.frombuffer(memoryview(blob)[-8:], np.int64)[0]), codec="zstd")
    raw = np.frombuffer(raw, np.uint8)
    n = int(raw[:8].view(np.int64)[0])
    lens = raw[8 : 8 + 8 * n].view(np.int64)
    at, out = 8 + 8 * n, []
    for m in lens.tolist():
        out.append(np.ascontiguousarray(raw[at : at + 8 * m].reshape(8, m).T).view(np.uint64).ravel())
        at += 8 * m
    return out


def pair_hash(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return mix(first * np.uint64(0xD6E8FEB86659FD93) + second)


class Tokens:
    """Some texts as numbers of words: every text's words, then one end, which is also the context of its first word."""

    def __init__(self, word_at: np.ndarray, counts: np.ndarray, train: np.ndarray, ids: np.ndarray, null: np.ndarray, n_words: int) -> None:
        self.word_at, self.counts, self.n_words = word_at.astype(np.int64), counts.astype(np.int64), n_words
        self.train, self.ids, self.null = train.astype(bool), ids.view(np.int64), null.astype(bool)

    def pair_up(self) -> Tokens:
        """Finds the distinct pairs of words, in the order of their numbers."""
        before = np.concatenate([self.word_at[-1:], self.word_at[:-1]])  # the last token is an end
        pair, at = np.unique(before * self.n_words + self.word_at, return_inverse=True)
        self.first, self.second = (x.astype(np.int32) for x in np.divmod(pair, self.n_words))
        self.pair_at = at.astype(np.int32)
        return self

    def texts(self) -> list[np.ndarray]:
        return [self.word_at, self.counts, self.train.astype(np.int64), self.ids, self.null.astype(np.int64)]

    def trained(self) -> tuple[np.ndarray, np.ndarray]:
        """How often each word, and each pair, occurs in the training texts."""
        token_train = np.repeat(self.train, self.counts)
        return np.bincount(self.word_at[token_train], minlength=self.n_words), np.bincount(self.pair_at[token_train], minlength=len(self.first))


class Chunk(Tokens):
    """With the hashes of the words, in ascending order."""

    def __init__(self, words: np.ndarray, *texts: np.ndarray) -> None:
        self.words = words
        super().__init__(*texts, len(words))

    @classmethod
    def of_texts(cls, ids: list, train: np.ndarray, hashes: np.ndarray, counts: np.ndarray) -> Chunk:
        words, word_at = np.unique(np.insert(hashes, np.cumsum(counts), _END), return_inverse=True)
        return cls(words, word_at, counts + 1, train, np.array([0 if i is None else i for i in ids], np.int64), np.array([i is None for i in ids], bool))

    def pair_hashes(self) -> tuple[np.ndarray, np.ndarray]:
        """The pairs' hashes in ascending order, and that order."""
        hashes = pair_hash(self.words[self.first], self.words[self.second])
        order = np.argsort(hashes)
        return hashes[order], order


class Counted(Tokens):
    """With the counts of words and pairs over all training texts."""

    def __init__(self, word: np.ndarray, pair: np.ndarray, *texts: np.ndarray) -> None:
        self.word, self.pair = word.astype(np.int64), pair.astype(np.int64)
        super().__init__(*texts, len(word))


def _chunks(bytes_each: int):
    """Rows (doc_id, train, text) as numbered chunks (chunk, blob)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        hasher, base = Hasher(), TaskContext.get().partitionId() << 32
        held: list = []
        size = done = 0

        def close() -> pa.RecordBatch:
            chunk = Chunk.of_texts([i for h in held for i in h[0]], *(np.concatenate([h[k] for h in held]) for k in (1, 2, 3)))
            return pa.RecordBatch.from_arrays([pa.array([base + done], pa.int64()), pa.array([pack(chunk.words, *chunk.texts())], pa.binary())], ["chunk", "blob"])

        for batch in batches:
            ids, train = batch.column(0).to_pylist(), np.asarray(batch.column(1).to_numpy(zero_copy_only=False), bool)
            buf, offs = string_buffers(batch.column(2))
            for lo, hi in cuts(offs):
                b = LOWER[buf[offs[lo] : offs[hi]]]
                start, end, counts = word_spans(b, offs[lo : hi + 1] - offs[lo], NOT_SPACE)
                held.append((ids[lo:hi], train[lo:hi], hasher.load(b).spans(start, end), counts))
                size += len(b)
                if size >= bytes_each:
                    yield close()
                    held, size, done = [], 0, done + 1
        if held:
            yield close()

    return run


def _requests(fragments: int):
    width = (1 << 64) // fragments + 1
    #: fragments keep their size as the input grows, so a bigram meets another of equal bits with a fixed chance below 1e-5
    shift = np.uint64(max(0, (width - 1).bit_length() - _LOCAL_BITS))

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        edges = [k * width for k in range(1, fragments)]
        edges = np.array([e for e in edges if e < 1 << 64], np.uint64)
        for batch in batches:
            for number, blob in zip(batch.column(0).to_pylist(), batch.column(1)):
                c = Chunk(*unpack(blob.as_buffer())).pair_up()
                word_n, pair_n = c.trained()
                pairs, order = c.pair_hashes()
                pair_n = pair_n[order]
                w = np.concatenate([[0], np.searchsorted(c.words, edges), [len(c.words)]])
                p = np.concatenate([[0], np.searchsorted(pairs, edges), [len(pairs)]])
                some = np.flatnonzero((np.diff(w) > 0) | (np.diff(p) > 0)).tolist()
                local = lambda f: (pairs[p[f] : p[f + 1]] - np.uint64(f * width)) >> shift
                blobs = [pack(c.words[w[f] : w[f + 1]], word_n[w[f] : w[f + 1]], local(f), pair_n[p[f] : p[f + 1]]) for f in some]
                yield pa.RecordBatch.from_arrays([pa.array([number] * len(some), pa.int64()), pa.array(some, pa.int32()), pa.array(blobs, pa.binary())], ["chunk", "fragment", "blob"])

    return run


def _sums(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Total of each entry's key, entry by entry, and the totals by key."""
    k, n = np.concatenate(keys), np.concatenate(counts).astype(np.int64)
    _, at = np.unique(k, return_inverse=True)
    total = np.bincount(at, weights=n).astype(np.int64) if len(k) else n
    return total[at] if len(k) else n, total


@lean
def _answers(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one fragment: each chunk's words and bigrams with their counts over all chunks; as a chunk below 0, tokens and types."""
    chunks, blobs, frag = [], [], key[0].as_py()
    for batch in batches:
        chunks += batch.column(0).to_pylist()
        blobs += [unpack(x.as_buffer()) for x in batch.column(2)]
    word, totals = _sums([b[0] for b in blobs], [b[1] for b in blobs])
    pair, _ = _sums([b[2] for b in blobs], [b[3] for b in blobs])
    w = np.concatenate([[0], np.cumsum([len(b[0]) for b in blobs])])
    p = np.concatenate([[0], np.cumsum([len(b[2]) for b in blobs])])
    out = [pack(word[w[i] : w[i + 1]], pair[p[i] : p[i + 1]]) for i in range(len(chunks))]
    out.append(pack(np.array([totals.sum(), (totals > 0).sum()])))
    yield pa.RecordBatch.from_arrays([pa.array([*chunks, -1 - frag], pa.int64()), pa.array([frag] * len(out), pa.int32()), pa.array(out, pa.binary())], ["chunk", "fragment", "blob"])


@lean
def _evidence(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one chunk (fragment -1) and its answers: texts as numbers of words, with the counts of words and pairs.

    A chunk below 0 holds a fragment's tokens and types alone.
    """
    number, got = key[0].as_py(), {}
    for batch in batches:
        got.update(zip(batch.column(1).to_pylist(), (unpack(x.as_buffer()) for x in batch.column(2))))
    if number < 0:
        tokens, types = (int(x) for (totals,) in got.values() for x in totals)
        blob = b""
    else:
        tokens, types, c = 0, 0, Chunk(*got.pop(-1)).pair_up()
        answers = [got.pop(f) for f in sorted(got)]
        _, order = c.pair_hashes()
        pair = np.empty(len(order), np.int64)
        pair[order] = np.concatenate([a[1] for a in answers]).astype(np.int64)
        blob = pack(np.concatenate([a[0] for a in answers]), pair, *c.texts())  # the words' hashes have served
    yield pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), pa.array([tokens], pa.int64()), pa.array([types], pa.int64()), pa.array([blob], pa.binary())], ["chunk", "tokens", "types", "blob"])


def bucket(context: np.ndarray) -> np.ndarray:
    """Of a context's count: 0 for none, then 1 + floor(log2)."""
    return np.minimum(np.where(context > 0, 1 + np.floor(np.log2(np.maximum(context, 1))), 0), _BUCKETS - 1).astype(np.int64)


def _held_out_bins(total: int):
    """Training tokens, each deleted from the counts: summed by bucket and by eighths of powers of two of both estimates.

    A bin keeps the sums of its estimates, so expectation-maximisation sees their exact means.
    """

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0):
                c = Counted(*unpack(blob.as_buffer())).pair_up()
                n = c.trained()[1]
                at = n > 0
                n, pair, context, word = n[at], c.pair[at] - 1, c.word[c.first[at]] - 1, c.word[c.second[at]] - 1
                del c, at
                f2, f1 = pair / np.maximum(context, 1), word / max(total - 1, 1)
                level = lambda f: np.where(f > 0, np.round(8 * np.log2(np.maximum(f, 1e-300))), 1).astype(np.int64)
                # levels are over -8 * 64, so that the three numbers fit into one
                packed, inverse = np.unique((bucket(context) << 32) + (level(f2) + (1 << 14) << 16) + (level(f1) + (1 << 14)), return_inverse=True)
                keys = packed >> 32, (packed >> 16 & 0xFFFF) - (1 << 14), (packed & 0xFFFF) - (1 << 14)
                add = lambda x: pa.array(np.bincount(inverse, weights=x, minlength=len(packed)).astype(float))  # noqa: E731, B023
                yield pa.RecordBatch.from_arrays([*[pa.array(k) for k in keys], add(n), add(n * f2), add(n * f1)], ["b", "q2", "q1", "n", "s2", "s1"])

    return run


def learn_weights(bins: np.ndarray, types: int, rounds: int = 200, prior: float = 1.0) -> np.ndarray:
    """Weights (bucket x bigram, unigram, uniform) by expectation-maximisation on rows (bucket, n, f2, f1)."""
    out = np.full((_BUCKETS, 3), 1 / 3)
    out[0] = [0, 0.5, 0.5]
    for b in range(_BUCKETS):
        rows = bins[bins[:, 0] == b]
        p = np.stack([rows[:, 2], rows[:, 3], np.full(len(rows), 1 / (types + 1))], axis=1)
        for _ in range(rounds if len(rows) else 0):
            share = out[b] * p
            share *= (rows[:, 1] / np.maximum(share.sum(axis=1), 1e-300))[:, None]
            new = share.sum(axis=0) + prior * np.array([b > 0, 1, 1]) / 3
            out[b] = new / new.sum()
    return out


def _scores(weights: np.ndarray, total: int, types: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0):
                c = Counted(*unpack(blob.as_buffer())).pair_up()
                context = c.word[c.first]
                lam = weights[bucket(context)]
                p = lam[:, 0] * c.pair / np.maximum(context, 1) + lam[:, 1] * c.word[c.second] / max(total, 1) + lam[:, 2] / (types + 1)
                starts = np.cumsum(c.counts) - c.counts
                base = np.log10((c.word + 0.5) / (total + 0.5 * (types + 1)))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(c.ids, mask=c.null),
                        pa.array(~c.train),
                        pa.array(c.counts),
                        pa.array(np.add.reduceat((c.word > 0)[c.word_at].astype(np.int64), starts)),
                        pa.array(np.full(len(c.ids), total)),
                        pa.array(np.add.reduceat(base[c.word_at], starts)),
                        pa.array(np.add.reduceat(np.log10(p)[c.pair_at], starts)),
                    ],
                    ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
                )

    return run


def score_documents(df: DataFrame, held_out_fold: int = 1, chunk_bytes: int = 8 << 20, fragment_bytes: int = 4 << 20) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of each row of (doc_id, text).

    Rows whose crc32 fold is held_out_fold are held out, all others (a null doc_id too) are learned from. Tokens are
    words (A-Z lower-cased, between ASCII white space) and one end a text; a null, empty or blank text has its end alone.
    base_score: unigrams with half a count added. score: log10 probability under the interpolated model. Repeated rows
    count and are scored each. An empty table gives an empty result. A very long text is a chunk of its own.

    The counts and the mixture weights, 3 a bucket, are learned from all texts, so neither depends on how rows lie in
    files and chunks. The input is read once. chunk_bytes (of text) and fragment_bytes (of the input) bound what a task
    holds; a row goes from each chunk to each fragment, so both should grow with the executors' memory at 100 TB. Bigrams
    are told apart by 44 bits and the number of their fragment, words by 64 bits.
    """
    docs = df.select(F.col("doc_id").cast("long").alias("doc_id"), (~fold_is(held_out_fold)).alias("train"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    fragments = parts(docs, fragment_bytes)
    chunks = written(docs.mapInArrow(_chunks(chunk_bytes), "chunk long, blob binary"), "lm-chunks")
    answers = chunks.mapInArrow(_requests(fragments), _BLOB).groupBy("fragment").applyInArrow(_answers, _BLOB)
    own = chunks.select("chunk", F.lit(-1).alias("fragment"), "blob")
    evidence = written(own.unionByName(answers).groupBy("chunk").applyInArrow(_evidence, _EVIDENCE), "lm-evidence")
    total, types = (int(x or 0) for x in evidence.agg(F.sum("tokens"), F.sum("types")).first())
    texts = evidence.where("chunk >= 0").select("blob")
    bins = (
        texts.mapInArrow(_held_out_bins(total), "b long, q2 long, q1 long, n double, s2 double, s1 double")
        .groupBy("b", "q2", "q1")
        .agg(F.sum("n").alias("n"), F.sum("s2").alias("s2"), F.sum("s1").alias("s1"))
        .select("b", "n", F.col("s2") / F.col("n"), F.col("s1") / F.col("n"))
    )
    rows = np.array([tuple(r) for r in bins.collect()], float).reshape(-1, 4)  # bounded by buckets and levels
    weights = learn_weights(rows, types)
    return texts.mapInArrow(_scores(weights, total, types), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
