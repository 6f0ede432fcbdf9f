"""Operator 7: benchmark decontamination by winnowing.

Fingerprints are the least hashes of five-word grams in each run of six consecutive grams, so every shared span of ten
words shares one. Documents' fingerprints are joined with the fingerprints of a block of benchmark items that fits a
stated size; a larger benchmark is taken in several blocks, one pass over the documents each, and what a pass has found is
written before the next block is read. Hits are extended to whole windows, compared by their 64-bit hashes. Nothing is
shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written
from .text import ALNUM, LOWER, Hasher, cuts, lean, mix, ngram_hashes, row_index, string_buffers, word_spans

GRAM = 5


def winnow(grams: np.ndarray, window: int) -> np.ndarray:
    """The least hash of each run of window consecutive grams."""
    n = len(grams) - window + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    low = grams[:n].copy()
    for j in range(1, window):
        np.minimum(low, grams[j : j + n], out=low)
    return low


def is_in(x: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    if not len(ordered):
        return np.zeros(len(x), bool)
    at = np.searchsorted(ordered, x)
    at[at == len(ordered)] = 0
    return ordered[at] == x


def _item_windows(rows: list, window: int) -> dict:
    """By window length: the sorted hashes of the items' windows, their items, and the fingerprints."""
    hasher, by_len = Hasher(), {}
    for k, (_, text) in enumerate(rows):
        buf = LOWER[np.frombuffer((text or "").encode(), np.uint8)]
        start, end, _ = word_spans(buf, np.array([0, len(buf)]), ALNUM)
        if not len(start):
            continue
        words = hasher.load(buf).spans(start, end)
        m = min(window, len(words))
        marks = winnow(ngram_hashes(words, GRAM), m - GRAM + 1) if m >= GRAM else ngram_hashes(words, m)
        got = by_len.setdefault(m, ([], [], []))
        grams = ngram_hashes(words, m)
        got[0].append(grams)
        got[1].append(np.full(len(grams), k))
        got[2].append(marks)
    out = {}
    for m, (grams, items, marks) in by_len.items():
        grams, items = np.concatenate(grams), np.concatenate(items)
        order = np.lexsort((items, grams))
        out[m] = (grams[order], items[order], np.unique(np.concatenate(marks)))
    return out


def window_hits(words: np.ndarray, row: np.ndarray, items: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Which words are hit, and the pairs (row, item) of items with a window in a row."""
    depth = np.zeros(len(words) + 1, np.int64)
    pairs: list[np.ndarray] = []
    for m, (grams, owner, marks) in items.items():
        if len(words) < m:
            continue
        low = winnow(ngram_hashes(words, GRAM), m - GRAM + 1) if m >= GRAM else ngram_hashes(words, m)
        heads = np.flatnonzero(np.concatenate([[True], low[1:] != low[:-1]]))  # a fingerprint holds for a run of windows
        at = np.flatnonzero(np.repeat(is_in(low[heads], marks), np.diff(np.concatenate([heads, [len(low)]]))))
        at = at[row[at] == row[at + m - 1]]
        if not len(at):
            continue
        acc = _window_hash(words, at, m)  # the windows around the fingerprints, compared whole
        ok = is_in(acc, grams)
        at, acc = at[ok], acc[ok]
        np.add.at(depth, at, 1)
        np.add.at(depth, at + m, -1)
        lo, hi = np.searchsorted(grams, acc, "left"), np.searchsorted(grams, acc, "right")
        pair = np.unique(np.stack([np.repeat(row[at], hi - lo), owner[_ranges(lo, hi)]], axis=1), axis=0)
        pairs.append(pair)
    pair = np.unique(np.concatenate(pairs), axis=0) if pairs else np.zeros((0, 2), np.int64)
    return np.cumsum(depth[:-1]) > 0, pair[:, 0], pair[:, 1]


def _window_hash(words: np.ndarray, at: np.ndarray, m: int) -> np.ndarray:
    acc = np.zeros(len(at), np.uint64)
    for j in range(m):
        acc *= np.uint64(0xD6E8FEB86659FD93)
        acc += words[at + j]
    return mix(acc)


def _ranges(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    n = hi - lo
    return np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))


def _pass(rows: list, window: int, schema_names: list[str], first: bool):
    """One pass over the documents against one block of items."""
    items, names = _item_windows(rows, window), np.array([str(r[0]) for r in rows], dtype=object)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for batch in batches:
            buf, offs = string_buffers(batch.column("_text"))
            for lo, hi in cuts(offs):
                own = batch.slice(lo, hi - lo)
                b = LOWER[buf[offs[lo] : offs[hi]]]
                start, end, counts = word_spans(b, offs[lo : hi + 1] - offs[lo], ALNUM)
                row = row_index(counts)
                hit, r, item = window_hits(hasher.load(b).spans(start, end), row, items)
                ends = np.cumsum(counts)
                found: list[list[str]] = [[] for _ in range(hi - lo)]
                for x, y in zip(r.tolist(), item.tolist()):
                    found[x].append(names[y])
                if first:
                    bits = [b""] * (hi - lo)
                else:
                    bits = own.column("_hit").to_pylist()
                    found = [a + b for a, b in zip(own.column("_items").to_pylist(), found)]
                touched = np.unique(row[hit])
                for i in touched.tolist():
                    one = hit[ends[i] - counts[i] : ends[i]]
                    if bits[i]:
                        one = one | np.unpackbits(np.frombuffer(bits[i], np.uint8), count=len(one)).astype(bool)
                    bits[i] = np.packbits(one).tobytes()
                n_hit = [int(np.unpackbits(np.frombuffer(x, np.uint8)).sum()) if x else 0 for x in bits]
                cols = [own.column(c) for c in schema_names] + [own.column("_text"), pa.array(bits, pa.binary()), pa.array(found, pa.list_(pa.string())), pa.array(counts.astype(np.int64)), pa.array(n_hit, pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, [*schema_names, "_text", "_hit", "_items", "_words", "_hits"])

    return run


def contamination(df: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = 32 << 20) -> DataFrame:
    """Each row of documents (doc_id, text, ...) with n_words, n_hit, n_items, item_ids (sorted strings), contaminated.

    Words are runs of ASCII letters, digits and non-ASCII characters, A-Z lower-cased. A window is any run of `window`
    words of an item, or the whole item if it is shorter. A word inside an occurrence of a window is hit. Null, empty
    and word-less texts have no words; items without words or with a null id match nothing. Columns of the input stay
    as they are; of those named like the added ones, the added ones win. Repeated rows each get their result.
    Very long texts are read whole. block_bytes bounds the items (by bytes of text, as far as a hash deals them evenly)
    that the driver reads, and sends to the workers, at once: one block at a time.
    """
    added = ["n_words", "n_hit", "n_items", "item_ids", "contaminated"]
    keep = [c for c in df.columns if c not in added and c != "text"]
    plain = df.select(*[F.col(f"`{c}`") for c in keep], F.col("text").cast("string").alias("_text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields)
    items = benchmark.where("item_id is not null").select("item_id", F.col("text").cast("string").alias("text"))
    blocks = max(1, -(-int(items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // block_bytes))
    out = plain
    for k in range(blocks):
        out = written(out, "items-found") if k else out  # else all blocks would meet in one stage
        rows = [tuple(r) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).collect()]
        out = out.mapInArrow(_pass(rows, window, keep, k == 0), f"{schema}, _hit binary, _items array<string>, _words long, _hits long")
    return out.select(
        *[F.col(f"`{c}`") for c in keep],
        F.col("_text").alias("text"),
        F.col("_words").alias("n_words"),
        F.col("_hits").alias("n_hit"),
        F.array_sort(F.array_distinct("_items")).alias("item_ids"),
    ).withColumns({"n_items": F.size("item_ids").cast("long"), "contaminated": F.col("n_hit") > 0})
