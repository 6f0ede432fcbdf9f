"""Operator 3: SentencePiece encoding with N-best segmentations, and decoding.

A text is a lattice of vocabulary pieces. No piece of the usual models has a space behind another character, so the
lattice falls apart at word starts into units; equal units are worked on once a chunk and kept. Forward Viterbi gives the
best score of every prefix of a unit, and a backward A-star search with those scores as exact heuristics yields its
segmentations in falling order. The N best of a text need these lists for the N - 1 units whose second-best
segmentation costs least, and a best-first merge of the lists.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .lattice import DEFAULT_MODEL, Vocabulary, char_length, match_arcs
from .text import Hasher, cuts, lean, string_buffers

#: what a character without a piece costs below the least score, as the library has it
UNKNOWN_PENALTY = 10.0


def unit_arcs(buf: np.ndarray, offs: np.ndarray, vocab: Vocabulary, hasher: Hasher) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Begin, end, piece and score of all arcs; piece -1 is a character that goes to its bytes."""
    begin, end, piece = match_arcs(buf, offs, vocab, hasher)
    length = char_length(buf)
    single = np.zeros(len(buf), bool)
    single[begin[end - begin == length[begin]]] = True
    lone = np.flatnonzero((length > 0) & ~single)
    unknown = vocab.scores[vocab.usable].min() - UNKNOWN_PENALTY
    return (
        np.concatenate([begin, lone]),
        np.concatenate([end, lone + length[lone]]),
        np.concatenate([piece, np.full(len(lone), -1)]),
        np.concatenate([vocab.scores[piece], np.full(len(lone), unknown)]),
    )


def viterbi_units(buf: np.ndarray, offs: np.ndarray, vocab: Vocabulary, hasher: Hasher) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Best and second-best score of each unit, the ids of the best segmentation one after the other, and their offsets.

    Among equal scores the arc that begins first wins at each end, that is the longer last piece.
    """
    n_units = len(offs) - 1
    begin, end, piece, score = unit_arcs(buf, offs, vocab, hasher)
    unit = np.searchsorted(offs, begin, side="right") - 1
    step = end - offs[unit]
    order = np.lexsort((begin, end, step))
    src, dst, piece, score, step = (begin + unit)[order], (end + unit)[order], piece[order], score[order], step[order]
    at = np.concatenate([[0], np.cumsum(np.bincount(step, minlength=1))])
    size = len(buf) + n_units
    best, second = np.full(size, -np.inf), np.full(size, -np.inf)
    back = np.full(size, -1)
    first, last = offs[:-1] + np.arange(n_units), offs[1:] + np.arange(n_units)
    best[first] = 0
    for lo, hi in zip(at[1:-1], at[2:]):
        if lo == hi:
            continue
        d, s = dst[lo:hi], score[lo:hi]
        heads = np.flatnonzero(np.concatenate([[True], d[1:] != d[:-1]]))
        sizes = np.diff(np.concatenate([heads, [len(d)]]))
        one = best[src[lo:hi]] + s
        top = np.maximum.reduceat(one, heads)
        where = np.flatnonzero(one == np.repeat(top, sizes))
        group = np.repeat(np.arange(len(heads)), sizes)[where]
        win = where[np.concatenate([[True], group[1:] != group[:-1]])]
        best[d[heads]], back[d[heads]] = top, lo + win
        one[win] = -np.inf
        second[d[heads]] = np.maximum.reduceat(np.maximum(one, second[src[lo:hi]] + s), heads)
    # back from all ends at once
    owner, arcs = [], []
    units, node = np.arange(n_units), last.copy()
    live = node != first
    units, node = units[live], node[live]
    while len(units):
        arc = back[node]
        owner.append(units)
        arcs.append(arc)
        node = src[arc]
        live = node != first[units]
        units, node = units[live], node[live]
    if not owner:
        return best[last], second[last], np.zeros(0, np.int64), np.zeros(n_units + 1, np.int64)
    owner, arcs = np.concatenate(owner), np.concatenate(arcs)
    order = np.lexsort((dst[arcs], owner))
    owner, arcs = owner[order], arcs[order]
    ids, width = piece[arcs], np.where(piece[arcs] < 0, (dst - src)[arcs], 1)
    if (ids < 0).any():  # bytes for characters without a piece
        start = src[arcs] - owner
        spread = np.repeat(np.arange(len(ids)), width)
        inner = np.arange(len(spread)) - np.repeat(np.cumsum(width) - width, width)
        ids = np.where(ids[spread] < 0, vocab.byte_id[buf[start[spread] + inner]], ids[spread])
        owner = owner[spread]
    return best[last], second[last], ids, np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=n_units))])


def nbest_unit(unit: bytes, n: int, vocab: Vocabulary, hasher: Hasher | None = None) -> list[tuple[float, list[int]]]:
    """The n best segmentations of one unit, best first: forward Viterbi, then A-star from the end backward."""
    buf = np.frombuffer(unit, np.uint8)
    begin, end, piece, score = unit_arcs(buf, np.array([0, len(buf)]), vocab, hasher or Hasher())
    into: list[list] = [[] for _ in range(len(buf) + 1)]
    for b, e, p, s in sorted(zip(begin.tolist(), end.tolist(), piece.tolist(), score.tolist())):
        into[e].append((b, p, s))
    best = [0.0] + [-np.inf] * len(buf)
    for e in range(1, len(buf) + 1):
        for b, _, s in into[e]:
            best[e] = max(best[e], best[b] + s)
    # a node is left for the start at most n times, and of equal totals the one nearest to the start goes first
    out, count, left = [], 0, [0] * (len(buf) + 1)
    heap: list = [(-best[-1], len(buf), 0, 0.0, None)]
    while heap and len(out) < n:
        _, node, _, gone, tail = heapq.heappop(heap)
        if node == 0:
            ids, step = [], tail
            while step:
                ids += list(vocab.byte_id[np.frombuffer(unit[step[1] : step[2]], np.uint8)]) if step[0] < 0 else [step[0]]
                step = step[3]
            out.append((gone, [int(i) for i in ids]))
            continue
        left[node] += 1
        if left[node] > n:
            continue
        for b, p, s in into[node]:
            if best[b] > -np.inf:
                count += 1
                heapq.heappush(heap, (-(gone + s + best[b]), b, count, gone + s, (p, b, node, tail)))
    return out


def merge_lists(lists: list[list[float]], n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The n greatest sums of one entry out of each falling list, with the places taken."""
    start = (0,) * len(lists)
    heap, seen, out = [(-sum(x[0] for x in lists), start)], {start}, []
    while heap and len(out) < n:
        total, at = heapq.heappop(heap)
        out.append((-total, at))
        for k, i in enumerate(at):
            if i + 1 < len(lists[k]) and (to := (*at[:k], i + 1, *at[k + 1 :])) not in seen:
                seen.add(to)
                heapq.heappush(heap, (total + lists[k][i] - lists[k][i + 1], to))
    return out


def cut_units(buf: np.ndarray, offs: np.ndarray, vocab: Vocabulary) -> np.ndarray:
    """Offsets of units in a buffer of rows that each begin with the space put before a text."""
    first = np.zeros(len(buf) + 1, bool)
    first[offs] = True
    if vocab.cut_spaces:
        first[1:-1] |= (buf[1:] == 0x20) & (buf[:-1] != 0x20)
    if vocab.cut_lines:
        first[:-1] |= buf == 0x0A
        first[1:] |= buf == 0x0A
    return np.flatnonzero(first)


def _with_space(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each row of some text behind a space; an empty row stays empty."""
    n = np.diff(offs)
    some = (n > 0).astype(np.int64)
    out_offs = np.concatenate([[0], np.cumsum(n + some)])
    out = np.full(int(out_offs[-1]), 0x20, np.uint8)
    if len(buf):
        out[np.arange(len(buf)) + np.repeat(np.cumsum(some), n)] = buf
    return out, out_offs


def decode_flat(ids: np.ndarray, counts: np.ndarray, vocab: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of the pieces of all rows, and row offsets; the space before each text is still there."""
    n = vocab.lens[ids]
    at = np.repeat(vocab.flat_at[ids] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    ends = np.concatenate([[0], np.cumsum(n)])
    return vocab.flat[at], ends[np.concatenate([[0], np.cumsum(counts)])]


class Encoder:
    """Encodes chunks of rows; keeps what it has found out about units, up to a bound."""

    def __init__(self, vocab: Vocabulary, n_best: int = 4, cache_units: int = 300_000) -> None:
        self.vocab, self.n_best, self.cache_units, self.hasher = vocab, n_best, cache_units, Hasher()
        self._clear()

    def _clear(self) -> None:
        self.keys, self.slot = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.best, self.gap = np.zeros(0), np.zeros(0)
        self.ids, self.at = np.zeros(0, np.int64), np.zeros(1, np.int64)
        self.lists: dict[int, list] = {}

    def encode(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[list[float]], list[list[np.ndarray]], np.ndarray]:
        """Ids of all rows, ids per row, the n best segmentations per row by score and by ids, and the bytes with spaces."""
        buf, offs = _with_space(buf, offs)
        units = cut_units(buf, offs, self.vocab)
        start, end = units[:-1], units[1:]
        key, one, inverse = np.unique(self.hasher.load(buf).spans(start, end), return_index=True, return_inverse=True)
        if len(self.keys) > self.cache_units:
            self._clear()
        at = np.searchsorted(self.keys, key)
        at[at == len(self.keys)] = 0
        new = self.keys[at] != key if len(self.keys) else np.ones(len(key), bool)
        if new.any():
            s, e = start[one[new]], end[one[new]]
            n = e - s
            flat = buf[np.repeat(s - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]
            best, second, ids, ids_at = viterbi_units(flat, np.concatenate([[0], np.cumsum(n)]), self.vocab, self.hasher)
            slot = len(self.best) + np.arange(len(s))
            self.best, self.gap = np.concatenate([self.best, best]), np.concatenate([self.gap, best - second])
            self.ids, self.at = np.concatenate([self.ids, ids]), np.concatenate([self.at, self.at[-1] + ids_at[1:]])
            keys, slots = np.concatenate([self.keys, key[new]]), np.concatenate([self.slot, slot])
            order = np.argsort(keys, kind="stable")
            self.keys, self.slot = keys[order], slots[order]
            at = np.searchsorted(self.keys, key)
        slot = self.slot[at[inverse]]
        n = self.at[slot + 1] - self.at[slot]
        ids = self.ids[np.repeat(self.at[slot] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]
        row_units = np.searchsorted(start, offs)
        ids_to = np.concatenate([[0], np.cumsum(n)])
        scores, best = [], []
        for lo, hi in zip(row_units[:-1], row_units[1:]):
            own = slot[lo:hi]
            k = min(self.n_best - 1, len(own))
            gaps = self.gap[own]
            near = np.argpartition(gaps, k - 1)[:k] if 0 < k < len(own) else np.arange(k)
            near = [i for i in near.tolist() if gaps[i] < np.inf]
            lists = [self._list(int(own[i]), buf[start[lo + i] : end[lo + i]]) for i in near]
            total, row = float(self.best[own].sum()), ids[ids_to[lo] : ids_to[hi]]
            rest = total - sum(x[0][0] for x in lists)
            ranked = merge_lists([[s for s, _ in x] for x in lists], self.n_best) if lists else []
            scores.append([rest + x for x, _ in ranked] or [total])
            places = [(ids_to[lo + i] - ids_to[lo], ids_to[lo + i + 1] - ids_to[lo]) for i in near]
            best.append([row, *(_replaced(row, [(*places[u], lists[u][v][1]) for u, v in enumerate(at) if v]) for _, at in ranked[1:])])
        return ids, np.diff(ids_to[row_units]), scores, best, buf

    def _list(self, slot: int, unit: np.ndarray) -> list[tuple[float, bytes]]:
        """A unit's n best segmentations, of which the first is the one that encode() takes."""
        if slot not in self.lists:
            if len(self.lists) > self.cache_units // 4:
                self.lists.clear()
            taken = self.ids[self.at[slot] : self.at[slot + 1]].copy()
            found = [(s, np.array(ids, np.int64)) for s, ids in nbest_unit(unit.tobytes(), self.n_best, self.vocab, Hasher() if len(unit) > 1 << 16 else self._small())]
            # of equally good ones the search may find another first, or all but the one taken
            others = [x for x in found if not np.array_equal(x[1], taken)]
            # as bytes: a cache of many small arrays would take several times the room
            self.lists[slot] = [(s, x.astype("<i4").tobytes()) for s, x in [(found[0][0], taken), *others][: len(found)]]
        return self.lists[slot]

    def _small(self) -> Hasher:
        if not hasattr(self, "_hasher"):
            self._hasher = Hasher()
        return self._hasher


def _replaced(ids: np.ndarray, changes: list[tuple[int, int, bytes]]) -> np.ndarray:
    """ids with other ones from one place to another."""
    out, at = [], 0
    for lo, hi, new in sorted(changes, key=lambda c: c[0]):
        out += [ids[at:lo], np.frombuffer(new, "<i4")]
        at = hi
    return np.concatenate([*out, ids[at:]])


def _arrays(rows: list[np.ndarray]) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(x) for x in rows])]), pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int32), *rows]).astype(np.int32)))


def nbest_text(text: str, n: int, vocab: Vocabulary) -> list[tuple[float, list[int]]]:
    """The n best segmentations of a whole text, best first, with their ids."""
    raw = np.frombuffer(text.encode(), np.uint8)
    buf, offs = _with_space(raw, np.array([0, len(raw)]))
    units = cut_units(buf, offs, vocab)
    lists = [nbest_unit(buf[a:b].tobytes(), n, vocab) for a, b in zip(units[:-1], units[1:])]
    return [(s, [i for x, k in zip(lists, at) for i in x[k][1]]) for s, at in merge_lists([[s for s, _ in x] for x in lists], n)]


def decode(ids: list[int], vocab: Vocabulary) -> str:
    """The text of an encoding."""
    return b"".join(vocab.pieces[i] for i in ids)[1:].decode()


def encode_documents(df: DataFrame, model_path: str = DEFAULT_MODEL, n_best: int = 4, with_ids: bool = True, with_nbest: bool = False) -> DataFrame:
    """The rows of df, all columns, with piece_ids, n_pieces, scores, ids_sha256, nbest_sha256, decoded_ok [, nbest_ids].

    The text is encoded as it is, byte for byte, behind one space; a character without a piece goes to its bytes, and so
    does a literal U+2581. scores, nbest_sha256 and nbest_ids have an entry for each of the n_best segmentations, best
    first; of equal ones the order is fixed but arbitrary. Fewer entries mean that there are no more segmentations. A null
    or empty text has no pieces, scores [0.0]. The hashes are those of the ids as little-endian 32-bit numbers; ids_sha256
    is the first. decoded_ok: the decoded ids give the text again. Repeated rows get equal results, very long texts are
    encoded whole. Input columns with the names of added ones are replaced. with_ids=False leaves piece_ids out, and
    with_nbest adds the ids of all n_best.
    """
    added = ["piece_ids", "n_pieces", "scores", "ids_sha256", "nbest_sha256", "decoded_ok", "nbest_ids"]
    names = [c for c in df.columns if c not in added]
    plain = df.select(*[F.col(f"`{c}`") for c in names], F.col("text").cast("string").alias("_text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields if f.name != "_text")
    vocab = Vocabulary.load(model_path)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(vocab, n_best)
        for batch in batches:
            buf, offs = string_buffers(batch.column("_text"))
            for lo, hi in cuts(offs, 1 << 19):
                own = batch.slice(lo, hi - lo)
                ids, counts, scores, best, spaced = encoder.encode(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo])
                text, text_offs = decode_flat(ids, counts, vocab)
                _, want = _with_space(np.zeros(0, np.uint8) if offs[hi] == offs[lo] else buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo])
                if len(text) == len(spaced) and (text_offs == want).all() and (text == spaced).all():
                    ok = np.ones(hi - lo, bool)
                else:
                    ok = np.array([np.array_equal(text[a:b], spaced[c:d]) for a, b, c, d in zip(text_offs[:-1], text_offs[1:], want[:-1], want[1:])])
                sha = [[hashlib.sha256(x.astype("<i4").tobytes()).hexdigest() for x in row] for row in best]
                at = np.concatenate([[0], np.cumsum(counts)])
                out = {"piece_ids": pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids.astype(np.int32)))} if with_ids else {}
                out |= {"n_pieces": pa.array(counts.astype(np.int64)), "scores": pa.array(scores, pa.list_(pa.float64())), "ids_sha256": pa.array([x[0] for x in sha])}
                out |= {"nbest_sha256": pa.array(sha, pa.list_(pa.string())), "decoded_ok": pa.array(ok)}
                if with_nbest:
                    ends = np.concatenate([[0], np.cumsum([len(row) for row in best])])
                    out["nbest_ids"] = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), _arrays([x for row in best for x in row]))
                yield pa.RecordBatch.from_arrays([*[own.column(c) for c in names], *out.values()], [*names, *out])

    ids = "piece_ids array<int>, " if with_ids else ""
    more = ", nbest_ids array<array<int>>" if with_nbest else ""
    return plain.mapInArrow(run, f"{schema}, {ids}n_pieces long, scores array<double>, ids_sha256 string, nbest_sha256 array<string>, decoded_ok boolean{more}")


def decode_documents(df: DataFrame, ids: str = "piece_ids", text: str = "text", model_path: str = DEFAULT_MODEL) -> DataFrame:
    """The rows of df, all columns, with the text of a column of piece ids; a column of that name is replaced.

    Null ids give a null text, no ids an empty one. Bytes that are no UTF-8, which encode_documents never makes, become
    the replacement character.
    """
    names = [c for c in df.columns if c != text]
    plain = df.select(*[F.col(f"`{c}`") for c in names], F.col(f"`{ids}`").cast("array<int>").alias("_ids"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields if f.name != "_ids")
    vocab = Vocabulary.load(model_path)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column("_ids")
            counts = np.array([0 if n is None else n for n in pa.compute.list_value_length(column).to_pylist()], np.int64)
            raw, offs = decode_flat(column.flatten().to_numpy(zero_copy_only=False).astype(np.int64), counts, vocab)
            texts = [None if null else raw[a + 1 : b].tobytes().decode("utf-8", "replace") if b > a else "" for null, a, b in zip(column.is_null().to_pylist(), offs[:-1], offs[1:])]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], pa.array(texts, pa.string())], [*names, text])

    return plain.mapInArrow(run, f"{schema}, `{text}` string")
