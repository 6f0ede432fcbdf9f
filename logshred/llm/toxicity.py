"""Operator 5: toxicity of deobfuscated text by a noisy channel.

Writers hide words by leetspeak (1d10t), spacing (i d i o t, i.d.i.o.t) and repetition (iddiot, idiooot). A token that shows
any such sign is a lattice: every written character comes from one of a few letters, repeats the letter before, or is
noise, each at a channel cost. Viterbi decoding under a character trigram model of the corpus restores the word, which
then stands in the token's place. The restored text is scored by logistic regression over the words, and first bytes of
words, that tell the labels apart.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold_is
from .text import LOWER, NOT_SPACE, Hasher, cuts, lean, mix, row_index, string_buffers, word_spans

#: fixed values: letters that a written character may stand for
LEET = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c"}
NOISE = ".-_*'~^/\\"
_SUBSTITUTED, _ACCENTED, _REPEATED, _DROPPED, _KEPT_TWICE, _KEPT_THRICE = 1.5, 0.5, 1.5, 1.0, 0.0, 12.0
#: letters with marks, up to U+024F, by the letter that they decompose to
PLAIN = {ch: base for ch in map(chr, range(0xC0, 0x250)) if "a" <= (base := unicodedata.normalize("NFD", ch)[0].lower()) <= "z"}
PREFIX = 6
_A = ord("a")
_LETTER = np.zeros(256, bool)
_LETTER[_A : _A + 26] = True
_CORE = _LETTER.copy()
_CORE[0x30:0x3A] = True
_CORE[0x80:] = True
_SIGN = np.zeros(256, bool)
_SIGN[[ord(c) for c in LEET]] = True
_NOISE = np.zeros(256, bool)
_NOISE[[ord(c) for c in NOISE]] = True
#: a character that may be one of a word spelled out
_SPELLING = _LETTER | _SIGN


def decode(token: str, cost: np.ndarray) -> str:
    """The likeliest word behind a token of lower-case characters.

    cost[a, b, c] is the cost of letter c behind a and b, 0 standing for either end and 1 to 26 for a to z. States are the
    last two letters. A letter with a mark stands for the letter alone. Characters outside the lattice's alphabet end it:
    such a token stays as it is.
    """
    states: dict[tuple[int, int], tuple[float, str]] = {(0, 0): (0.0, "")}
    for ch in token:
        letters = [(ch, 0.0)] if "a" <= ch <= "z" else [(PLAIN[ch], _ACCENTED)] if ch in PLAIN else [(x, _SUBSTITUTED) for x in LEET.get(ch, "")]
        if not letters and ch not in NOISE:
            return token
        new: dict[tuple[int, int], tuple[float, str]] = {}
        for (a, b), (c0, out) in states.items():
            steps = [((b, ord(x) - _A + 1), c0 + extra + cost[a, b, ord(x) - _A + 1] + (_KEPT_THRICE if out[-2:] == x + x else _KEPT_TWICE if out[-1:] == x else 0.0), out + x) for x, extra in letters]
            if out and any(x == out[-1] for x, _ in letters):
                steps.append(((a, b), c0 + _REPEATED, out))
            if ch in NOISE or (ch in "!|+($" and out):
                steps.append(((a, b), c0 + _DROPPED, out))
            for state, total, text in steps:
                if state not in new or total < new[state][0]:
                    new[state] = (total, text)
        states = new
    (_, _), (_, out) = min(states.items(), key=lambda s: s[1][0] + cost[s[0][0], s[0][1], 0])
    return out or token


def decode_doubled(buf: np.ndarray, start: np.ndarray, end: np.ndarray, cost: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """decode() of many spans of letters a to z in which no letter stands three times in a row: bytes and offsets.

    A letter written twice is kept so, or was one. Behind a run of a letter there are two states, one and two letters
    kept; all spans go through the trellis together, one run after the other.
    """
    n = end - start
    token = np.repeat(np.arange(len(n)), n)
    flat = buf[np.arange(int(n.sum())) + np.repeat(start - (np.cumsum(n) - n), n)]
    fresh = np.ones(len(flat), bool)
    fresh[1:] = (flat[1:] != flat[:-1]) | (token[1:] != token[:-1])
    run_token, x = token[fresh], flat[fresh].astype(np.int64) - (_A - 1)
    double = np.diff(np.concatenate([np.flatnonzero(fresh), [len(flat)]])) == 2
    runs = np.bincount(run_token, minlength=len(n))
    number = np.arange(len(x)) - np.repeat(np.cumsum(runs) - runs, runs)
    order = np.argsort(number, kind="stable")
    before, last = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
    one, two = np.zeros(len(n)), np.full(len(n), np.inf)
    back = np.zeros(len(x), bool)
    for at in np.split(order, np.cumsum(np.bincount(number))[:-1]):
        t, c, d = run_token[at], x[at], double[at]
        a, b = one[t] + cost[before[t], last[t], c], two[t] + cost[last[t], last[t], c]
        back[at] = b < a
        best = np.minimum(a, b)
        one[t] = best + _REPEATED * d
        two[t] = np.where(d, best + cost[last[t], c, c] + _KEPT_TWICE, np.inf)
        before[t], last[t] = last[t], c
    kept_two = two + cost[last, last, 0] < one + cost[before, last, 0]
    both = np.empty(len(x), bool)  # whether a run keeps two letters: told by the run behind it, or by the end
    both[:-1] = back[1:]
    both[np.cumsum(runs) - 1] = kept_two
    keep = fresh.copy()
    keep[np.flatnonzero(fresh)[double & both] + 1] = True
    return flat[keep], np.concatenate([[0], np.cumsum(np.bincount(token[keep], minlength=len(n)))])


@lean
def character_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Letter trigram counts of the words of a to z in a partition."""
    total = np.zeros(27 * 27 * 27, np.int64)
    for batch in batches:
        buf, offs = string_buffers(batch.column(0))
        for lo, hi in cuts(offs, 1 << 19):
            b = LOWER[buf[offs[lo] : offs[hi]]]
            code = np.where(_LETTER[b], b - np.uint8(_A - 1), 0).astype(np.int64)
            # two ends before and one behind each run of letters; other characters are ends
            first = np.zeros(len(b) + 1, bool)
            first[offs[lo:hi] - offs[lo]] = True
            c = np.insert(code, np.flatnonzero(first[: len(b)]), 0)
            if len(c) < 3:
                continue
            c = np.concatenate([[0, 0], c, [0]])
            one, two, three = c[:-2], c[1:-1], c[2:]
            one = np.where(two == 0, 0, one)
            at = (two > 0) | (three > 0)
            total += np.bincount((one[at] * 27 + two[at]) * 27 + three[at], minlength=len(total))
    at = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at])], ["gram", "n"])


def character_costs(counts: np.ndarray) -> np.ndarray:
    """Negative log probabilities by Witten-Bell smoothing of trigrams by bigrams by single letters."""
    c = counts.reshape(27, 27, 27).astype(float)
    p = (c.sum(axis=(0, 1)) + 1) / (c.sum() + 27)
    for grams in (c.sum(axis=0), c):
        n, t = grams.sum(axis=-1, keepdims=True), (grams > 0).sum(axis=-1, keepdims=True)
        p = np.where(n > 0, (grams + t * p) / np.maximum(n + t, 1), p)
    return -np.log(p)


class Restorer:
    """Feature hashes of restored texts: of each word and of its first bytes."""

    def __init__(self, cost: np.ndarray, cache: int = 200_000) -> None:
        self.cost, self.limit, self.known, self.hasher, self.small = cost, cache, {}, Hasher(), Hasher()

    def _restore(self, token: bytes) -> bytes:
        if token not in self.known:
            if len(self.known) > self.limit:
                self.known.clear()
            text = re.sub(rb"(.)\1{2,}", rb"\1\1\1", token).decode("utf-8", "ignore")
            self.known[token] = decode(text, self.cost).encode()
        return self.known[token]

    @staticmethod
    def _spelled(buf: np.ndarray, start: np.ndarray, end: np.ndarray, row: np.ndarray) -> list[np.ndarray]:
        """Numbers of the tokens of each word that is spelled out: three or more characters in a row, with a letter."""
        run = np.flatnonzero((end - start == 1) & _SPELLING[buf[start]]) if len(start) else start
        cut = np.flatnonzero((np.diff(run) > 1) | (np.diff(row[run]) != 0)) + 1
        return [g for g in np.split(run, cut) if len(g) >= 3 and _LETTER[buf[start[g]]].any()]

    def _hashes(self, flat: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
        words = self.small.load(flat)
        return [words.spans(at[:-1], at[1:]), mix(words.spans(at[:-1], np.minimum(at[1:], at[:-1] + PREFIX)) ^ np.uint64(77))]

    def features(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hashes and their rows; buf is lower-cased."""
        start, end, counts = word_spans(buf, offs, NOT_SPACE)
        row = row_index(counts)
        n = len(buf)
        core = _CORE[buf]
        place = np.arange(n)
        next_core = np.full(n + 1, n)
        next_core[:n] = np.where(core, place, n)
        next_core = np.minimum.accumulate(next_core[::-1])[::-1]
        last_core = np.maximum.accumulate(np.where(core, place, -1)) if n else place
        s = next_core[start]
        e = last_core[np.maximum(end - 1, 0)] + 1 if n else end
        some = (s < end) & (e > s)
        spelled = self._spelled(buf, start, end, row)
        tokens = [bytes(buf[start[g]]) for g in spelled]
        owners = [row[g[:1]] for g in spelled]
        if spelled:
            some[np.concatenate(spelled)] = False
        start, end, s, e, row = start[some], end[some], s[some], e[some], row[some]
        upto = lambda mask: np.concatenate([[0], np.cumsum(mask)])
        letters, signs, noise = upto(_LETTER[buf]), upto(_SIGN[buf]), upto(_NOISE[buf])
        same = np.zeros(n + 1, bool)  # a letter like the one before
        same[1:n] = _LETTER[buf[1:]] & (buf[1:] == buf[:-1]) if n > 1 else False
        doubled, tripled = upto(same[:n]), upto(same[:n] & np.concatenate([[False], same[: n - 1]]) if n else same[:n])
        # one or two signs of money, at or exclamation right before the word, and of money or at right behind, belong to it
        lead = np.where((s - start <= 2) & (signs[s] - signs[start] == s - start), start, s)
        tail = np.where((end - e <= 2) & (signs[end] - signs[e] == end - e) & (buf[np.maximum(end - 1, 0)] != ord("!")), end, e)
        has = letters[e] > letters[s]
        # the first letter of a token is like no letter of the same token
        twice, thrice = doubled[e] - doubled[np.minimum(s + 1, n)], tripled[e] - tripled[np.minimum(s + 2, n)]
        odd = has & ((signs[tail] > signs[lead]) | (twice > 0) | (noise[e] > noise[s]))
        pure = odd & (letters[e] - letters[s] == tail - lead) & (thrice <= 0)
        hash_ = self.hasher.load(buf)
        out = [hash_.spans(s[~odd], e[~odd]), mix(hash_.spans(s[~odd], np.minimum(e, s + PREFIX)[~odd]) ^ np.uint64(77))]
        rows = [row[~odd]] * 2
        if pure.any():
            _, one, at = np.unique(hash_.spans(s[pure], e[pure]), return_index=True, return_inverse=True)
            found = self._hashes(*decode_doubled(buf, s[pure][one], e[pure][one], self.cost))
            out += [h[at] for h in found]
            rows += [row[pure]] * 2
        rest = odd & ~pure
        tokens += [bytes(buf[a:b]) for a, b in zip(lead[rest], tail[rest])]
        if tokens:
            words = [self._restore(t) for t in tokens]
            out += self._hashes(np.frombuffer(b"".join(words), np.uint8), np.concatenate([[0], np.cumsum([len(w) for w in words])]))
            rows += [np.concatenate([*owners, row[rest]])] * 2
        return np.concatenate(out), np.concatenate(rows)

    def by_row(self, column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        buf, offs = string_buffers(column)
        for lo, hi in cuts(offs, 1 << 19):
            yield lo, hi, *self.features(LOWER[buf[offs[lo] : offs[hi]]], offs[lo : hi + 1] - offs[lo])


def _feature_counts(cost: np.ndarray):
    """By feature: in how many toxic and other texts of a partition of (text, toxic) it occurs."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        restorer = Restorer(cost)
        for batch in batches:
            toxic = batch.column(1).to_numpy().astype(np.int64)
            for lo, _, f, row in restorer.by_row(batch.column(0)):
                pair = np.unique(np.stack([f, row.astype(np.uint64)]), axis=1)
                key, inverse = np.unique(pair[0], return_inverse=True)
                y = toxic[lo + pair[1].astype(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(np.bincount(inverse, weights=y).astype(np.int64)), pa.array(np.bincount(inverse, weights=1 - y).astype(np.int64))], ["feature", "toxic", "other"])

    return run


def _present(restorer: Restorer, features: np.ndarray, column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Rows and numbers of the chosen features that occur, each once."""
    for lo, hi, f, row in restorer.by_row(column):
        if len(features):
            at = np.searchsorted(features, f)
            at[at == len(features)] = 0
            ok = features[at] == f
            pair = np.unique(row[ok] * len(features) + at[ok])
            yield lo, hi, pair // len(features), pair % len(features)
        else:
            yield lo, hi, np.zeros(0, np.int64), np.zeros(0, np.int64)


def fit_logistic(rows: list[list[int]], y: np.ndarray, width: int, penalty: float = 0.1, rounds: int = 30) -> np.ndarray:
    """Weights and, last, the intercept, by Newton steps with a ridge penalty."""
    x = np.zeros((len(rows), width + 1))
    x[:, -1] = 1
    for i, at in enumerate(rows):
        x[i, at] = 1
    w = np.zeros(width + 1)
    ridge = np.full(width + 1, penalty)
    ridge[-1] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(ridge), x.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


def train(docs: DataFrame, labels: DataFrame, labelled_rows: int = 8000, features: int = 400) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(character costs, feature hashes, weights) from docs (doc_id, text) and labels (doc_id, toxic).

    The character model counts all of docs. labelled_rows bounds the labelled texts that are fitted on (those with the
    least hash of doc_id), features the number of features, chosen by the log-likelihood ratio against the labels.
    """
    grams = docs.select("text").mapInArrow(character_counts, "gram int, n long").groupBy("gram").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros(27 * 27 * 27)
    counts[grams.column("gram").to_numpy()] = grams.column("n").to_numpy()
    cost = character_costs(counts)
    known = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(labelled_rows)
    fitted = docs.join(F.broadcast(chosen), "doc_id").select("text", "toxic")  # at most labelled_rows rows of two numbers
    base = {r["toxic"]: r["count"] for r in fitted.groupBy("toxic").count().collect()}
    n1, n0 = base.get(1, 0), base.get(0, 0)
    if not n1 or not n0:
        return cost, np.zeros(0, np.uint64), np.array([6.0 if n1 else -6.0])
    a, b = F.col("toxic"), F.col("other")
    term = lambda o, e: F.when(o > 0, o * F.log(o / e)).otherwise(0.0)
    share = (a + b) / float(n1 + n0)
    gain = 2 * (term(a, share * n1) + term(b, share * n0) + term(n1 - a, (1 - share) * n1 + 1e-9) + term(n0 - b, (1 - share) * n0 + 1e-9))
    seen = fitted.mapInArrow(_feature_counts(cost), "feature long, toxic long, other long").groupBy("feature").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))
    best = seen.where(a + b >= 3).withColumn("gain", gain).where("gain > 10.83").orderBy(F.desc("gain"), "feature").limit(features).select("feature").toArrow()
    hashes = np.sort(best.column(0).to_numpy().view(np.uint64))

    @lean
    def present(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        restorer = Restorer(cost)
        for batch in batches:
            for lo, hi, row, at in _present(restorer, hashes, batch.column(0)):
                groups = np.split(at, np.searchsorted(row, np.arange(1, hi - lo)))
                yield pa.RecordBatch.from_arrays([batch.column(1).slice(lo, hi - lo), pa.array([g.tolist() for g in groups], pa.list_(pa.int32()))], ["toxic", "at"])

    rows = fitted.mapInArrow(present, "toxic int, at array<int>").toArrow()
    return cost, hashes, fit_logistic(rows.column("at").to_pylist(), rows.column("toxic").to_numpy().astype(float), len(hashes))


def score(df: DataFrame, model: tuple[np.ndarray, np.ndarray, np.ndarray]) -> DataFrame:
    """The rows of df, all columns, with score (0 to 1) and predicted (score >= 0.5), from their text alone.

    Null, empty and word-less texts get the intercept's score. Repeated rows get equal scores, very long texts are read
    whole. Input columns named score or predicted are replaced.
    """
    cost, features, weights = model
    names = [c for c in df.columns if c not in ("score", "predicted")]
    plain = df.select(*[F.col(f"`{c}`") for c in names], F.col("text").cast("string").alias("_text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields if f.name != "_text")

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        restorer = Restorer(cost)
        for batch in batches:
            for lo, hi, row, at in _present(restorer, features, batch.column("_text")):
                z = weights[-1] + np.bincount(row, weights=weights[at], minlength=hi - lo)
                p = 1 / (1 + np.exp(-np.clip(z, -500, 500)))
                own = batch.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*[own.column(c) for c in names], pa.array(p), pa.array((p >= 0.5).astype(np.int32))], [*names, "score", "predicted"])

    return plain.mapInArrow(run, f"{schema}, score double, predicted int")


def learn_and_score(docs: DataFrame, labels: DataFrame, held_out_fold: int = 0) -> DataFrame:
    """score() with a model of the rows whose crc32 fold isn't held_out_fold, which held_out marks."""
    inside = lambda df: df.where(~fold_is(held_out_fold))
    model = train(inside(docs.select("doc_id", "text")), inside(labels.select("doc_id", "toxic")))
    return score(docs, model).withColumn("held_out", fold_is(held_out_fold))
