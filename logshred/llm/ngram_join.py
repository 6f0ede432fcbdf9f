"""Operator 6: similarity self-join on word shingles by vertical partitioning.

The global order of shingles is the order of their 64-bit hashes; its ranges are the fragments. Every document is
cut into one segment a fragment, and each fragment is worked on alone:

1. A fragment counts, for each distinct shingle set, how many of its shingles occur in another set. The partial
   counts are summed per set. A set of which less than the threshold share is shared with anybody has no partner and
   goes; on prose that is most of the data, after a single shuffle of packed segments.
2. What is left is linked to the holders of its minimum hashes under a few permutations. That joins near copies of
   one text into components at a cost linear in their number.
3. Sets that share one of their rarest shingles (prefix filter in document-frequency order) but lie in different
   components meet in blocks. There partial overlaps are counted fragment by fragment, summed per pair and compared
   with the exact threshold. Only links leave the block, never the pairs.
4. Links never leave a component, and every component is known by then. All pairs inside one are tested in the same kind
   of blocks, each pair in one block; what leaves a block is the links, or their number by set.

Identical sets are one node throughout, so groups of copies cost one row each. Shingles of very many sets, such as a
licence's, would fill a fragment by themselves: chunks report what is frequent in them, and shingles whose reports add up
go around the fragments, straight to their sets, as shared by all and last in the order of rarity. Integer arithmetic
decides links.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, parts, written
from .graph import components
from .text import LOWER, NOT_SPACE, Hasher, cuts, lean, mix, ngram_hashes, row_index, string_buffers, word_spans

#: stands for the document frequency of a shingle that is kept out of the fragments; frequencies that are sent end below it
_HOT_DF = (1 << 31) - 1
#: bytes of a shingle's hash that are sent besides the number of its fragment
_LOCAL_BYTES = 6
#: a chunk reports shingles that so many of its sets have
_REPORTED = 4
#: bytes of a block behind which a worker hands its memory back
_LARGE_BLOCK = 4 << 20
_SALTS = (0x51ED270B9F652295, 0xA24BAED4963EE407, 0x9FB21C651E98DF25)


def shingle_sets(buf: np.ndarray, offs: np.ndarray, k: int, hasher: Hasher) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all rows, row after row, and how many each row has."""
    n = len(offs) - 1
    start, end, counts = word_spans(buf, offs, NOT_SPACE)
    words = hasher.load(buf).spans(start, end)
    row = row_index(counts)
    grams = ngram_hashes(words, k)
    inside = row[: len(grams)] == row[k - 1 : k - 1 + len(grams)]
    r, g = row[: len(grams)][inside], grams[inside]
    few = np.flatnonzero((counts > 0) & (counts < k))
    if len(few):  # the whole sequence is the one shingle
        first = np.cumsum(counts) - counts
        g = np.concatenate([g, np.array([ngram_hashes(words[first[i] : first[i] + counts[i]], int(counts[i]))[0] for i in few], np.uint64)])
        r = np.concatenate([r, few])
    order = np.lexsort((g, r))
    r, g = r[order], g[order]
    new = np.ones(len(g), bool)
    new[1:] = (r[1:] != r[:-1]) | (g[1:] != g[:-1])
    r, g = r[new], g[new]
    return g, np.bincount(r, minlength=n)


def set_signatures(g: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums that depend on the set alone."""
    ends = np.concatenate([[0], np.cumsum(counts)])
    out = []
    for salt in _SALTS[:2]:
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(g ^ np.uint64(salt)))])
        out.append((sums[ends[1:]] - sums[ends[:-1]]).astype(np.int64))
    return out[0], out[1]


def _one_each(a: np.ndarray, b: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Marks one row of each distinct set that isn't empty."""
    keep = np.zeros(len(counts), bool)
    keep[np.unique(np.stack([a, b]), axis=1, return_index=True)[1]] = True
    return keep & (counts > 0)


def _shift(fragments: int) -> np.uint64:
    """How many low bits of a hash are left out, so that its place in a fragment fits into _LOCAL_BYTES."""
    return np.uint64(max(0, ((1 << 64) // fragments).bit_length() - 8 * _LOCAL_BYTES))


def local_bytes(g: np.ndarray, fragment: int, fragments: int) -> bytes:
    """Hashes of one fragment by their place in it. Two of a fragment that share it are taken as one, with a chance of
    about 1e-8 each at fragments of some megabytes, whatever the size of the input."""
    local = (g - np.uint64(fragment * ((1 << 64) // fragments + 1))) >> _shift(fragments)
    return np.ascontiguousarray(local.view(np.uint8).reshape(-1, 8)[:, :_LOCAL_BYTES]).tobytes()


def from_local(raw: np.ndarray, fragment: int, fragments: int) -> np.ndarray:
    out = np.zeros((len(raw) // _LOCAL_BYTES, 8), np.uint8)
    out[:, :_LOCAL_BYTES] = raw.reshape(-1, _LOCAL_BYTES)
    return (out.view(np.uint64).ravel() << _shift(fragments)) + np.uint64(fragment * ((1 << 64) // fragments + 1))


def planes(x: np.ndarray) -> bytes:
    """Small numbers as 32 bits, all lowest bytes first: the upper bytes, nearly all zero, then compress to almost nothing."""
    return np.ascontiguousarray(x.astype(np.int32).view(np.uint8).reshape(-1, 4).T).tobytes()


def from_planes(raw: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(raw.reshape(4, -1).T).view(np.int32).ravel()


def _signed(df: DataFrame, k: int, chunk_bytes: int) -> DataFrame:
    """(doc_id, version, n, s1, s2) of each row; with n = -1, s1 is a shingle that s2 sets of a chunk have."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for batch in batches:
            buf, offs = string_buffers(batch.column(1))
            names = ["doc_id", "version", "n", "s1", "s2"]
            for lo, hi in cuts(offs, chunk_bytes):
                g, counts = shingle_sets(LOWER[buf[offs[lo] : offs[hi]]], offs[lo : hi + 1] - offs[lo], k, hasher)
                a, b = set_signatures(g, counts)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(2).slice(lo, hi - lo), pa.array(counts.astype(np.int64)), pa.array(a), pa.array(b)], names)
                often, times = np.unique(g[_one_each(a, b, counts)[row_index(counts)]], return_counts=True)
                often, times = often[times >= _REPORTED], times[times >= _REPORTED]
                if len(often):
                    none = pa.nulls(len(often), pa.int64())
                    yield pa.RecordBatch.from_arrays([none, none, pa.array(np.full(len(often), -1)), pa.array(often.view(np.int64)), pa.array(times.astype(np.int64))], names)

    return df.mapInArrow(run, "doc_id long, version long, n long, s1 long, s2 long")


def _segments(df: DataFrame, k: int, fragments: int, hot: np.ndarray, chunk_bytes: int) -> DataFrame:
    """(fragment, blob): the segments of the documents of one chunk in one fragment, packed.

    Hot shingles are dealt by their set, to fragments below 0.
    """

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        width = np.uint64((1 << 64) // fragments + 1)
        for batch in batches:
            buf, offs = string_buffers(batch.column(0))
            for lo, hi in cuts(offs, chunk_bytes):
                g, counts = shingle_sets(LOWER[buf[offs[lo] : offs[hi]]], offs[lo : hi + 1] - offs[lo], k, hasher)
                a, b = set_signatures(g, counts)
                row = row_index(counts)
                at = _one_each(a, b, counts)[row]  # copies in this chunk go
                row, g = row[at], g[at]
                frag = (g // width).astype(np.int64)
                if len(hot) and len(g):
                    place = np.minimum(np.searchsorted(hot, g), len(hot) - 1)
                    frag = np.where(hot[place] == g, -1 - a[row] % fragments, frag)
                order = np.lexsort((row, frag))
                row, g, frag = row[order], g[order], frag[order]
                ids, blobs = [], []
                for f, t in zip(*_runs(frag)):
                    docs, each = np.unique(row[f:t], return_counts=True)
                    ids.append(int(frag[f]))
                    hashes = g[f:t].tobytes() if ids[-1] < 0 else local_bytes(g[f:t], ids[-1], fragments)
                    blobs.append(b"".join([np.int64(len(docs)).tobytes(), a[docs].tobytes(), b[docs].tobytes(), planes(counts[docs]), planes(each), hashes]))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary())], ["fragment", "blob"])

    return df.mapInArrow(run, "fragment int, blob binary")


def _runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Begin and end of each run of equal values."""
    if not len(x):
        z = np.zeros(0, np.int64)
        return z, z
    cut = np.flatnonzero(x[1:] != x[:-1]) + 1
    return np.concatenate([[0], cut]), np.concatenate([cut, [len(x)]])


def _shared(fragments: int):
    @lean
    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _shared_of(key[0].as_py(), fragments, batches)

    return run


def _shared_of(fragment: int, fragments: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one fragment: the shingles that two or more sets have, with their document frequency, by set."""
    columns: list[list[np.ndarray]] = [[], [], [], [], []]
    for batch in batches:
        for blob in batch.column(1):
            raw, at = blob.as_buffer(), 8
            m = int(np.frombuffer(raw, np.int64, 1)[0])
            for k in (0, 1):
                columns[k].append(np.frombuffer(raw, np.int64, m, at))
                at += 8 * m
            for k in (2, 3):
                columns[k].append(from_planes(np.frombuffer(raw, np.uint8, 4 * m, at)))
                at += 4 * m
            columns[4].append(np.frombuffer(raw, np.uint64, -1, at) if fragment < 0 else from_local(np.frombuffer(raw, np.uint8, -1, at), fragment, fragments))
    s1, s2, n, each = (np.concatenate(columns[k]) for k in range(4))
    g = np.concatenate(columns[4])
    columns.clear()
    row = np.repeat(np.arange(len(each), dtype=np.int32), each)
    order = np.lexsort((s2, s1))
    same = np.zeros(len(order), bool)
    same[1:] = (np.diff(s1[order]) == 0) & (np.diff(s2[order]) == 0)
    if same.any():  # the same set out of another chunk
        dropped = np.zeros(len(order), bool)
        dropped[order[same]] = True
        at = ~dropped[row]
        row, g = row[at], g[at]
    if fragment < 0:  # hot shingles, dealt by their sets
        often, df = np.arange(len(g)), np.full(len(g), _HOT_DF)
    else:
        order = np.argsort(g)
        ordered = g[order]
        same = ordered[1:] == ordered[:-1]
        twice = np.zeros(len(g), bool)
        twice[1:] = same
        twice[:-1] |= same
        often, ordered = order[twice], ordered[twice]
        del order, same, twice
        f, t = _runs(ordered)
        df = np.minimum(np.repeat(t - f, t - f), _HOT_DF - 1)
    by_row = np.argsort(row[often], kind="stable")
    often, df = often[by_row], df[by_row]
    row, g = row[often], g[often]
    f, t = _runs(row)
    docs = row[f]
    blobs = [g[x:y].tobytes() + planes(df[x:y]) for x, y in zip(f, t)]
    yield pa.RecordBatch.from_arrays(
        [pa.array(s1[docs]), pa.array(s2[docs]), pa.array(n[docs].astype(np.int64)), pa.array((t - f).astype(np.int64)), pa.array(blobs, pa.binary())], ["s1", "s2", "n", "shared", "blob"]
    )


def _unpack(blobs: list) -> tuple[np.ndarray, np.ndarray]:
    """Hashes in ascending order, and their document frequencies, of one set."""
    g, df = [], []
    for blob in blobs:
        n = len(blob) // 12
        g.append(np.frombuffer(blob, np.uint64, n))
        df.append(from_planes(np.frombuffer(blob, np.uint8, -1, 8 * n)).astype(np.int64))
    g, df = np.concatenate(g), np.concatenate(df)
    order = np.argsort(g)
    return g[order], df[order]


def needed(na, nb, percent: int):
    """The least overlap of sets of these sizes for percent * union <= 100 * overlap."""
    return -((-percent * (na + nb)) // (100 + percent))


def _prefixes(percent: int):
    """Of each surviving set: its minimum under each permutation, and its rarest shingles that could be shared."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, n = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            out: list[list] = [[], [], []]
            for i, blobs in enumerate(batch.column(2).to_pylist()):
                g, df = _unpack(blobs)
                for r, salt in enumerate(_SALTS):
                    out[0].append(ids[i])
                    out[1].append(r)
                    out[2].append(int(mix(g ^ np.uint64(salt)).min().astype(np.int64)))
                allowed = int(n[i]) - int(-((-percent * int(n[i])) // 100)) + 1 - (int(n[i]) - len(g))
                rare = g[np.lexsort((g, df))][: max(0, allowed)]
                out[0] += [ids[i]] * len(rare)
                out[1] += [-1] * len(rare)
                out[2] += rare.astype(np.int64).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int32()), pa.array(out[2], pa.int64())], ["id", "kind", "key"])

    return run


def _star_links(percent: int):
    """Links among rows (u, n, g, v, vn, vg): the exact test of each set against its hub."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            u, n, v, vn = (batch.column(i).to_numpy() for i in (0, 1, 3, 4))
            hit = np.zeros(len(u), bool)
            for i, (x, y) in enumerate(zip(batch.column(2).to_pylist(), batch.column(5).to_pylist())):
                both = np.intersect1d(_unpack(x)[0], _unpack(y)[0], assume_unique=True)
                hit[i] = len(both) >= needed(int(n[i]), int(vn[i]), percent)
            yield pa.RecordBatch.from_arrays([pa.array(u[hit]), pa.array(v[hit])], ["u", "v"])

    return run


def _block_links(percent: int, count: bool = False, fragment_width: int = 2048):
    """Links between the sets of two blocks (or within one), of different components, by summed partial overlaps.

    With count, rows (id, links) with the number of the links of each set in this block. Memory of large blocks is handed
    back after each; there can be very many small ones.
    """

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        same_block = key[1].as_py() == key[2].as_py()
        cols = pa.Table.from_batches(list(batches))
        ids, n, most, comp, side = (cols.column(c).to_numpy() for c in ("id", "n", "most", "component", "side"))
        sets = [_unpack(x)[0] for x in cols.column("g").to_pylist()]
        left = np.arange(len(ids)) if same_block else np.flatnonzero(side == 0)
        right = left if same_block else np.flatnonzero(side == 1)
        if not len(left) or not len(right):
            return
        must = needed(n[left][:, None], n[right][None, :], percent)
        open_ = (comp[left][:, None] != comp[right][None, :]) & (n[left][:, None] <= most[right][None, :]) & (n[right][None, :] <= most[left][:, None])
        if same_block:
            open_ &= ids[left][:, None] < ids[right][None, :]
        if not open_.any():
            return
        rows_l, rows_r = np.flatnonzero(open_.any(axis=1)), np.flatnonzero(open_.any(axis=0))
        must, open_ = must[np.ix_(rows_l, rows_r)], open_[np.ix_(rows_l, rows_r)]
        left, right = left[rows_l], right[rows_r]
        flat = lambda rows: (np.repeat(np.arange(len(rows)), [len(sets[i]) for i in rows]), np.concatenate([sets[i] for i in rows]))
        (lr, lg), (rr, rg) = flat(left), flat(right)
        common = np.intersect1d(lg, rg)
        total = np.zeros(must.shape, np.float32)
        li, ri = np.searchsorted(common, lg), np.searchsorted(common, rg)
        li, ri = np.minimum(li, max(0, len(common) - 1)), np.minimum(ri, max(0, len(common) - 1))
        if len(common):
            ok = common[li] == lg
            lr, li = lr[ok], li[ok]
            ok = common[ri] == rg
            rr, ri = rr[ok], ri[ok]
        for f in range(0, len(common), fragment_width):  # one fragment of the global order after the other
            width = min(fragment_width, len(common) - f)
            a, b = np.zeros((len(left), width), np.float32), np.zeros((len(right), width), np.float32)
            at = (li >= f) & (li < f + width)
            a[lr[at], li[at] - f] = 1
            at = (ri >= f) & (ri < f + width)
            b[rr[at], ri[at] - f] = 1
            total += a @ b.T
        x, y = np.nonzero(open_ & (total >= must))
        if len(x) and count:
            some, each = np.unique(np.concatenate([ids[left[x]], ids[right[y]]]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(each)], ["id", "links"])
        elif len(x):
            yield pa.RecordBatch.from_arrays([pa.array(ids[left[x]]), pa.array(ids[right[y]])], ["u", "v"])

    emptied = lean(run)

    def sized(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = list(batches)
        yield from (emptied if sum(b.nbytes for b in own) > _LARGE_BLOCK else run)(key, iter(own))

    return sized


def _blocks(met: DataFrame, block_rows: int, block_cells: int) -> DataFrame:
    """Rows (label, id, n, most, component, g) dealt to pairs of blocks (label, i, j) of bounded rows and cells."""
    n_blocks = met.groupBy("label").agg(F.greatest(F.ceil(F.count("*") / block_rows), F.ceil(F.sum("n") / block_cells)).cast("int").alias("blocks"))
    met = met.join(n_blocks, "label").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    other_block = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    return met.withColumn("with", other_block).select(
        "label", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), F.when(F.col("block") <= F.col("with"), 0).otherwise(1).alias("side"), "id", "n", "most", "component", "g"
    )


def hot_shingles(signed: DataFrame, hot_sets: int, most: int = 1 << 20) -> np.ndarray:
    """Shingles that chunks have reported for hot_sets sets or more, in order; never more than `most` of them.

    A shingle counts as hot from 1 / most of all shingles on at the least, so their number, and what is broadcast, is
    bounded. One that isn't hot is in fewer sets than that, and one more a chunk and report, at the most.
    """
    total = signed.where("n > 0").agg(F.sum("n")).first()[0] or 0
    limit = max(hot_sets, -(-int(total) // most))
    found = signed.where("n = -1").groupBy("s1").agg(F.sum("s2").alias("sets")).where(F.col("sets") >= limit).select("s1").toArrow()
    return np.sort(found.column(0).to_numpy().view(np.uint64))


def _spanning_links(df: DataFrame, k: int, percent: int, block_rows: int, block_cells: int, hot_sets: int, chunk_bytes: int, fragment_bytes: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(signed, alive, links): links that span every component, and the sets (id, n, g, most) that may have any."""
    docs = df.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.xxhash64(F.col("text").cast("string")).alias("version"))
    told = written(_signed(docs, k, chunk_bytes), "join-signed")
    hot, signed = hot_shingles(told, hot_sets), told.where("n >= 0")
    # written, so that the join of a set with very many rows is split over tasks
    reps = written(signed.where("n > 0 and doc_id is not null").groupBy("s1", "s2", "n").agg(F.min("doc_id").alias("rep")), "join-reps")
    fragments = parts(docs, fragment_bytes)
    seen = _segments(docs.where("doc_id is not null").select("text"), k, fragments, hot, chunk_bytes).groupBy("fragment").applyInArrow(_shared(fragments), "s1 long, s2 long, n long, shared long, blob binary")
    alive = seen.groupBy("s1", "s2", "n").agg(F.sum("shared").alias("shared"), F.collect_list("blob").alias("g")).where(F.col("shared") * 100 >= F.col("n") * percent)
    # a partner of size m needs an overlap of percent * (n + m) / (100 + percent), and shared bounds the overlap
    most = F.floor(F.col("shared") * (100 + percent) / F.lit(percent)).cast("long") - F.col("n")
    alive = durable(alive.join(reps, ["s1", "s2", "n"]).select(F.col("rep").alias("id"), "n", "g", most.alias("most")))
    keys = durable(alive.select("id", "n", "g").mapInArrow(_prefixes(percent), "id long, kind int, key long"))

    mins = keys.where("kind >= 0")
    # hubs and lists are written for the same reason as reps
    hubs = written(mins.groupBy("kind", "key").agg(F.min("id").alias("v"), F.count("*").alias("m")).where("m > 1"), "join-hubs")
    stars = mins.join(hubs, ["kind", "key"]).where("id <> v").select(F.col("id").alias("u"), "v").distinct()
    own = alive.select(F.col("id").alias("u"), "n", "g").join(stars, "u")
    other = alive.select(F.col("id").alias("v"), F.col("n").alias("vn"), F.col("g").alias("vg"))
    near = durable(own.join(other, "v").select("u", "n", "g", "v", "vn", "vg").mapInArrow(_star_links(percent), "u long, v long"))
    comp = components(near).withColumnRenamed("node", "id")

    rare = keys.where("kind < 0").select("id", "key").join(comp, "id", "left").withColumn("component", F.coalesce("component", "id"))
    lists = written(rare.groupBy("key").agg(F.min("component").alias("label"), F.max("component").alias("high")).where("label <> high"), "join-lists")
    met = rare.join(lists, "key").select("label", "id", "component").distinct()
    met = durable(met.join(alive, "id"))
    far = _blocks(met, block_rows, block_cells).groupBy("label", "i", "j").applyInArrow(_block_links(percent), "u long, v long")
    signed = signed.join(reps, ["s1", "s2", "n"], "left").select("doc_id", "version", "n", "s1", "s2", "rep")
    return signed, alive, near.unionByName(durable(far.distinct()))


def _inside(alive: DataFrame, comp: DataFrame, block_rows: int, block_cells: int) -> DataFrame:
    """Blocks of all pairs inside the components (node, component) of three sets or more; two sets are linked as they are."""
    large = comp.groupBy("component").agg(F.count("*").alias("m")).where("m > 2").select("component")
    label = comp.join(large, "component").select(F.col("node").alias("id"), F.col("component").alias("label"))
    return _blocks(durable(alive.join(label, "id").withColumn("component", F.col("id"))), block_rows, block_cells).groupBy("label", "i", "j")


def similarity_links(
    df: DataFrame, k: int = 5, percent: int = 80, block_rows: int = 512, block_cells: int = 1 << 20, hot_sets: int = 10_000, chunk_bytes: int = 2 << 20, fragment_bytes: int = 4 << 20
) -> tuple[DataFrame, DataFrame]:
    """(signed, links) of documents (doc_id, text).

    signed has a row (doc_id, version, n, s1, s2, rep) for each input row; version is a hash of the text, rep is the least doc_id with the same shingle set, null
    for an empty set. links (u, v) with u > v are all links between reps, each once. Their number grows with the square of
    a group of near copies; near_duplicate_components counts them without a row for each.
    """
    signed, alive, links = _spanning_links(df, k, percent, block_rows, block_cells, hot_sets, chunk_bytes, fragment_bytes)
    inside = _inside(alive, components(links), block_rows, block_cells).applyInArrow(_block_links(percent), "u long, v long")
    return signed, links.unionByName(inside).select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def near_duplicate_components(
    df: DataFrame,
    k: int = 5,
    percent: int = 80,
    with_links: bool = True,
    block_rows: int = 512,
    block_cells: int = 1 << 20,
    hot_sets: int = 10_000,
    chunk_bytes: int = 2 << 20,
    fragment_bytes: int = 4 << 20,
    with_version: bool = False,
) -> DataFrame:
    """doc_id, n_shingles, component_id, n_links of every row of documents (doc_id, text); other columns are not read.

    Sets are distinct k-word shingles (A-Z lower-cased, words between ASCII white space); a text of fewer words is one
    shingle; null, empty and blank texts have none and are linked with nothing: component_id is their own doc_id. Rows
    link when 100 * overlap >= percent * union. component_id is the least doc_id reachable. n_links is the number of
    other sets that the row's set is linked with; copies, which have the same set, are not among them. Without with_links
    there is no n_links. Repeated rows and repeated doc_ids each give a row. A null doc_id takes no part in links, has a
    null component_id and no links. Very long texts are read whole. An empty table gives an empty result. with_version
    adds version, the hash of the text, which tells rows of one doc_id apart.

    chunk_bytes (of text) and fragment_bytes (of the input) bound what a task holds; a row goes from each chunk to each
    fragment, so both should grow with the executors' memory at 100 TB. None of the sizes changes the result.
    """
    signed, alive, links = _spanning_links(df, k, percent, block_rows, block_cells, hot_sets, chunk_bytes, fragment_bytes)
    found = comp = components(links)
    if with_links:
        comp = durable(comp)
        counts = _inside(alive, comp, block_rows, block_cells).applyInArrow(_block_links(percent, count=True), "id long, links long")
        counts = counts.groupBy("id").agg(F.sum("links").alias("n_links")).withColumnRenamed("id", "node")
        found = comp.join(counts, "node", "left").withColumn("n_links", F.coalesce("n_links", F.lit(1)))
    found = signed.join(found.withColumnRenamed("node", "rep"), "rep", "left")
    out = ["doc_id", *["version"] * with_version, F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "rep", "doc_id")).alias("component_id")]
    # the set of a null doc_id may be another row's
    return found.select(*out, F.when(F.col("doc_id").isNotNull(), F.coalesce("n_links", F.lit(0))).otherwise(0).alias("n_links")) if with_links else found.select(*out)
