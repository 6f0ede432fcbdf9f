"""Values cut into structures and fragments over Arrow batches, for the passes that go through every line of a log.

Fragments hold ASCII letters and digits alone, so they lie in the bytes of a batch as they are, and all other bytes are the
structures. One batch costs some passes over its bytes, whatever the number of variables, and no object for each value.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import spec

_ALNUM = np.zeros(256, bool)
_CLASS = np.zeros(256, np.int32)
for _bit, _chars in spec.CLASSES:
    for _c in range(ord(_chars[0]), ord(_chars[2]) + 1):
        _ALNUM[_c], _CLASS[_c] = True, _bit

#: what partial() adds to block_id, template_id, var, sketch and slot
PARTS = ("n long", "min_val string", "max_val string", "type_mask int", "max_len int", "min_len int", "lead_zero int", "min_int long", "max_int long")


@dataclass
class Cut:
    """Values that aren't null: the rows they are of, their structures, and all their fragments one after the other."""

    rows: np.ndarray
    sketches: pa.DictionaryArray
    #: of each fragment: the value's place, its own place in the value, its length
    value: np.ndarray
    slot: np.ndarray
    length: np.ndarray
    fragments: pa.StringArray

    def keep(self, kept: np.ndarray) -> Cut:
        """Of the given values alone."""
        if kept.all():
            return self
        own, place = kept[self.value], np.cumsum(kept) - 1
        return Cut(self.rows[kept], self.sketches.filter(pa.array(kept)), place[self.value[own]], self.slot[own], self.length[own], self.fragments.filter(pa.array(own)))


def _strings(data: np.ndarray, lengths: np.ndarray) -> pa.StringArray:
    ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.StringArray.from_buffers(len(lengths), pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(data)))


def _buffers(values: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
    offs = np.frombuffer(values.buffers()[1], np.int32)[values.offset : values.offset + len(values) + 1]
    data = values.buffers()[2]
    return np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None else np.zeros(0, np.uint8), (offs - offs[0]).astype(np.int64)


def cut(column: pa.StringArray) -> Cut:
    rows = np.flatnonzero(column.is_valid().to_numpy(zero_copy_only=False))
    if not len(rows):
        none = np.zeros(0, np.int64)
        return Cut(none, pa.array([], pa.string()).dictionary_encode(), none, none, none, pa.array([], pa.string()))
    data, offs = _buffers(column.drop_null() if column.null_count else column)
    alnum = _ALNUM[data]
    before = np.concatenate([[0], np.cumsum(alnum)])  # alphanumeric bytes before each byte
    at = np.flatnonzero(~alnum & ((data & 0xC0) != 0x80))  # one separator a character, however many bytes it has
    of = np.searchsorted(offs, at, side="right") - 1
    each = np.bincount(of, minlength=len(rows))
    first = np.cumsum(each + 1) - each - 1
    start, end = np.empty(len(rows) + len(at), np.int64), np.empty(len(rows) + len(at), np.int64)
    behind = np.arange(len(at)) + of
    start[first], start[behind + 1] = offs[:-1], at
    end[first + each], end[behind] = offs[1:], at
    length = before[end] - before[start]
    value = np.repeat(np.arange(len(rows)), each + 1)
    sketches = _strings(data[~alnum], np.diff(offs) - np.diff(before[offs]))
    return Cut(rows, sketches.dictionary_encode(), value, np.arange(len(value)) - first[value], length, _strings(data[alnum], length))


def masks(c: Cut) -> np.ndarray:
    """The character classes of each fragment."""
    out, some = np.zeros(len(c.length), np.int32), c.length > 0
    if some.any():
        data, offs = _buffers(c.fragments)
        out[some] = np.bitwise_or.reduceat(_CLASS[data], offs[:-1][some])
    return out


def known(cuts: dict[str, Cut], template: np.ndarray, sketches: dict[tuple[int, str], list[str]], variables: dict[int, list[str]]) -> np.ndarray:
    """The rows whose template is known (not -1) and of which every value has a known structure."""
    ok = np.isin(template, list(variables))
    for v, c in cuts.items():
        had = np.zeros(len(template), bool)
        had[c.rows] = True
        codes, words = c.sketches.indices.to_numpy(), c.sketches.dictionary
        for t, own in variables.items():
            if v in own:
                good = had.copy()
                good[c.rows] = pc.is_in(words, pa.array(sketches[t, v], pa.string())).to_numpy(zero_copy_only=False)[codes] if len(codes) else False
                ok &= good | (template != t)
    return ok


def _ids(column: pa.Array) -> np.ndarray:
    """template_id, -1 for none."""
    return column.fill_null(-1).to_numpy(zero_copy_only=False)


def partial(blocks: pa.Array, template: np.ndarray, var: str, c: Cut) -> pa.RecordBatch:
    """Specifications of one variable's units over one batch."""
    block = blocks.dictionary_encode(null_encoding="encode")
    nt, ns, nf = int(template.max()) + 1, max(1, len(c.sketches.dictionary)), int(c.slot.max()) + 1
    unit = (block.indices.to_numpy()[c.rows].astype(np.int64) * nt + template[c.rows]) * ns + c.sketches.indices.to_numpy()
    coded = pa.array(unit[c.value] * nf + c.slot).dictionary_encode()
    k, key = coded.indices.to_numpy(), coded.dictionary.to_numpy()
    mask = masks(c)
    every = np.zeros(len(key), np.int32)
    np.bitwise_or.at(every, k, mask)
    short = (mask == 1) & (c.length <= 18)
    number = pc.cast(pc.if_else(pa.array(short), c.fragments, pa.scalar(None, pa.string())), pa.int64())
    data, offs = _buffers(c.fragments)
    two = np.flatnonzero(c.length >= 2)
    zero = np.zeros(len(k), np.int32)
    zero[two] = (data[offs[two]] == 48) & (data[offs[two] + 1] >= 48) & (data[offs[two] + 1] <= 57)
    table = pa.table({"k": pa.array(k), "f": c.fragments, "l": pa.array(c.length.astype(np.int32)), "z": pa.array(zero), "i": number})
    g = table.group_by("k", use_threads=False).aggregate([("f", "count"), ("f", "min"), ("f", "max"), ("l", "max"), ("l", "min"), ("z", "max"), ("i", "min"), ("i", "max")]).combine_chunks()
    at = g["k"].to_numpy()
    key, col = key[at], lambda name: g[name].combine_chunks()
    unit = key // nf
    columns = {"block_id": block.dictionary.take(pa.array(unit // ns // nt)), "template_id": pa.array((unit // ns % nt).astype(np.int32)), "var": pa.array([var] * len(key), pa.string()), "sketch": c.sketches.dictionary.take(pa.array(unit % ns)), "slot": pa.array((key % nf).astype(np.int32))}
    columns |= {"n": col("f_count"), "min_val": col("f_min"), "max_val": col("f_max"), "type_mask": pa.array(every[at]), "max_len": col("l_max"), "min_len": col("l_min"), "lead_zero": col("z_max"), "min_int": col("i_min"), "max_int": col("i_max")}
    return pa.RecordBatch.from_pydict(columns)


def _given(batch: pa.RecordBatch, variables: dict[int, list[str]], sketches: dict[tuple[int, str], list[str]]) -> tuple[np.ndarray, dict[str, Cut], np.ndarray]:
    """template_id by row, the cut values of each variable, and the rows that are no outliers."""
    template = _ids(batch.column("template_id"))
    cuts = {v: cut(batch.column(f"_v_{v}")) for v in dict.fromkeys(v for own in variables.values() for v in own)}
    ok = known(cuts, template, sketches, variables)
    return template, cuts, ok & _bools(batch.column("ok")) if "ok" in batch.schema.names else ok


def _bools(column: pa.Array) -> np.ndarray:
    return column.fill_null(False).to_numpy(zero_copy_only=False).astype(bool)


def structures(parsed: DataFrame, variables: list[str]) -> DataFrame:
    """(var, sketch, n_sample) of values in columns _v_…: counted by batch, then summed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for v in variables:
                c = cut(batch.column(f"_v_{v}"))
                n = np.bincount(c.sketches.indices.to_numpy(), minlength=len(c.sketches.dictionary))
                yield pa.RecordBatch.from_arrays([pa.array([v] * len(n), pa.string()), c.sketches.dictionary, pa.array(n.astype(np.int64))], ["var", "sketch", "n"])

    found = parsed.select(*[f"_v_{v}" for v in variables]).mapInArrow(run, "var string, sketch string, n long")
    return found.groupBy("var", "sketch").agg(F.sum("n").alias("n_sample"))


def specifications(parsed: DataFrame, variables: dict[int, list[str]], sketches: dict[tuple[int, str], list[str]]) -> DataFrame:
    """(block_id, template_id, var, sketch, slot, STATS) of values in columns _v_…, gathered by batch, then merged."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            template, cuts, ok = _given(batch, variables, sketches)
            for v, c in cuts.items():
                c = c.keep(ok[c.rows])
                if len(c.rows):
                    yield partial(batch.column("block_id"), template, v, c)

    block = parsed.schema["block_id"].dataType.simpleString()
    given = parsed.select("block_id", "template_id", *[c for c in parsed.columns if c == "ok" or c.startswith("_v_")])
    found = given.mapInArrow(run, f"block_id {block}, template_id int, var string, sketch string, slot int, {', '.join(PARTS)}")
    how = {"n": F.sum, "min_val": F.min, "max_val": F.max, "type_mask": F.bit_or, "max_len": F.max, "min_len": F.min, "lead_zero": F.max, "min_int": F.min, "max_int": F.max}
    return found.groupBy("block_id", "template_id", "var", "sketch", "slot").agg(*[f(x).alias(x) for x, f in how.items()])


def wide(parsed: DataFrame, variables: dict[int, list[str]], sketches: dict[tuple[int, str], list[str]], units: list[tuple[str, str, str, int, str]]) -> DataFrame:
    """block_id, row_id, ts, template_id (-1 for outliers), line (of outliers) and a column for each of units (name, var, structure, slot, type)."""
    types = {"string": pa.string(), "long": pa.int64(), "decimal(38,0)": pa.decimal128(38, 0)}

    def of_structure(c: Cut, nau: str) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the values with a structure, and where their fragments begin."""
        mine = np.flatnonzero(c.sketches.indices.to_numpy() == pc.index(c.sketches.dictionary, nau).as_py())
        return c.rows[mine], np.flatnonzero(c.slot == 0)[mine]

    def unit(c: Cut, n: int, rows: np.ndarray, first: np.ndarray, slot: int, kind: str) -> pa.Array:
        at, none = np.zeros(n, np.int64), np.ones(n, bool)
        at[rows], none[rows] = first + slot, False
        return pc.cast(c.fragments.take(pa.array(at, mask=none)), types[kind])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            template, cuts, ok = _given(batch, variables, sketches)
            cuts = {v: c.keep(ok[c.rows]) for v, c in cuts.items()}
            n = batch.num_rows
            found = {(v, nau): of_structure(cuts[v], nau) for v, nau in {x[1:3] for x in units}}
            own = [unit(cuts[v], n, *found[v, nau], slot, kind) for _, v, nau, slot, kind in units]
            line = pc.if_else(pa.array(~ok), batch.column("line"), pa.scalar(None, pa.string()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(np.where(ok, template, -1).astype(np.int32)), line, *own], ["block_id", "row_id", "ts", "template_id", "line", *[x[0] for x in units]])

    given = parsed.select("block_id", "row_id", "ts", "template_id", "line", *[c for c in parsed.columns if c == "ok" or c.startswith("_v_")])
    first = ", ".join(f"{c} {parsed.schema[c].dataType.simpleString()}" for c in ("block_id", "row_id", "ts"))
    return given.mapInArrow(run, ", ".join([first, "template_id int, line string", *[f"`{name}` {kind}" for name, *_, kind in units]]))
