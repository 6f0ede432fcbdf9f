"""Predicates on logs and their compilation to columns over the units of one template, or over raw lines."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions import numeric, sketch
from ..operators import templates as T
from ..sources import store
from ..sources.store import Catalog
from .keyword import Condition, alignments


class UnsupportedQuery(ValueError):
    """The query kind is not offered in this mode or by this store."""


class Pred:
    def __and__(self, other: Pred) -> Pred:
        return All((self, other))

    def __or__(self, other: Pred) -> Pred:
        return Any((self, other))

    def __invert__(self) -> Pred:
        return Not(self)


@dataclass(frozen=True)
class All(Pred):
    parts: tuple[Pred, ...]


@dataclass(frozen=True)
class Any(Pred):
    parts: tuple[Pred, ...]


@dataclass(frozen=True)
class Not(Pred):
    part: Pred


@dataclass(frozen=True)
class Kw(Pred):
    """The line contains text; a * within stands for any characters, at either end for nothing, as search is not anchored."""

    text: str
    ignore_case: bool = False

    @property
    def pieces(self) -> list[str]:
        return [p for p in self.text.split("*") if p] or [""]

    def on_line(self, line: Column) -> Column:
        """The plain test of a line."""
        if len(self.pieces) > 1:
            return line.rlike(("(?is)" if self.ignore_case else "(?s)") + ".*".join(map(re.escape, self.pieces)))
        return F.contains(F.lower(line), F.lit(self.pieces[0].lower())) if self.ignore_case else F.contains(line, F.lit(self.pieces[0]))


@dataclass(frozen=True)
class Regex(Pred):
    """Some part of the line matches pattern; tested on whole lines, without filtering."""

    pattern: str

    def on_line(self, line: Column) -> Column:
        return line.rlike(self.pattern)


@dataclass(frozen=True)
class Frag(Pred):
    """A fragment of a designated variable: kind is point, prefix, suffix, infix or range (text then is (low, high, closed)).

    nau names a structure by its characters; a rank is the place of one among the others, which differs from log to log.
    """

    var: str
    kind: str
    text: object
    slot: int = 0
    rank: int | None = None
    nau: str | None = None


@dataclass(frozen=True)
class Value(Pred):
    """The whole value of a designated variable equals text."""

    var: str
    text: str


def fragment_text(kind: str, c: Column, text) -> Column:
    """The predicate on a fragment's text."""
    if kind == "range":
        low, high, closed = text
        return numeric.between(c.try_cast("long"), low, high, closed)
    return {"point": lambda: c == text, "prefix": lambda: F.startswith(c, F.lit(text)), "suffix": lambda: F.endswith(c, F.lit(text)), "infix": lambda: F.contains(c, F.lit(text))}[kind]()


def on_unit(kind: str, c: Column, text, encoding: str, width: int | None) -> Column:
    """The predicate on a unit as it is encoded."""
    if text == "" and kind in ("prefix", "suffix", "infix"):
        return c.isNotNull()
    if encoding == "int":
        if kind == "range":
            return numeric.between(c, *text)
        most = min(width or numeric.MAX_DIGITS, numeric.MAX_DIGITS)  # ranges longer than any number of the unit are left out
        return {"point": lambda: numeric.point(c, text), "prefix": lambda: numeric.prefix_ranges(c, text, 1, most), "suffix": lambda: numeric.suffix_mod(c, text), "infix": lambda: numeric.infix(c, text, most)}[kind]()
    if encoding == "int_fixed":
        if kind == "range":
            return numeric.between(c, *text)
        if kind == "infix":
            return F.contains(F.lpad(c.cast("string"), width, "0"), F.lit(text))
        if kind == "point":
            return numeric.prefix_fixed_width(c, text, width) if len(text) == width else F.lit(False)
        return (numeric.prefix_fixed_width if kind == "prefix" else numeric.suffix_fixed_width)(c, text, width)
    return fragment_text(kind, c.cast("string"), text)


def _condition(cond: Condition, catalog: Catalog, template_id: int) -> Column:
    encoding, width = catalog.encodings.get((cond.var, cond.rank, cond.slot), ("str", None))
    name = catalog.column(cond.var, cond.rank, cond.slot)
    return F.coalesce(on_unit(cond.kind, F.col(name), cond.text, encoding, width), F.lit(False))


def conditions(pred: Pred, catalog: Catalog, template_id: int) -> list[tuple[Condition, ...]]:
    """The alternatives of a keyword or designated predicate in one template."""
    if isinstance(pred, Kw):
        return alignments(pred.text.strip("*"), catalog, template_id)
    if isinstance(pred, Frag):
        by_rank = catalog.sketches.get((template_id, pred.var), [])
        return [(Condition(pred.var, r, pred.slot, pred.kind, pred.text),) for r, nau in enumerate(by_rank) if pred.slot <= len(nau) and pred.rank in (None, r) and pred.nau in (None, nau)]
    if isinstance(pred, Value):
        by_rank = catalog.sketches.get((template_id, pred.var), [])
        nau, frags = "".join(ch for ch in pred.text if not (ch.isascii() and ch.isalnum())), []
        at = pred.text
        for ch in nau:
            head, _, at = at.partition(ch)
            frags.append(head)
        frags.append(at)
        return [tuple(Condition(pred.var, r, s, "point", f) for s, f in enumerate(frags)) for r, k in enumerate(by_rank) if k == nau]
    raise TypeError(pred)


def on_template(pred: Pred, catalog: Catalog, template_id: int) -> Column:
    """Never null, so that negation holds for rows of other structures."""
    if isinstance(pred, All):
        return reduce(lambda a, b: a & b, (on_template(p, catalog, template_id) for p in pred.parts))
    if isinstance(pred, Any):
        return reduce(lambda a, b: a | b, (on_template(p, catalog, template_id) for p in pred.parts))
    if isinstance(pred, Not):
        return ~on_template(pred.part, catalog, template_id)
    if isinstance(pred, Regex) or isinstance(pred, Kw) and (pred.ignore_case or len(pred.pieces) > 1):
        template = next(t for t in catalog.templates if t.template_id == template_id)
        whole = F.coalesce(pred.on_line(template.line(lambda v: store.value_of(catalog, template_id, v))), F.lit(False))
        # each piece of a wildcard is looked for in its units before lines are put together
        some = [] if isinstance(pred, Regex) or pred.ignore_case else [on_template(Kw(p), catalog, template_id) for p in pred.pieces]
        return reduce(lambda a, b: a & b, [*some, whole])
    out = F.lit(False)
    for alternative in conditions(pred, catalog, template_id):
        out = out | reduce(lambda a, b: a & b, (_condition(c, catalog, template_id) for c in alternative), F.lit(True))
    return out


def on_lines(pred: Pred, templates: list[T.Template]) -> Column:
    """The same on parsed raw lines (line, vals): full text is searched, designated fragments are cut out again."""
    if isinstance(pred, All):
        return reduce(lambda a, b: a & b, (on_lines(p, templates) for p in pred.parts))
    if isinstance(pred, Any):
        return reduce(lambda a, b: a | b, (on_lines(p, templates) for p in pred.parts))
    if isinstance(pred, Not):
        return ~on_lines(pred.part, templates)
    if isinstance(pred, (Kw, Regex)):
        return F.coalesce(pred.on_line(F.col("line")), F.lit(False))
    value = F.col("vals")[pred.var]
    if isinstance(pred, Value):
        return F.coalesce(value == pred.text, F.lit(False))
    test = fragment_text(pred.kind, F.get(sketch.fragments(value), F.lit(pred.slot)), pred.text)
    if isinstance(pred, Frag) and pred.nau is not None:
        test = test & (sketch.nau_seq(value) == pred.nau)
    return F.coalesce(test, F.lit(False))
