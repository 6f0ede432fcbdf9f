"""Output statements: constant words with variable slots, declared or mined, and the parsing of lines by them."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """Words of one statement; each is (text before, variable or None, text after)."""

    template_id: int
    words: tuple[tuple[str, str | None, str], ...]

    @classmethod
    def parse(cls, template_id: int, text: str) -> Template:
        words = []
        for w in text.split(" "):
            m = re.fullmatch(r"([^{]*)\{(\w+)\}(.*)", w)
            words.append((m[1], m[2], m[3]) if m else (w, None, ""))
        return cls(template_id, tuple(words))

    @property
    def variables(self) -> list[str]:
        return [v for _, v, _ in self.words if v]

    def elements(self) -> list[tuple[str, str]]:
        """The line as an alternation of ("lit", text) and ("var", name)."""
        out: list[tuple[str, str]] = []
        for i, (before, var, after) in enumerate(self.words):
            lit = (" " if i else "") + before
            out += [("lit", lit)] * bool(lit) + ([("var", var)] if var else []) + [("lit", after)] * bool(after)
        merged: list[tuple[str, str]] = []
        for kind, text in out:
            if kind == "lit" and merged and merged[-1][0] == "lit":
                merged[-1] = ("lit", merged[-1][1] + text)
            else:
                merged.append((kind, text))
        return merged

    def fits(self, line: Column) -> Column:
        """Whether a line is an instance: one anchored expression, words of variables being free of spaces."""
        body = " ".join(re.escape(before) + ("[^ ]*" if var else "") + re.escape(after) for before, var, after in self.words)
        return F.rlike(line, F.lit(f"^{body}$"))

    def value(self, words: Column, var: str) -> Column:
        i = next(i for i, w in enumerate(self.words) if w[1] == var)
        before, _, after = self.words[i]
        w = F.get(words, F.lit(i))
        return F.substring(w, F.lit(len(before) + 1), F.length(w) - len(before) - len(after)) if before or after else w

    def line(self, value) -> Column:
        """The line of given variable columns."""
        return F.concat(*[value(t) if k == "var" else F.lit(t) for k, t in self.elements()])


def declared(texts: list[str]) -> list[Template]:
    return [Template.parse(i, t) for i, t in enumerate(texts)]


def single(template: Template) -> bool:
    """The whole line is one variable, spaces and all."""
    return template.elements() == [("var", template.words[0][1])]


def cut(lines: DataFrame, templates: list[Template]) -> DataFrame:
    """lines with template_id (null where none fits) and a column _v_… for each variable (null for variables of other templates).

    The first template that fits wins. Words are split once and values cut out by place.
    """
    if len(templates) == 1 and single(templates[0]):
        return lines.withColumns({"template_id": F.when(F.col("line").isNotNull(), 0), f"_v_{templates[0].words[0][1]}": F.col("line")})
    which = F.lit(None).cast("int")
    for t in reversed(templates):
        which = F.when(t.fits(F.col("line")), t.template_id).otherwise(which)
    out = lines.withColumn("_w", F.split("line", " ")).withColumn("template_id", which)
    cut = {}
    for v in all_variables(templates):
        c = F.lit(None).cast("string")
        for t in templates:
            if v in t.variables:
                c = F.when(F.col("template_id") == t.template_id, t.value(F.col("_w"), v)).otherwise(c)
        cut[f"_v_{v}"] = c
    return out.withColumns(cut).drop("_w")


def all_variables(templates: list[Template]) -> list[str]:
    return list(dict.fromkeys(v for t in templates for v in t.variables))


def parse(lines: DataFrame, templates: list[Template]) -> DataFrame:
    """cut() with the values in vals, a map from variable to value."""
    names = all_variables(templates)
    out = cut(lines, templates).withColumn("vals", F.create_map(*[x for v in names for x in (F.lit(v), F.col(f"_v_{v}"))]))
    return out.drop(*[f"_v_{v}" for v in names])


def values(parsed: DataFrame) -> DataFrame:
    """One row (block_id, row_id, template_id, var, value) for each variable of each parsed line.

    The generator is an outer one: of an inner one the optimizer tests the size of the whole map below the projections, so
    that parsing and all that made the line were evaluated again for each variable.
    """
    keep = [c for c in ("block_id", "row_id", "template_id") if c in parsed.columns]
    return parsed.select(*keep, F.explode_outer("vals").alias("var", "value")).where("value is not null")


def signature(line: Column) -> Column:
    """A line with every word that has a digit, and what follows = or : in a word, replaced by a slot."""
    masked = F.transform(F.split(line, " "), lambda w: F.when(F.regexp_extract(w, r"^([^=:0-9]*[=:]).", 1) != "", F.concat(F.regexp_extract(w, r"^([^=:0-9]*[=:]).", 1), F.lit("<*>"))).when(w.rlike("[0-9]"), F.lit("<*>")).otherwise(w))
    return F.array_join(masked, " ")


def mine(lines: DataFrame, min_support: int = 2) -> DataFrame:
    """(template_id, signature, n_words, n): skeletons of sampled lines, most frequent first.

    One shuffle, of partial counts by signature; the numbering works on the few signatures with enough support, all of
    which are kept.
    """
    found = lines.groupBy(signature(F.col("line")).alias("signature")).agg(F.count("*").alias("n")).where(F.col("n") >= min_support)
    place = F.row_number().over(Window.orderBy(F.desc("n"), "signature")) - 1  # of a sample's skeletons
    return found.select(place.alias("template_id"), "signature", F.size(F.split("signature", " ")).alias("n_words"), "n")


def statements(mined: DataFrame, most: int = 1000) -> list[str]:
    """The texts of mined skeletons for declared(): slots become variables v0, v1, … by place. Lines of rarer skeletons than
    the `most` first are outliers of a store, which keeps them whole."""
    out = []
    for r in mined.orderBy("template_id").limit(most).select("signature").collect():
        words = r["signature"].replace("{", "").split(" ")
        out.append(" ".join(w.replace("<*>", f"{{v{i}}}") if w.endswith("<*>") else w for i, w in enumerate(words)))
    return out


def parse_mined(lines: DataFrame, mined: DataFrame) -> DataFrame:
    """lines with the template_id of their signature, or null: an outlier. Up to 10,000 templates are broadcast, which are
    counted first; more are joined by shuffle."""
    table = mined.select("signature", "template_id")
    table = F.broadcast(table) if table.limit(10_001).count() <= 10_000 else table
    return lines.withColumn("signature", signature(F.col("line"))).join(table, "signature", "left")
