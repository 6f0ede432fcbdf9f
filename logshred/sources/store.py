"""The store: a wide Parquet table of units, one folder a template, with specifications beside it.

A column is one fragment of one structure of one variable, so reading a unit is reading a column, predicates on one line
need no join, and row-group bounds act as integer specifications. Rows are clustered by block.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sketch, spec
from ..operators import templates as T
from ..operators import warehouse as W
from . import cuts


@dataclass
class Catalog:
    """What queries need to know before they read a unit."""

    templates: list[T.Template]
    #: (template_id, var) -> structures by rank; templates with a variable of one name share them
    sketches: dict[tuple[int, str], list[str]]
    #: (var, rank, slot) -> (encoding, width) over all blocks
    encodings: dict[tuple[str, int, int], tuple[str, int | None]] = field(default_factory=dict)
    path: str = ""

    def to_json(self) -> str:
        return json.dumps({"templates": [[t.template_id, t.words] for t in self.templates], "sketches": [[*k, v] for k, v in self.sketches.items()], "encodings": [[*k, *v] for k, v in self.encodings.items()]})

    @classmethod
    def from_json(cls, text: str, path: str = "") -> Catalog:
        d = json.loads(text)
        templates = [T.Template(i, tuple(map(tuple, w))) for i, w in d["templates"]]
        return cls(templates, {(t, v): k for t, v, k in d["sketches"]}, {(v, r, s): (e, w) for v, r, s, e, w in d["encodings"]}, path)

    def sketches_of(self, var: str) -> list[str]:
        return next(k for (_, v), k in self.sketches.items() if v == var)

    def column(self, var: str, rank: int, slot: int) -> str:
        return f"{var}_r{rank}_f{slot}"


def units_of(catalog: Catalog) -> list[tuple[str, int, int]]:
    by_var = {v: by_rank for (_, v), by_rank in catalog.sketches.items()}
    return [(v, r, s) for v, by_rank in by_var.items() for r, nau in enumerate(by_rank) for s in range(len(nau) + 1)]


def learn(lines: DataFrame, texts: list[str], min_support: int = 1, max_sketches: int | None = 32) -> Catalog:
    """A catalog from sampled lines: the structures of every variable. Bounded by templates x variables x max_sketches."""
    return _structures(lines, T.declared(texts), min_support, max_sketches)


def _structures(lines: DataFrame, found: list[T.Template], min_support: int, max_sketches: int | None) -> Catalog:
    counted = cuts.structures(T.cut(lines, found), T.all_variables(found))
    house: dict[str, list[str]] = {}
    for r in W.ranked(counted, ("var",), min_support, max_sketches).orderBy("var", "rank").toLocalIterator():
        house.setdefault(r["var"], []).append(r["sketch"])
    return Catalog(found, {(t.template_id, v): house.get(v, []) for t in found for v in t.variables})


def grown(catalog: Catalog, lines: DataFrame, min_support: int = 1, max_sketches: int | None = 32) -> Catalog:
    """A new version of a catalog: structures that sampled lines add come behind those in use, whose ranks never move."""
    again = _structures(lines, catalog.templates, min_support, max_sketches).sketches
    return Catalog(catalog.templates, {k: old + [x for x in again[k] if x not in old] for k, old in catalog.sketches.items()})


def shred(lines: DataFrame, catalog: Catalog) -> DataFrame:
    """Parsed lines with ok: the template is known and every value has a known structure."""
    parsed = T.parse(lines, catalog.templates)
    variables = sorted({v for t in catalog.templates for v in t.variables})
    parsed = parsed.withColumns({f"_s_{v}": sketch.nau_seq(F.col("vals")[v]) for v in variables} | {f"_f_{v}": sketch.fragments(F.col("vals")[v]) for v in variables})
    ok = F.lit(False)
    for t in catalog.templates:
        all_known = F.lit(True)
        for v in t.variables:
            all_known = all_known & F.col(f"_s_{v}").isin(catalog.sketches[t.template_id, v] or [None])
        ok = F.when(F.col("template_id") == t.template_id, F.coalesce(all_known, F.lit(False))).otherwise(ok)
    return parsed.withColumn("ok", ok)


def fitting(shredded: DataFrame, catalog: Catalog) -> DataFrame:
    """shredded with ok only where every fragment survives its unit's encoding, digit by digit.

    Encodings come from the lines that a store was made of. Later lines may hold 007 or abc, or more digits, where those
    held 7; they become outliers, which are kept as they are, and count as misses until the store learns anew.
    """
    fits = F.lit(True)
    for var, rank, slot in units_of(catalog):
        kind, width = catalog.encodings.get((var, rank, slot), ("str", None))
        if kind != "str":
            f = F.get(f"_f_{var}", F.lit(slot))
            digits = {"int": f"^(0|[1-9][0-9]{{0,{min(width or 18, 18) - 1}}})$", "int_fixed": f"^[0-9]{{{width}}}$", "decimal": "^(0|[1-9][0-9]{0,37})$"}[kind]
            fits = fits & F.coalesce((F.col(f"_s_{var}") != catalog.sketches_of(var)[rank]) | f.rlike(digits), F.lit(True))
    return shredded.withColumn("ok", F.col("ok") & fits)


def wide(shredded: DataFrame, catalog: Catalog) -> DataFrame:
    """block_id, row_id, ts, template_id, line and one column a unit; null where another structure holds the value.

    Outliers have template_id -1 and keep their line; all others are units alone. One projection over the parsed line.
    """
    cols = []
    for var, rank, slot in units_of(catalog):
        c = F.when(F.col("ok") & (F.col(f"_s_{var}") == catalog.sketches_of(var)[rank]), F.get(f"_f_{var}", F.lit(slot)))
        kind = catalog.encodings.get((var, rank, slot), ("str", None))[0]
        c = c.try_cast("long") if kind in ("int", "int_fixed") else c.try_cast("decimal(38,0)") if kind == "decimal" else c
        cols.append(c.alias(catalog.column(var, rank, slot)))
    template = F.when(F.col("ok"), F.col("template_id")).otherwise(-1).alias("template_id")
    return shredded.select("block_id", "row_id", "ts", template, F.when(~F.col("ok"), F.col("line")).alias("line"), *cols)


def wide_lines(lines: DataFrame, catalog: Catalog) -> DataFrame:
    """wide() of the lines that the encodings were chosen for."""
    types = {"int": "long", "int_fixed": "long", "decimal": "decimal(38,0)", "str": "string"}
    units = [(catalog.column(v, r, s), v, catalog.sketches_of(v)[r], s, types[catalog.encodings.get((v, r, s), ("str", None))[0]]) for v, r, s in units_of(catalog)]
    return cuts.wide(_cut(lines, catalog), _variables(catalog), catalog.sketches, units)


def _variables(catalog: Catalog) -> dict[int, list[str]]:
    return {t.template_id: t.variables for t in catalog.templates}


def _cut(lines: DataFrame, catalog: Catalog) -> DataFrame:
    """Lines cut by templates; of shredded ones, the values that they have."""
    if "vals" not in lines.columns:
        return T.cut(lines, catalog.templates)
    return lines.withColumns({f"_v_{v}": F.col("vals")[v] for v in T.all_variables(catalog.templates)})


def block_specs(lines: DataFrame, catalog: Catalog) -> DataFrame:
    """Specifications by block of all units of all templates: partial results by batch, then one aggregate of these.

    Of lines, or of shredded ones; outliers have none. Minima of strings can only be sorted by Spark, so that a row for each
    fragment would be sorted.
    """
    ranks = [(t, v, k, r) for (t, v), by_rank in catalog.sketches.items() for r, k in enumerate(by_rank)]
    table = lines.sparkSession.createDataFrame(ranks, "template_id int, var string, sketch string, rank int")  # bounded by the catalog
    found = cuts.specifications(_cut(lines, catalog), _variables(catalog), catalog.sketches)
    return spec.finish(found.join(F.broadcast(table), ["template_id", "var", "sketch"])).drop("sketch")


def choose_encodings(specs: DataFrame, numeric: str = "int") -> dict[tuple[str, int, int], tuple[str, int | None]]:
    """One encoding a unit over all blocks: integers only where every block allows the same form."""
    whole = spec.merge(specs, ("var", "rank", "slot"))
    digits = (F.col("type_mask") == 1) & (F.col("min_len") >= 1)
    form = F.when(digits & (F.col("max_len") <= 18) & (F.col("lead_zero") == 0), "int").when(digits & (F.col("max_len") <= 18) & (F.col("min_len") == F.col("max_len")), "int_fixed").when(digits & (F.col("lead_zero") == 0) & (F.col("max_len") <= 38), "decimal").otherwise("str")
    rows = whole.select("var", "rank", "slot", form.alias("form"), "max_len").toLocalIterator()  # bounded by the catalog
    return {(r["var"], r["rank"], r["slot"]): (r["form"] if numeric == "int" else "str", r["max_len"]) for r in rows}


def write(lines: DataFrame, catalog: Catalog, path: str, numeric: str = "int", codec: str = "zstd", gathered: DataFrame | None = None) -> Catalog:
    """Writes units, specifications and outliers of lines below path, and fills the catalog's encodings.

    Two passes over lines: specifications by block, which decide the encodings, then all units at once, clustered by block
    within the folder of their template. Blocks are row groups of larger files, not folders. gathered are the specifications
    of these lines by this catalog, where another store has them.
    """
    (block_specs(lines, catalog) if gathered is None else gathered).write.mode("overwrite").option("compression", codec).parquet(f"{path}/spec")
    catalog.encodings = choose_encodings(lines.sparkSession.read.parquet(f"{path}/spec"), numeric)
    return write_units(lines, None, catalog, path, codec)


def write_units(lines: DataFrame, shredded: DataFrame | None, catalog: Catalog, path: str, codec: str = "zstd") -> Catalog:
    """The second pass: units and outliers of lines, or of shredded lines whose ok says more than their structures, and the
    catalog beside the specifications that are there."""
    rows = (wide_lines(lines, catalog) if shredded is None else wide(shredded, catalog)).sortWithinPartitions("template_id", "block_id", "row_id")
    rows.write.mode("overwrite").option("compression", codec).partitionBy("template_id").parquet(f"{path}/units")
    lines.sparkSession.createDataFrame([(catalog.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/catalog")
    catalog.path = path
    _READ.pop((lines.sparkSession.sparkContext.applicationId, path), None)
    return catalog


def load(spark: SparkSession, path: str) -> Catalog:
    """The catalog of a store that was written before."""
    return Catalog.from_json(spark.read.text(f"{path}/catalog").first()[0], path)


#: units of open stores, so that their files are listed once a session
_READ: dict[tuple[str, str], DataFrame] = {}


def _units(spark: SparkSession, catalog: Catalog) -> DataFrame:
    key = (spark.sparkContext.applicationId, catalog.path)
    if key not in _READ:
        _READ[key] = spark.read.parquet(f"{catalog.path}/units")
    return _READ[key]


def units(spark: SparkSession, catalog: Catalog, template_id: int) -> DataFrame:
    return _units(spark, catalog).where(F.col("template_id") == template_id)


def specs(spark: SparkSession, catalog: Catalog) -> DataFrame:
    return spark.read.parquet(f"{catalog.path}/spec")


def outlier_lines(spark: SparkSession, catalog: Catalog) -> DataFrame:
    return _units(spark, catalog).where("template_id = -1").select("block_id", "row_id", "ts", "line")


def text_of(catalog: Catalog, var: str, rank: int, slot: int) -> Column:
    """A unit's fragment as text: padded again where it was kept with a fixed width."""
    c = F.col(catalog.column(var, rank, slot))
    kind, width = catalog.encodings.get((var, rank, slot), ("str", None))
    return F.lpad(c.cast("string"), width, "0") if kind == "int_fixed" else c.cast("string")


def value_of(catalog: Catalog, template_id: int, var: str) -> Column:
    """A variable's value, from whichever structure holds it."""
    forms = []
    for rank, nau in enumerate(catalog.sketches[template_id, var]):
        parts = [text_of(catalog, var, rank, 0)]
        for slot, ch in enumerate(nau, 1):
            parts += [F.lit(ch), text_of(catalog, var, rank, slot)]
        forms.append(F.concat(*parts))
    return F.coalesce(*forms) if forms else F.lit(None).cast("string")


def reconstruct(spark: SparkSession, catalog: Catalog) -> DataFrame:
    """(block_id, row_id, line) of all entries, out of units and outliers."""
    out = outlier_lines(spark, catalog).select("block_id", "row_id", "line")
    for t in catalog.templates:
        line = t.line(lambda v, t=t: value_of(catalog, t.template_id, v))
        out = out.unionByName(units(spark, catalog, t.template_id).select("block_id", "row_id", line.alias("line")))
    return out
