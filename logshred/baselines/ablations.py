"""The engine with one idea taken away."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import spec
from ..sources import store
from ..sources.store import Catalog


def dynamic_metadata(matched: DataFrame) -> DataFrame:
    """No preallocated unit metadata: a row a fragment, grouped by keys found at run time."""
    long = matched.where("rank is not null").select("block_id", "var", "rank", F.posexplode_outer("frags").alias("slot", "fragment"))
    return spec.extract(long, ("block_id", "var", "rank", "slot"))


def global_only(matched: DataFrame, sample: DataFrame) -> DataFrame:
    """One frozen specification for all blocks: (block_id, n, n_fit), the values that the sample's pattern describes.

    Values whose fragments leave the sampled classes or lengths would have to be kept as outliers.
    """
    long = lambda df: df.where("rank is not null").select("block_id", "row_id", "var", "rank", F.posexplode_outer("frags").alias("slot", "fragment"))
    frozen = spec.extract(long(sample), ("var", "rank", "slot")).select("var", "rank", "slot", F.col("type_mask").alias("m"), F.col("max_len").alias("most"))
    each = long(matched).join(F.broadcast(frozen), ["var", "rank", "slot"], "left")
    fits = F.coalesce((spec.type_mask("fragment").bitwiseOR(F.col("m")) == F.col("m")) & (F.length("fragment") <= F.col("most")), F.lit(False))
    rows = each.groupBy("block_id", "row_id", "var").agg(F.min(fits.cast("int")).alias("fit"))
    return rows.groupBy("block_id").agg(F.count("*").alias("n"), F.sum("fit").cast("long").alias("n_fit"))


def global_only_store(lines: DataFrame, sample: DataFrame, texts: list[str], path: str) -> Catalog:
    """A store with one frozen pattern: structures and specifications come from the sample, once, for all blocks.

    A line with a fragment that leaves the sampled classes, lengths or constant is an outlier. Every block has the same
    specification, so filtering keeps all of a template's blocks or none.
    """
    spark, catalog = lines.sparkSession, store.learn(sample, texts)
    whole = spec.merge(store.block_specs(store.shred(sample, catalog), catalog), ("template_id", "var", "rank", "slot"))
    frozen = whole.collect()  # bounded by the catalog
    table = spark.createDataFrame(frozen, whole.schema)
    catalog.encodings = store.choose_encodings(table)
    shredded, fits = store.fitting(store.shred(lines, catalog), catalog), F.lit(True)
    for u in frozen:
        f = F.get(f"_f_{u['var']}", F.lit(u["slot"]))
        own = (F.col("template_id") == u["template_id"]) & (F.col(f"_s_{u['var']}") == catalog.sketches[u["template_id"], u["var"]][u["rank"]])
        inside = (spec.type_mask(f).bitwiseOR(u["type_mask"]) == u["type_mask"]) & F.length(f).between(u["min_len"], u["max_len"])
        inside = inside & (f == u["const_val"]) if u["is_const"] else inside
        fits = fits & F.coalesce(~own | inside, F.lit(True))
    seen = {(u["template_id"], u["var"], u["rank"]) for u in frozen}
    for (t, var), naus in catalog.sketches.items():
        unseen = [k for r, k in enumerate(naus) if (t, var, r) not in seen]  # known from other statements alone
        fits = fits & ~((F.col("template_id") == t) & F.col(f"_s_{var}").isin(unseen)) if unseen else fits
    shredded = shredded.withColumn("ok", F.coalesce(F.col("ok") & fits, F.lit(False)))
    most = F.rpad(F.lit(""), F.least("max_len", F.lit(18)), "9").try_cast("long")  # all numbers of the sampled lengths are expected
    number = F.col("type_mask").bitwiseAND(1) == 1
    table = table.withColumns({"min_int": F.when(number, F.lit(0).cast("long")), "max_int": F.when(number, most)})
    blocks = lines.select("block_id").distinct()
    blocks.join(F.broadcast(table), how="cross").write.mode("overwrite").parquet(f"{path}/spec")  # one row a block and unit, as in any store
    return store.write_units(lines, shredded, catalog, path)


def string_encoded_count(values: DataFrame, kind: str, text: str) -> DataFrame:
    """(value): a numeric unit kept as strings and searched as text."""
    c = F.col("value")
    test = {"point": c == text, "prefix": F.startswith(c, F.lit(text)), "suffix": F.endswith(c, F.lit(text))}[kind]
    return values.where(test).agg(F.count("*").alias("value"))
