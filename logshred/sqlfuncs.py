"""SQL functions over the column functions. They are expressions that the analyzer inlines, not user code."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .functions import numeric, spec
from .sources.store import Catalog


def register(spark: SparkSession) -> None:
    """nau_seq, sketch_fp, type_mask, squeeze_slot, int_suffix, int_prefix and the table function prefix_bounds."""
    bits = " + ".join(f"CASE WHEN s RLIKE '[{chars}]' THEN {bit} ELSE 0 END" for bit, chars in spec.CLASSES)
    digits = numeric.MAX_DIGITS
    for text in (
        "nau_seq(s STRING) RETURNS STRING RETURN regexp_replace(s, '[0-9A-Za-z]', '')",
        "sketch_fp(s STRING) RETURNS BIGINT RETURN xxhash64(s)",
        f"type_mask(s STRING) RETURNS INT RETURN {bits} + CASE WHEN s RLIKE '[^0-9A-Za-z]' THEN {spec.OTHER} ELSE 0 END",
        "squeeze_slot(x BIGINT) RETURNS INT RETURN CASE WHEN x = 0 THEN 0 ELSE CAST(ceil(length(bin(x)) / 3) AS INT) END",
        "int_suffix(x BIGINT, s STRING) RETURNS BOOLEAN RETURN x >= 0 AND x % CAST(pow(10, length(s)) AS BIGINT) = CAST(s AS BIGINT) AND (length(s) = 1 OR s NOT LIKE '0%' OR x >= CAST(pow(10, length(s)) AS BIGINT))",
        "int_prefix(x BIGINT, p STRING) RETURNS BOOLEAN RETURN x >= 0 AND startswith(CAST(x AS STRING), p)",
        f"prefix_bounds(p STRING) RETURNS TABLE(low BIGINT, high BIGINT) RETURN SELECT CAST(p AS BIGINT) * CAST(pow(10, j) AS BIGINT), (CAST(p AS BIGINT) + 1) * CAST(pow(10, j) AS BIGINT) FROM (SELECT explode(sequence(0, {digits} - length(p))) AS j)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")


def register_shred(spark: SparkSession, catalog: Catalog, name: str = "shred_line") -> None:
    """The table function name(line) -> (template_id, var, slot, fragment) by a catalog's statements, for single lines.

    It runs in Python, a line at a time, for a look at few lines in SQL; logs go through store.shred. A line that fits no
    statement gives no rows, and so does null.
    """
    words = [(t.template_id, [(re.escape(before), var, re.escape(after)) for before, var, after in t.words]) for t in catalog.templates]
    forms = [(i, [v for _, v, _ in w if v], " ".join(a + ("([^ ]*)" if v else "") + b for a, v, b in w)) for i, w in words]

    @F.udtf(returnType="template_id int, var string, slot int, fragment string")
    class Shred:
        def eval(self, line: str):
            for template_id, variables, form in forms:
                found = re.fullmatch(form, line) if line is not None else None
                if found:
                    for var, value in zip(variables, found.groups(), strict=True):
                        for slot, fragment in enumerate(re.split("[^0-9A-Za-z]", value)):
                            yield template_id, var, slot, fragment
                    return

    spark.udtf.register(name, Shred)
