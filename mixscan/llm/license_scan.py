"""Licence notices found by the Dice coefficient over word bigrams, with DataFrame operations only.

A document is read as lines, as paragraphs (parts between blank lines that span several lines) and as a whole.
Each such unit is normalised (A-Z lower-cased, every run of other characters than a-z and 0-9 one separator) and
compared with the templates. Dice >= t between sets of a and b bigrams needs a between b * t / (2 - t) and
b * (2 - t) / t, so templates are listed under every size that can reach t and the join on size is the pruning.
The template table is a constant of some hundred rows; nothing else is broadcast and no row is shuffled.

Defined results: null and empty texts and units of fewer than two words give no finding; repeated rows give
repeated findings; ties between templates are all reported; other columns are ignored.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from mixscan.llm.common import fold_ascii

# Public short notices, and the opening paragraphs of public licence texts.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "mit": "Released under the MIT License.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "lgpl-3.0": "This library is licensed under the GNU Lesser General Public License, version 3.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "cc-by-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "mpl-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "isc-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
}

THRESHOLD_PERCENT = 80


def bigrams_of(text: str) -> list[str]:
    words = [w for w in re.split("[^a-z0-9]+", text.lower()) if w]
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:])})


def admissible(size: int, percent: int) -> range:
    """The sizes of bigram sets whose Dice coefficient with a set of ``size`` can reach ``percent`` / 100."""
    return range(max(1, math.ceil(size * percent / (200 - percent))), math.floor(size * (200 - percent) / percent) + 1)


def template_table(spark: SparkSession, percent: int = THRESHOLD_PERCENT, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """n (a size), license, t_bigrams: every template under each size it can match."""
    rows = [(n, name, grams) for name, text in templates.items() for grams in [bigrams_of(text)] for n in admissible(len(grams), percent)]
    return spark.createDataFrame(rows, "n int, license string, t_bigrams array<string>")


def _words(unit: Column) -> Column:
    return F.filter(F.split(F.regexp_replace(unit, "[^a-z0-9]+", " "), " "), lambda w: w != "")


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = THRESHOLD_PERCENT, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """id, unit (line, paragraph, text), unit_no, license, n_common, n_unit, n_template, dice_e6: every match of ``percent`` or more."""
    spark = docs.sparkSession
    sizes = [n for t in templates.values() for n in admissible(len(bigrams_of(t)), percent)]
    low, high = min(sizes, default=1), max(sizes, default=0)
    folded = docs.select(F.col(id_col).alias("id"), fold_ascii(text_col).alias("t"))
    lines, paras = F.split("t", "\n"), F.split("t", r"\n[\x20\t]*\n")
    several = F.col("t").contains("\n")
    kind = lambda name, units: F.transform(units, lambda u, i: F.struct(F.lit(name).alias("unit"), i.cast("int").alias("unit_no"), u.alias("body")))
    units = F.concat(
        kind("line", lines),
        F.when(several, F.filter(kind("paragraph", paras), lambda u: u["body"].contains("\n"))).otherwise(F.array()),
        F.when(several & (F.size(paras) > 1), kind("text", F.array("t"))).otherwise(F.array()),
    )
    unit = folded.select("id", F.explode(units).alias("u")).select("id", "u.unit", "u.unit_no", _words(F.col("u.body")).alias("w"))
    # a set of n bigrams needs n + 1 words at least; more words than twice the largest set's repeat too much to be a notice
    unit = unit.filter(F.size("w") > low)
    pairs = F.when(F.size("w") > 1, F.array_distinct(F.zip_with(F.slice("w", 1, F.size("w") - 1), F.slice("w", 2, F.size("w")), lambda a, b: F.concat_ws(" ", a, b))))
    unit = unit.select("id", "unit", "unit_no", pairs.alias("b")).withColumn("n", F.size("b")).filter(F.col("n").between(low, high))
    hits = unit.join(F.broadcast(template_table(spark, percent, templates)), "n").withColumn("n_common", F.size(F.array_intersect("b", "t_bigrams")))
    hits = hits.withColumn("n_template", F.size("t_bigrams")).filter(F.col("n_common") * 200 >= (F.col("n") + F.col("n_template")) * percent)
    dice = F.expr("cast(n_common * 2000000L div (n + n_template) as bigint)")
    return hits.select(F.col("id").alias(id_col), "unit", "unit_no", "license", F.col("n_common").cast("long").alias("n_common"), F.col("n").cast("long").alias("n_unit"), F.col("n_template").cast("long").alias("n_template"), dice.alias("dice_e6"))


def _values() -> str:
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    return ", ".join(f"({quote(k)}, [{', '.join(map(quote, bigrams_of(t)))}])" for k, t in TEMPLATES.items())


ORACLE_SQL = f"""
WITH tpl(license, tb) AS (VALUES {_values()}),
d AS (SELECT doc_id, translate(coalesce("text", ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents),
l AS (SELECT doc_id, t, string_split(t, chr(10)) AS ls, regexp_split_to_array(t, '\\n[\\x20\\t]*\\n') AS ps FROM d),
u AS (
  SELECT doc_id, 'line' AS unit, unnest(generate_series(0, len(ls) - 1)) AS unit_no, unnest(ls) AS body FROM l
  UNION ALL SELECT * FROM (SELECT doc_id, 'paragraph', unnest(generate_series(0, len(ps) - 1)), unnest(ps) AS body FROM l) WHERE contains(body, chr(10))
  UNION ALL SELECT doc_id, 'text', 0, t FROM l WHERE len(ps) > 1),
w AS (SELECT doc_id, unit, unit_no, list_filter(string_split(regexp_replace(body, '[^a-z0-9]+', ' ', 'g'), ' '), lambda x: x <> '') AS w FROM u),
b AS (SELECT doc_id, unit, unit_no, list_distinct([w[i] || ' ' || w[i + 1] for i in generate_series(1, len(w) - 1)]) AS b FROM w WHERE len(w) > 1),
m AS (SELECT doc_id, unit, unit_no, license, len(list_intersect(b, tb)) AS c, len(b) AS n, len(tb) AS k FROM b, tpl WHERE len(b) * {200 - THRESHOLD_PERCENT} >= len(tb) * {THRESHOLD_PERCENT} AND len(b) * {THRESHOLD_PERCENT} <= len(tb) * {200 - THRESHOLD_PERCENT})
SELECT doc_id, unit, CAST(unit_no AS INTEGER) AS unit_no, license, CAST(c AS BIGINT) AS n_common, CAST(n AS BIGINT) AS n_unit, CAST(k AS BIGINT) AS n_template, CAST(c * 2000000 // (n + k) AS BIGINT) AS dice_e6
FROM m WHERE c * 200 >= (n + k) * {THRESHOLD_PERCENT}
"""
