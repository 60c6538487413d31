"""License scans [native]: texts against license templates by Dice over word bigrams.

A text is normalised (A-Z lower-cased, words are runs of letters and digits) and
turned into its set of neighbouring word pairs. Dice is twice the shared pairs over the
sum of both sizes, so a text can reach the limit only if its size lies between
limit/(2-limit) and (2-limit)/limit times the template's: candidates outside are pruned
inside the join, before any grouping. Whole texts and their single lines are both units,
as notices are mostly lines of longer texts. A notice that is wrapped over lines of a longer
text is neither: where no unit of a text matches a license, windows of consecutive lines do,
as many lines as the same bounds allow for the template's length. A notice that shares its
line with other words matches as far as these leave its Dice at the limit.

Templates are a fixed list of tens of rows, so they are broadcast. What is shuffled are
shared pairs that passed the size bounds, pre-aggregated by unit and template.

Edge cases: null, empty and one-word texts have no pairs and match nothing; equal lines of
a text each count as a match; rows that repeat in doc_id and text count once; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import ascii_lower, neighbour_pairs, only, row_hashes

#: License notices in common use, by identifier.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "MIT": "Released under the MIT License.",
    "MIT-licensed": "Licensed under the MIT License.",
    "MIT-text": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.',
    "ISC-text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "BSD-2-Clause-text": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "BSD-3-Clause": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "AGPL-3.0": "This work is licensed under the GNU Affero General Public License, version 3.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-ND-4.0": "Licensed under CC BY-ND 4.0.",
    "CC-BY-NC-SA-4.0": "Licensed under CC BY-NC-SA 4.0.",
    "CC-BY-4.0-long": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC0-1.0": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
    "BSL-1.0": "Distributed under the Boost Software License, Version 1.0.",
    "EPL-2.0": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0.",
    "all-rights-reserved": "All rights reserved.",
}


def _words(text: Column) -> Column:
    return F.array_remove(F.split(text, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", -1), "")


def _with_pairs(df: DataFrame, text: Column) -> DataFrame:
    """Adds the set of hashed neighbouring word pairs of a lower-cased text and its size."""
    df = df.withColumn("__words", _words(text)).withColumn("pairs", F.array_distinct(neighbour_pairs(F.col("__words"))))
    return df.withColumn("size", F.size("pairs")).drop("__words")


def template_pairs(spark, templates: dict[str, str] | None = None) -> DataFrame:
    """license_id, pair, t_size: one row for each pair of each template."""
    df = spark.createDataFrame(list((templates or TEMPLATES).items()), "license_id string, text string")
    df = _with_pairs(df, ascii_lower(F.col("text")))
    return df.select("license_id", F.explode("pairs").alias("pair"), F.col("size").alias("t_size"))


def _wrapped(low: DataFrame, templates: dict[str, str] | None, min_dice: float) -> DataFrame:
    """doc_id, t1, t2, license_id, dice: windows of two or more lines that match; nothing is shuffled.

    A window that matches shares at least limit/(2-limit) of the template's pairs, so most texts
    are left out by one intersection with all templates' pairs. Lines without words are skipped. A
    first line that adds no shared pair lowers Dice, so windows start with one that does.
    """
    low_factor, high_factor = min_dice / (2 - min_dice), (2 - min_dice) / min_dice
    spark = low.sparkSession
    known = spark.createDataFrame(list((templates or TEMPLATES).items()), "license_id string, text string").coalesce(1)
    known = _with_pairs(known.withColumn("n", F.size(_words(ascii_lower(F.col("text"))))), ascii_lower(F.col("text")))
    known = known.agg(F.collect_list(F.struct("license_id", "pairs", "size", (high_factor * (F.col("n") - 1)).cast("int").alias("most"))).alias("known"))
    known = F.broadcast(known.withColumn("every", F.array_distinct(F.flatten("known.pairs"))))
    rows = _with_pairs(low.where(F.instr("text", "\n") > 0), F.col("text")).drop("size").crossJoin(known)
    rows = rows.withColumn("hits", F.array_intersect("pairs", "every")).drop("pairs", "every")
    enough = lambda t: F.size(F.array_intersect("hits", t["pairs"])) >= low_factor * t["size"] - 1e-9
    rows = rows.where(F.size("hits") > 0).select("doc_id", "t1", "t2", "text", F.explode(F.filter("known", enough)).alias("t"))
    by_line = F.filter(F.transform(F.split("text", "\n", -1), _words), lambda w: F.size(w) > 0)
    # a line has a word at least, so longer slices only hold windows over the bound
    rows = rows.select("doc_id", "t1", "t2", "t", by_line.alias("by_line"))
    rows = rows.select("doc_id", "t1", "t2", "t", "by_line", F.explode(F.sequence(F.lit(1), F.greatest(F.size("by_line") - 1, F.lit(1)))).alias("i"))
    tail = F.slice("by_line", F.col("i"), F.col("t.most") + 1)
    rows = rows.select("doc_id", "t1", "t2", "t", tail.alias("tail")).where(F.size("tail") > 1)
    rows = rows.select("doc_id", "t1", "t2", "t", "tail", F.flatten("tail").alias("w"), F.size(F.col("tail")[0]).alias("k"))
    rows = rows.where(F.arrays_overlap(neighbour_pairs(F.slice("w", F.lit(1), F.col("k") + 1)), F.col("t.pairs")))
    ends = F.aggregate("tail", F.array().cast("array<int>"), lambda a, x: F.concat(a, F.array(F.size(x) + F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit(0)))))
    # the first end is a single line
    ends = F.filter(F.slice(ends, F.lit(2), F.size("tail")), lambda n: (n - 1 >= low_factor * F.col("t.size") - 1e-9) & (n - 1 <= F.col("t.most")))
    rows = rows.select("doc_id", "t1", "t2", "t", "w", F.explode(ends).alias("n"))
    rows = rows.select("doc_id", "t1", "t2", "t", F.array_distinct(neighbour_pairs(F.slice("w", F.lit(1), F.col("n")))).alias("pairs"))
    dice = 2 * F.size(F.array_intersect("pairs", F.col("t.pairs"))) / (F.size("pairs") + F.col("t.size"))
    return rows.select("doc_id", "t1", "t2", F.col("t.license_id").alias("license_id"), dice.alias("dice")).where(F.col("dice") >= min_dice)


def scan(docs: DataFrame, min_dice: float = 0.8, templates: dict[str, str] | None = None, whole_texts: bool = True, windows: bool = True) -> DataFrame:
    """One row for each document and license that it carries.

    Columns: doc_id, license_id, dice (the best unit's), n_units (units that match; windows
    overlap and count as one), whole_text (whether the whole text is a match rather than a line of it).
    """
    known = template_pairs(docs.sparkSession, templates)
    src = only(docs, doc_id="bigint", text="string")
    src = src.withColumns(row_hashes(F.col("doc_id"), F.col("text")))
    low = src.select("doc_id", "t1", "t2", ascii_lower(F.coalesce("text", F.lit(""))).alias("text"))
    units = low.select("doc_id", "t1", "t2", F.posexplode(F.split("text", "\n", -1)).alias("unit", "text"))
    if whole_texts:
        units = units.unionAll(low.where(F.instr("text", "\n") > 0).select("doc_id", "t1", "t2", F.lit(-1).alias("unit"), "text"))
    low_factor, high_factor = min_dice / (2 - min_dice), (2 - min_dice) / min_dice
    # a unit outside every template's bounds makes no rows
    sizes = known.agg(F.min("t_size").alias("a"), F.max("t_size").alias("b")).first()
    possible = F.col("size").between(int(low_factor * sizes["a"]), int(high_factor * sizes["b"]) + 1)
    units = _with_pairs(units, F.col("text"))
    rows = units.select("doc_id", "t1", "t2", "unit", "size", F.explode(F.when(possible, F.col("pairs"))).alias("pair"))
    within = F.col("size").between(low_factor * F.col("t_size") - 1e-9, high_factor * F.col("t_size") + 1e-9)
    shared = rows.join(F.broadcast(known.withColumnRenamed("pair", "t_pair")), (F.col("pair") == F.col("t_pair")) & within)
    # rows that repeat would count their shared pairs again: pairs are counted as a set
    scored = shared.groupBy("doc_id", "t1", "t2", "unit", "size", "license_id", "t_size").agg(F.count_distinct("pair").alias("n"))
    scored = scored.withColumn("dice", 2 * F.col("n") / (F.col("size") + F.col("t_size"))).where(F.col("dice") >= min_dice)
    scored = scored.select("doc_id", "t1", "t2", "license_id", "dice", "unit")
    if windows:
        scored = scored.unionAll(_wrapped(low, templates, min_dice).withColumn("unit", F.lit(None).cast("int")))
    n = F.count("unit")
    return scored.groupBy("doc_id", "t1", "t2", "license_id").agg(
        F.round(F.when(n > 0, F.max(F.when(F.col("unit").isNotNull(), F.col("dice")))).otherwise(F.max("dice")), 6).alias("dice"),
        F.greatest(n, F.lit(1)).alias("n_units"),
        F.coalesce(F.min("unit") < 0, F.lit(False)).alias("whole_text"),
    ).drop("t1", "t2")
