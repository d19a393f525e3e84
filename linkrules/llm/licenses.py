"""License scans: TF-IDF cosine to templates, then inheritance from the nearest ancestor directory.

A file's passages about licences are compared with templates as sparse TF-IDF vectors. A passage is a line that names
a licence, alone and with its neighbours (wrapped notices), a block of lines, the span from the first such line to the
last, or the whole text. Every licence has several templates: notices, titles, identifier tags and the whole text
where it is short. A file that consists mostly of a passage, or is named like one, is a licence file and speaks for
its directory. A file without a header of its own inherits from the nearest directory above it that has a licence
file, found by joins of directory paths. DataFrame functions only; the templates are a fixed, small table.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.functions.binding import let
from linkrules.plans.scratch import Scratch

_BSD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
    "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
)
_BSD_NAMES = "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. "
_BSD_END = (
    "This software is provided by the copyright holders and contributors as is and any express or implied warranties, including, but not limited to, the implied warranties of merchantability and fitness for a particular purpose are disclaimed. "
    "In no event shall the copyright holder or contributors be liable for any direct, indirect, incidental, special, exemplary, or consequential damages (including, but not limited to, procurement of substitute goods or services; loss of use, data, or profits; or business interruption) "
    "however caused and on any theory of liability, whether in contract, strict liability, or tort (including negligence or otherwise) arising in any way out of the use of this software, even if advised of the possibility of such damage."
)
_MIT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, "
    "and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"
)
_MIT_END = (
    " The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. "
    "The Software is provided as is, without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement. "
    "In no event shall the authors or copyright holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from, out of or in connection with the Software or the use or other dealings in the Software."
)
_ISC = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."


def _gnu(name: str, version: str) -> tuple[str, ...]:
    free = f"is free software: you can redistribute it and/or modify it under the terms of the GNU {name} as published by the Free Software Foundation, "
    return (
        f"This work is licensed under the GNU {name}, version {version}",
        f"This library is licensed under the GNU {name}, version {version}",
        f"GNU {name} Version {version}",
        f"under the terms of the GNU {name} as published by the Free Software Foundation, either version {version} of the License",
        f"This program {free}either version {version} of the License, or (at your option) any later version.",
        f"This program {free}version {version}.",
    )


def _cc(kind: str, words: str) -> tuple[str, ...]:
    return f"Licensed under CC {kind} 4.0", f"Creative Commons {words} 4.0 International License", f"This work is licensed under a Creative Commons {words} 4.0 International License"


_NAMED = ("{0} License", "Released under the {0} License", "Licensed under the {0} License")
#: License identifiers and the notices, titles and short whole texts that stand for them.
TEMPLATES = {
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0",
        "Apache License, Version 2.0",
        "Apache License Version 2.0, January 2004",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    ),
    "BSD-2-Clause": ("Redistribution and use in source and binary forms are permitted under the BSD 2-Clause License", *(x.format("BSD 2-Clause") for x in _NAMED), _BSD + _BSD_END),
    "BSD-3-Clause": ("Redistribution and use in source and binary forms are permitted under the BSD 3-Clause License", *(x.format("BSD 3-Clause") for x in _NAMED), _BSD + _BSD_NAMES + _BSD_END),
    "CC-BY-4.0": _cc("BY", "Attribution"),
    "CC-BY-NC-4.0": _cc("BY-NC", "Attribution-NonCommercial"),
    "CC-BY-SA-4.0": _cc("BY-SA", "Attribution-ShareAlike"),
    "CC0-1.0": ("Dedicated to the public domain under CC0 1.0", "CC0 1.0 Universal", "Creative Commons CC0 1.0 Universal Public Domain Dedication"),
    "GPL-2.0": _gnu("General Public License", "2"),
    "GPL-3.0": _gnu("General Public License", "3"),
    "ISC": ("Permission to use, copy, modify and distribute this software under the ISC License", *(x.format("ISC") for x in _NAMED), _ISC),
    "LGPL-3.0": _gnu("Lesser General Public License", "3"),
    "MIT": (*(x.format("MIT") for x in _NAMED), "The MIT License (MIT)", _MIT, _MIT + _MIT_END),
    "MPL-2.0": (
        "This file is subject to the terms of the Mozilla Public License, v. 2.0",
        "Mozilla Public License Version 2.0",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/",
    ),
    "proprietary": ("All rights reserved", "All rights reserved. Unauthorized copying of this file is strictly prohibited", "Copyright (c) All rights reserved", "Proprietary and confidential. All rights reserved."),
}
#: A reservation of rights also stands above open licences, so it counts only where nothing else is found.
WEAK = "proprietary"
TAG = "SPDX-License-Identifier"
#: What a line about a licence names.
CUE = (
    r"(?i)\blicen[sc]e[sd]?\b|\bCC0\b|\bpublic domain\b|\ball rights reserved\b|\bSPDX-License-Identifier\b|\bpermission is hereby granted\b|\bpermission to use, copy\b"
    r"|\bredistribution and use in source\b|\bsoftware is provided\b|\badvised of the possibility\b|\bgeneral public licen[sc]e\b"
)
#: Names of licence files.
NAMES = r"(?i)(?:^|/)(?:licen[sc]e|copying|unlicense)(?:[.-][^/]*)?$"
LEAST = 0.6


def tokens_py(text: str) -> list[str]:
    return re.findall(r"[a-z]+|[0-9]+", text.lower())


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit("[a-z]+|[0-9]+"), F.lit(0))


def template_texts() -> list[tuple[str, str]]:
    """(license, template), with an identifier tag for each license that has one."""
    return [(name, text) for name, texts in TEMPLATES.items() for text in (*texts, *([f"{TAG}: {name}"] if name != WEAK else []))]


def template_vectors() -> tuple[dict[str, float], list[tuple[int, str, str, float, int]]]:
    """(term -> inverse document frequency, (template, license, term, weight, needed) with unit length per template).

    The numbers of a notice and all words of a tag are needed: a passage without them is about another version.
    """
    texts = template_texts()
    counts = [(name, tokens_py(text), text.startswith(TAG)) for name, text in texts]
    df: dict[str, int] = {}
    for _, terms, _ in counts:
        for t in set(terms):
            df[t] = df.get(t, 0) + 1
    n = len(counts)
    idf = {t: math.log((1 + n) / (1 + c)) + 1 for t, c in df.items()}
    out = []
    for k, (name, terms, tag) in enumerate(counts):
        w = {t: terms.count(t) * idf[t] for t in set(terms)}
        norm = math.sqrt(sum(x * x for x in w.values()))
        out += [(k, name, t, x / norm, int(tag or (t.isdigit() and t != "2004"))) for t, x in sorted(w.items())]
    return idf, out


def best_license(spark: SparkSession, passages: DataFrame, scratch: Scratch) -> DataFrame:
    """(pid, license, cosine): the nearest template of each passage (pid, passage), ties to the lesser name.

    Terms are counted under the passages' short names, as whole texts are passages too. A cosine is at most the share
    of known terms in the passage's length, so passages below LEAST by that bound are not compared. A term that no template has gets the greatest inverse document frequency, so foreign words lower the cosine.
    """
    idf, vectors = template_vectors()
    model = F.broadcast(spark.createDataFrame(vectors, "template int, license string, term string, weight double, needed int"))
    known = F.broadcast(spark.createDataFrame(sorted(idf.items()), "term string, idf double"))
    needs: dict[int, int] = {}
    for k, _, _, _, needed in vectors:
        needs[k] = needs.get(k, 0) + needed
    needs_table = F.broadcast(spark.createDataFrame(sorted(needs.items()), "template int, needs int"))
    top = math.log(1 + len(needs)) + 1
    terms = passages.select("pid", F.explode(F.split("passage", " ")).alias("term")).groupBy("pid", "term").count()
    terms = terms.join(known, "term", "left").select("pid", "term", (F.col("count") * F.coalesce("idf", F.lit(top))).alias("w"), F.col("idf").isNotNull().alias("known"))
    terms = scratch.keep(terms, "terms")
    square = F.col("w") * F.col("w")
    norms = terms.groupBy("pid").agg(F.sqrt(F.sum(square)).alias("norm"), F.sqrt(F.sum(F.when(F.col("known"), square))).alias("within"))
    norms = scratch.keep(norms.where(F.col("within") >= (LEAST - 1e-6) * F.col("norm")).select("pid", "norm"), "norms")
    dots = terms.where("known").select("pid", "term", "w").join(norms.select("pid"), "pid").join(model, "term").groupBy("pid", "template", "license").agg(F.sum(F.col("w") * F.col("weight")).alias("dot"), F.sum("needed").alias("has"))
    dots = dots.join(needs_table, "template").where(F.col("has") == F.col("needs"))
    scored = dots.join(norms, "pid").withColumn("cosine", F.round(F.col("dot") / F.col("norm"), 9))
    best = scored.groupBy("pid").agg(F.min(F.struct((-F.col("cosine")).alias("c"), "license")).alias("best"))
    return best.select("pid", F.col("best.license").alias("license"), (-F.col("best.c")).alias("cosine"))


def directory(path: Column) -> Column:
    return F.regexp_extract(path, r"^(.*)/[^/]*$", 1)


def ancestors(path: Column) -> Column:
    """(depth, dir) of each directory above a path, the root as the empty one at depth 0."""
    parts = F.split(directory(path), "/")
    return F.transform(
        F.sequence(F.lit(0), F.when(directory(path) == "", F.lit(0)).otherwise(F.size(parts))),
        lambda d: F.struct(d.alias("depth"), F.array_join(F.slice(parts, 1, d), "/").alias("dir")),
    )


def passages_of(lines: Column) -> Column:
    """The distinct passages of a text about licences, given as its lines: the terms of each, joined by spaces."""

    def found(all_lines: Column, at: Column) -> Column:
        def piece(a: Column, b: Column) -> Column:
            # from a to b, both places from 0 and held inside the text
            low = F.greatest(a, F.lit(0))
            return F.array_join(F.slice(all_lines, low + 1, F.least(b, F.size(all_lines) - 1) - low + 1), " ")

        def near(i: Column) -> Column:
            return F.array(*(piece(i - before, i + after) for before in (0, 1) for after in (0, 1, 2, 3)))

        def blocks() -> Column:
            # lines without a term of their own but with marks (comments) do not end a block, empty lines do
            whole = F.array_join(F.transform(all_lines, lambda x: F.when(F.trim(x) == "", F.lit("\f")).otherwise(F.concat(x, F.lit("\n")))), "")
            return F.filter(F.split(whole, "\f+"), lambda x: x.rlike(CUE))

        span = piece(F.get(at, F.lit(0)) - 1, F.get(at, F.size(at) - 1) + 2)
        every = F.concat(F.flatten(F.transform(at, near)), blocks(), F.array(span, F.array_join(all_lines, " ")))
        return F.array_distinct(F.transform(every, lambda x: F.array_join(tokens(x), " ")))

    places = lambda all_lines: F.filter(F.transform(all_lines, lambda x, i: F.when(x.rlike(CUE), i)), lambda i: i.isNotNull())
    return let(F.struct(lines.alias("l"), places(lines).alias("at")), lambda s: found(s["l"], s["at"]))


def scan(spark: SparkSession, files: DataFrame, id_column: str = "doc_id", scratch: Scratch | None = None, file_share: float = 0.5) -> DataFrame:
    """id, path, license, how, cosine, n_passages for every row of files (id, path, text; others are not read).

    how is 'header' (its own passage), 'file' (it is a licence file), 'inherited' or 'none'. Of several licences in
    one file, the one of the greatest cosine is its own, then the lesser name; a mere reservation of rights gives way
    to any other. n_passages counts the lines that name a licence. A null or empty text has no licence of its own, a null
    path neither speaks for a directory nor inherits. Texts of any length are read whole. An empty table gives no rows. Of several licence files in one directory the one with the least path decides. Repeated
    rows get equal results. Passages compare as distinct texts, so one that a third of all files hold is scored once.
    """
    scratch = scratch or Scratch(spark, "licenses")
    lines = F.split("text", r"\r\n|\n|\r")
    about = F.filter(lines, lambda x: x.rlike(CUE))
    n_words = lambda x: F.regexp_count(x, F.lit(r"[^\x20\x09-\x0D]+"))
    has = F.coalesce(F.col("text").rlike(CUE), F.lit(False))
    none = F.array().cast("array<string>")
    rows = files.select(
        F.col(id_column).alias("id"),
        "path",
        F.when(has, passages_of(lines)).otherwise(none).alias("passages"),
        F.when(has, F.size(about)).otherwise(F.lit(0)).alias("n_passages"),
        F.when(has, n_words(F.col("text"))).otherwise(F.lit(0)).alias("words"),
        F.when(has, F.size(tokens(F.col("text")))).otherwise(F.lit(0)).alias("terms"),
        F.when(has, F.aggregate(F.transform(about, n_words), F.lit(0), lambda a, x: a + x)).otherwise(F.lit(0)).alias("about"),
        F.coalesce(F.col("path").rlike(NAMES), F.lit(False)).alias("named"),
    )
    rows = scratch.keep(rows, "rows")
    named = rows.select("id", "path", F.explode("passages").alias("passage")).withColumn("pid", F.unhex(F.md5("passage")))
    best = scratch.keep(best_license(spark, named.select("pid", "passage").dropDuplicates(["pid"]), scratch), "best")
    own = named.select("id", "path", "pid", F.size(F.split("passage", " ")).alias("n")).join(best.where(F.col("cosine") >= LEAST), "pid")
    rank = F.struct((F.col("license") == WEAK).alias("weak"), (-F.col("cosine")).alias("c"), "license")
    own = own.groupBy("id", "path").agg(F.min(rank).alias("b"), F.max("n").alias("covered"))
    own = own.select(F.col("id").alias("i"), F.col("path").alias("p"), F.col("b.license").alias("own"), (-F.col("b.c")).alias("cosine"), "covered")
    full = rows.join(own, F.col("id").eqNullSafe(F.col("i")) & F.col("path").eqNullSafe(F.col("p")), "left")
    mostly = (F.col("about") >= file_share * F.col("words")) | (F.coalesce("covered", F.lit(0)) >= file_share * F.col("terms"))
    full = scratch.keep(full.select("id", "path", "own", "cosine", "named", "n_passages", mostly.alias("mostly")), "own")
    is_file = F.col("own").isNotNull() & (F.col("named") | F.col("mostly"))
    speaks = full.where(is_file & F.col("path").isNotNull()).select(directory(F.col("path")).alias("dir"), F.struct("path", "own").alias("s")).groupBy("dir").agg(F.min("s").alias("s"))
    speaks = speaks.select("dir", F.col("s.own").alias("said"))
    # only the distinct directories of files without a licence of their own look upwards
    asking = full.where(F.col("own").isNull() & F.col("path").isNotNull()).select(directory(F.col("path")).alias("at")).distinct()
    up = asking.select("at", F.explode(ancestors(F.concat("at", F.lit("/x")))).alias("a")).select("at", "a.depth", "a.dir")
    found = up.join(speaks, "dir").groupBy("at").agg(F.max_by("said", "depth").alias("said"))
    out = full.withColumn("at", directory(F.col("path"))).join(found, "at", "left").withColumn("is_file", is_file)
    how = F.when(F.col("is_file"), F.lit("file")).when(F.col("own").isNotNull(), F.lit("header")).when(F.col("said").isNotNull(), F.lit("inherited")).otherwise(F.lit("none"))
    return out.select(F.col("id").alias(id_column), "path", F.coalesce("own", "said").alias("license"), how.alias("how"), "cosine", F.col("n_passages").cast("long").alias("n_passages"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents as files: those of a table with a path column inherit by it, others have their own licence only."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    path = F.col("path").cast("string") if "path" in docs.columns else F.lit(None).cast("string")
    return scan(spark, docs.select("doc_id", path.alias("path"), "text"))
