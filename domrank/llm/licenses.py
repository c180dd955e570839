"""License scans with DataFrame functions only: MinHash bands over overlapping windows, then exact containment.

Words are runs of a-z and 0-9 after A-Z are lower-cased; a shingle is five words. Text windows are `WINDOW` shingles in
steps of `STEP`, so that any five neighbouring shingles lie in one; templates are cut into windows of `TEMPLATE_WINDOW`
shingles at most. A window's signature is the least of its shingle codes (31 bits) under `BANDS` multiplications by odd
constants modulo 2^31; a band is one row, so that windows of similarity s share a band with a probability of
1 - (1 - s)^BANDS. A band has one row as a notice may be a single shingle, a similarity of 1/8 with its text window, and is
still retrieved with a probability of over 0.9998. A template that is contained to 0.8 has a whole window in the text
(similarity 1/2, missed once in 10^19); a lone shingle of a window of four counts with 0.9978 from each window it lies in.

Text windows are spread to a row for each band and joined with the template bands by (band, value), which names the
template. The shingles of a window retrieved for a template are then joined with that template's: the distinct ones that
occur in a document, over all of the template's, must reach 0.8.

The template tables are bounded by `MAX_SHINGLES` shingles, which is checked; they are sent to every task. Texts are read
whole; a long text is many windows, none of which knows its length.

Defined results: a null or empty text has no words and no row; templates under five words are rejected; rows that repeat a
doc_id count as one document, null doc_ids too; ties don't occur (each document and template is a row); extra columns are
not read; an empty table or no templates give an empty result.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrowed

WIDTH = 5
CONTAINED = 0.8
TEMPLATE_WINDOW = 4
WINDOW, STEP = 8, 4
BANDS = 64
CODE_BITS = 31
MAX_SHINGLES = 50_000
#: Notices and texts of public licenses (fixed values).
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "MIT": "Released under the MIT License.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "Apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at",
    "MIT-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction",
    "BSD-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "ISC-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
    "MPL-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "GPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "MIT-text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, "
        "copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: "
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. "
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. "
        "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
    ),
    "ISC-text": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. "
        "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. "
        "IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, "
        "WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
    ),
    "BSD-2-Clause-text": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
        "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
        "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
        "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED."
    ),
}
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _words(text: str) -> list[str]:
    return re.findall("[a-z0-9]+", text.translate(str.maketrans(UPPER, LOWER)))


def template_shingles(templates: dict[str, str]) -> dict[str, list[str]]:
    out = {}
    for name, text in templates.items():
        words = _words(text)
        if len(words) < WIDTH:
            raise ValueError(f"template {name} has under {WIDTH} words")
        out[name] = list(dict.fromkeys(" ".join(words[i : i + WIDTH]) for i in range(len(words) - WIDTH + 1)))
    if sum(map(len, out.values())) > MAX_SHINGLES:
        raise ValueError(f"templates of over {MAX_SHINGLES} shingles: scan them in several parts")
    return out


def band_factors(bands: int = BANDS) -> list[int]:
    """Odd constants of the bands, from a rule: steps of a linear congruential sequence, its upper bits, made odd."""
    out, x = [], 1
    for _ in range(bands):
        x = (x * 6364136223846793005 + 1442695040888963407) % (1 << 64)
        out.append(x >> 33 | 1)
    return out


def _hashes(spark, shingles: list[str]) -> dict[str, int]:
    """Shingle hashes as the engine computes them: a hash over the word hashes."""
    rows = [(s, *s.split(" ")) for s in dict.fromkeys(shingles)]
    frame = spark.createDataFrame(rows, ["s", *(f"w{i}" for i in range(WIDTH))])
    return {r.s: r.h for r in frame.select("s", F.xxhash64(*(F.xxhash64(f"w{i}") for i in range(WIDTH))).alias("h")).collect()}


def template_bands(sets: dict[str, list[int]], factors: list[int]) -> list[tuple[int, str]]:
    """(band and value as one key, template) of each template window."""
    rows, mask = set(), (1 << CODE_BITS) - 1
    for name, x in sets.items():
        count = -(-len(x) // TEMPLATE_WINDOW)
        for k in range(count):
            part = x[k * len(x) // count : (k + 1) * len(x) // count]
            rows.update((j << CODE_BITS | min((h & mask) * f & mask for h in part), name) for j, f in enumerate(factors))
    return sorted(rows)


def text_windows(docs: DataFrame) -> DataFrame:
    """(doc_id, h0..): the shingle hashes of each text window, null beyond a text's end."""
    words = F.filter(F.split(F.translate("text", UPPER, LOWER), "[^a-z0-9]+"), lambda w: w != "")
    texts = narrowed(docs, "doc_id", "text").select("doc_id", F.transform(words, lambda w: F.xxhash64(w)).alias("w")).where(F.size("w") >= WIDTH)
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.size("w") - WIDTH) / STEP).cast("int")), lambda i: F.slice("w", i * STEP + 1, WINDOW + WIDTH - 1))
    rows = texts.select("doc_id", F.explode(cut).alias("w")).select("doc_id", *(F.get("w", F.lit(i)).alias(f"w{i}") for i in range(WINDOW + WIDTH - 1)))
    shingle = lambda i: F.when(F.col(f"w{i + WIDTH - 1}").isNotNull(), F.xxhash64(*(F.col(f"w{i + k}") for k in range(WIDTH))))
    return rows.select("doc_id", *(shingle(i).alias(f"h{i}") for i in range(WINDOW)))


def band_keys(windows: DataFrame, factors: list[int]) -> DataFrame:
    """The windows once for each band, with its key: the band's number, and the least code under its factor.

    Spreading first keeps the generated code one short loop over the bands of a window."""
    mask = F.lit((1 << CODE_BITS) - 1)
    dealt = windows.select("*", F.explode(F.array(*(F.lit(j << 32 | f) for j, f in enumerate(factors)))).alias("band"))
    factor = F.col("band").bitwiseAND(F.lit((1 << 32) - 1))
    least = F.least(*((F.col(f"h{i}").bitwiseAND(mask) * factor).bitwiseAND(mask) for i in range(WINDOW)))
    return dealt.withColumn("key", F.shiftright("band", 32 - CODE_BITS).bitwiseAND(F.lit(-1 << CODE_BITS)) + least)


def license_matches(docs: DataFrame, templates: dict[str, str] | None = None) -> DataFrame:
    """(doc_id, license, found, total): templates whose shingles a document contains to 0.8 or more."""
    spark, factors = docs.sparkSession, band_factors()
    shingles = template_shingles(TEMPLATES if templates is None else templates)
    hashes = _hashes(spark, [s for x in shingles.values() for s in x]) if shingles else {}
    sets = {name: [hashes[s] for s in x] for name, x in shingles.items()}
    bands = spark.createDataFrame(template_bands(sets, factors), "key long, license string")
    known = spark.createDataFrame([(name, h, len(x)) for name, x in sets.items() for h in x], "license string, shingle long, total long")
    retrieved = band_keys(text_windows(docs), factors).join(F.broadcast(bands), "key").select("doc_id", "license", F.array(*(f"h{i}" for i in range(WINDOW))).alias("h")).distinct()
    hits = retrieved.select("doc_id", "license", F.explode("h").alias("shingle")).join(F.broadcast(known), ["license", "shingle"])
    counted = hits.groupBy("doc_id", "license").agg(F.count_distinct("shingle").alias("found"), F.max("total").alias("total"))
    return counted.where(F.col("found") >= F.col("total") * CONTAINED).select("doc_id", "license", "found", "total")


def op4_license_scan(spark, sf_dir: str) -> DataFrame:
    return license_matches(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def _sql() -> str:
    rows = ", ".join(f"('{name}', ' {s} ')" for name, x in template_shingles(TEMPLATES).items() for s in x)
    return f"""
WITH plain AS (SELECT doc_id, ' ' || trim(regexp_replace(translate(text, '{UPPER}', '{LOWER}'), '[^a-z0-9]+', ' ', 'g'), ' ') || ' ' AS t FROM documents),
shingles(license, s) AS (VALUES {rows}),
totals AS (SELECT license, count(*) AS total FROM shingles GROUP BY license),
hits AS (SELECT p.doc_id, s.license, count(DISTINCT s.s) AS found FROM plain p JOIN shingles s ON contains(p.t, s.s) GROUP BY p.doc_id, s.license)
SELECT h.doc_id, h.license, h.found, t.total FROM hits h JOIN totals t USING (license) WHERE h.found >= t.total * 0.8
"""


OP4_SQL = _sql()
