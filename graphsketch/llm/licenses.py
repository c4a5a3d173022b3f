"""License scans: sparse TF-IDF cosine to templates, then inheritance by directory.

The passages of a text are its lines, the sentences of each line and its
paragraphs (runs of lines with words, cut every ``BLOCK_LINES`` lines); a
license file also is one passage as a whole.  Each passage is compared, as a
sparse TF-IDF vector, with a fixed set of templates.  A file without a license
of its own takes that of the license file in its nearest ancestor directory.

A cosine is at most the length of the template's vector over the terms that the
passage has.  Texts, and then passages, whose terms cannot lift this bound to
the least cosine for any template are left out without loss.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import encoded, slices
from graphsketch.plans.durable import materialize

LEAST_COSINE = 0.6
#: A passage of fewer different terms states no license ("mit" is also a word).
LEAST_TERMS = 2
#: Lines of one paragraph at most; longer ones are cut, none is left out.
BLOCK_LINES = 40

#: License id to template texts (short notices, and the openings of license files): fixed values.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "Licensed under the MIT license. See the LICENSE file in the project root.",
        "SPDX-License-Identifier: MIT",
        "MIT License Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "SPDX-License-Identifier: Apache-2.0",
        "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-3.0-or-later",
        "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
    ),
    "GPL-2.0": (
        "Licensed under the GNU General Public License, version 2.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-2.0-or-later",
        "GNU GENERAL PUBLIC LICENSE Version 2, June 1991",
    ),
    "LGPL-3.0": (
        "Licensed under the GNU Lesser General Public License, version 3.",
        "SPDX-License-Identifier: LGPL-3.0-or-later",
        "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
    ),
    "AGPL-3.0": (
        "Licensed under the GNU Affero General Public License, version 3.",
        "SPDX-License-Identifier: AGPL-3.0-or-later",
        "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007",
    ),
    "BSD-3-Clause": (
        "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
        "Licensed under the BSD 3-Clause License.",
        "SPDX-License-Identifier: BSD-3-Clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products",
    ),
    "BSD-2-Clause": ("Licensed under the BSD 2-Clause License.", "SPDX-License-Identifier: BSD-2-Clause"),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
        "Licensed under the Mozilla Public License, version 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
    ),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC0-1.0": ("Licensed under CC0 1.0.", "To the extent possible under law, the author has waived all copyright and related rights to this work. CC0 1.0 Universal"),
    "ISC": ("Licensed under the ISC License.", "SPDX-License-Identifier: ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    "Unlicense": ("This is free and unencumbered software released into the public domain.", "SPDX-License-Identifier: Unlicense"),
}

_TERM = re.compile(rb"[a-z]+|\d+(?:\.\d+)*")
_SENTENCE = re.compile(rb"(?<=[.!?])[\x20\x09-\x0D]+(?=[A-Z])")
#: A document up to this length whose last line speaks of a license counts as a license file.
LICENSE_FILE_CHARS = 1000
LICENSE_FILE = r"(?i)(^|/)(licen[sc]e|copying|unlicense|notice)([-._][^/]*)?$"


def terms(text: str | bytes) -> list[bytes]:
    """Runs of ASCII letters, lower-cased, and numbers."""
    return _TERM.findall((text if isinstance(text, bytes) else encoded(text)).lower())


@lru_cache(maxsize=1)
def _index() -> tuple[dict[bytes, float], list[str], list[dict[bytes, float]], dict[bytes, list[tuple[int, float]]]]:
    """Weights of terms, license of each template, template vectors, and their postings by term."""
    texts = [(name, terms(t)) for name, ts in TEMPLATES.items() for t in ts]
    df = Counter(t for _, ts in texts for t in set(ts))
    idf = {t: math.log((1 + len(texts)) / (1 + k)) + 1 for t, k in df.items()}
    postings: dict[bytes, list[tuple[int, float]]] = {}
    vectors = [unit_vector(ts, idf) for _, ts in texts]
    for i, vector in enumerate(vectors):
        for t, w in vector.items():
            postings.setdefault(t, []).append((i, w))
    return idf, [name for name, _ in texts], vectors, postings


def unit_vector(words: list[bytes], idf: dict[bytes, float]) -> dict[bytes, float]:
    """TF-IDF vector of unit length; a term that no template has weighs as the rarest."""
    rare = max(idf.values(), default=1.0)
    raw = {t: (1 + math.log(k)) * idf.get(t, rare) for t, k in Counter(words).items()}
    norm = math.sqrt(sum(w * w for w in raw.values()))
    return {t: w / norm for t, w in raw.items()}


@lru_cache(maxsize=1)
def _squares() -> dict[bytes, np.ndarray]:
    """Per term its squared weight in each template."""
    _, names, _, postings = _index()
    out = {}
    for t, found in postings.items():
        out[t] = np.zeros(len(names))
        for i, w in found:
            out[t][i] = w * w
    return out


@lru_cache(maxsize=1 << 16)
def may_reach(known: frozenset[bytes], least: float) -> bool:
    """Whether a passage with just these template terms could have cosine ``least`` to some template."""
    squares = _squares()
    return bool(known) and bool(sum(squares[t] for t in known).max() >= least * least - 1e-9)


def best_template(text: str | bytes) -> tuple[str | None, float]:
    """License of the nearest template and its cosine; ties go to the template listed first."""
    idf, names, _, postings = _index()
    scores: dict[int, float] = {}
    for t, w in unit_vector(terms(text), idf).items():
        for i, x in postings.get(t, ()):
            scores[i] = scores.get(i, 0.0) + w * x
    if not scores:
        return None, 0.0
    best = max(scores, key=lambda i: (round(scores[i], 9), -i))
    return names[best], min(1.0, scores[best])


def passages(raw: bytes, license_file: bool) -> Iterator[bytes]:
    """Lines, their sentences, paragraphs of more than one line, and a license file as a whole."""
    block: list[bytes] = []
    for line in [*raw.split(b"\n"), b""]:
        if line.split():
            yield line
            parts = _SENTENCE.split(line)
            if len(parts) > 1:
                yield from parts
            block.append(line)
        if block and (not line.split() or len(block) == BLOCK_LINES):
            if len(block) > 1:
                yield b"\n".join(block)
            block = []
    if license_file:
        yield raw


def scan_text(text: str | None, license_file: bool, least: float = LEAST_COSINE, gate: bool = True) -> tuple[str | None, float | None, str | None]:
    """License, cosine and the passage that states it, for one whole text; nothing below ``least``.

    The highest cosine wins; of passages with equal ones the shorter, then the lesser.
    Without ``gate`` every passage is compared, with the same result.
    """
    raw, vocabulary = encoded(text), _squares().keys()

    def open_(x: bytes) -> bool:
        return not gate or may_reach(frozenset(vocabulary & set(_TERM.findall(x.lower()))), least)

    if not open_(raw):
        return None, None, None
    best: tuple | None = None
    for p in passages(raw, license_file):
        if not open_(p) or len(set(terms(p))) < LEAST_TERMS:
            continue
        name, cosine = best_template(p)
        if cosine >= least:
            key = (-round(cosine, 9), len(p), p)
            if best is None or key < best[0]:
                best = (key, name, cosine, p)
    return (None, None, None) if best is None else (best[1], best[2], best[3].decode("utf-8", "replace"))


def scan(files: DataFrame, path_col: str = "path", text_col: str = "text", least: float = LEAST_COSINE, texts: bool = True) -> DataFrame:
    """Each row of ``files`` with ``own_license, cosine, passage`` added.

    The three are null where no passage reaches ``least``, so for a null or
    empty text.  Texts of any length are read whole.  Repeated rows get equal
    results; input columns of the three names are replaced.  Without ``texts``
    the text column is left out.
    """
    others = [f for f in files.schema.fields if f.name not in ("own_license", "cosine", "passage") and (texts or f.name != text_col)]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = len(others)
        for batch in slices(batches):
            found = [scan_text(t, bool(f), least) for t, f in zip(batch.column(n).to_pylist(), batch.column(n + 1).to_pylist(), strict=True)]
            cols = zip(*found, strict=True) if found else ([], [], [])
            extra = [pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.float64(), pa.string()), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *extra], [*(f.name for f in others), "own_license", "cosine", "passage"])

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in others), "own_license string, cosine double, passage string"])
    cols = [F.col(f"`{f.name}`") for f in others]
    is_file = F.coalesce(F.col(f"`{path_col}`").rlike(LICENSE_FILE), F.lit(False))
    return files.select(*cols, F.col(f"`{text_col}`").cast("string").alias("__ls_text"), is_file.alias("__ls_file")).mapInArrow(kernel, schema)


def _parent(path: Column) -> Column:
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, r"/[^/]*$", "")).when(path.isNotNull(), F.lit(""))


def inherit(scanned: DataFrame, path_col: str = "path") -> DataFrame:
    """Adds ``license, license_from``: the file's own license, else that of the nearest ancestor directory's license file.

    ``license_from`` is the path of the file that states it.  Of several license
    files in one directory the first by name speaks.  A null path inherits nothing.
    """
    path = F.col(f"`{path_col}`")
    marked = materialize(scanned.drop("license", "license_from").withColumn("__ls_dir", _parent(path)), "license-scan")
    stated = marked.where(path.rlike(LICENSE_FILE) & F.col("own_license").isNotNull())
    per_dir = materialize(stated.groupBy(F.col("__ls_dir").alias("up")).agg(F.min(F.struct(path.alias("p"), F.col("own_license").alias("l"))).alias("s")), "license-directories")
    # every directory once, with all its ancestors: the path joins stay as small as the tree
    dirs = marked.where("own_license IS NULL AND __ls_dir IS NOT NULL").select("__ls_dir").distinct()
    parts = F.split("__ls_dir", "/")
    ups = dirs.select("__ls_dir", F.explode(F.sequence(F.lit(0), F.size(parts))).alias("depth"))
    ups = ups.select("__ls_dir", "depth", F.array_join(F.slice(parts, F.lit(1), F.col("depth")), "/").alias("up")).where("depth = 0 OR up <> ''")
    near = ups.join(per_dir, "up").groupBy("__ls_dir").agg(F.max_by("s", "depth").alias("s"))
    near = materialize(near.select(F.col("__ls_dir").alias("__ls_at"), "s"), "license-inherited")
    joined = marked.join(near, (F.col("__ls_dir") == F.col("__ls_at")) & F.col("own_license").isNull(), "left")
    own = F.col("own_license").isNotNull()
    return joined.select(*[F.col(f"`{c}`") for c in scanned.columns if c not in ("license", "license_from")], F.coalesce("own_license", "s.l").alias("license"), F.when(own, path).otherwise(F.col("s.p")).alias("license_from"))


def license_scan(files: DataFrame, path_col: str = "path", text_col: str = "text", least: float = LEAST_COSINE, texts: bool = True) -> DataFrame:
    """Scan and inheritance in one; an empty table gives no rows."""
    return inherit(scan(files, path_col, text_col, least, texts), path_col)


def document_paths(docs: DataFrame) -> DataFrame:
    """``(doc_id, path, text)``: documents laid out as files of a tree.

    The directories are source, language, and two levels of shelves of 1,024 and
    64 ids.  A document is a file on its inner shelf.  A short one whose last
    line speaks of a license is the license file of a directory instead: by its
    id that of the language, of the outer or of the inner shelf.
    """
    number, text = F.col("doc_id").cast("long"), F.col("text").cast("string")
    none = F.lit("none")
    top = F.concat_ws("/", F.coalesce(F.col("source").cast("string"), F.lit("unknown")), F.coalesce(F.col("lang").cast("string"), F.lit("any")))
    outer, inner = F.coalesce(F.expr("CAST(CAST(doc_id AS BIGINT) DIV 1024 AS STRING)"), none), F.coalesce(F.expr("CAST(CAST(doc_id AS BIGINT) DIV 64 AS STRING)"), none)
    name = F.coalesce(number.cast("string"), none)
    stated = (F.char_length(text) <= LICENSE_FILE_CHARS) & F.substring_index(text, "\n", -1).rlike("(?i)licen[sc]e")
    depth = F.when(F.coalesce(stated, F.lit(False)), F.coalesce(F.pmod(number, F.lit(3)), F.lit(2)))
    file = F.concat(F.lit("LICENSE-"), name, F.lit(".txt"))
    path = F.when(depth == 0, F.concat_ws("/", top, file)).when(depth == 1, F.concat_ws("/", top, outer, file)).when(depth == 2, F.concat_ws("/", top, outer, inner, file)).otherwise(F.concat_ws("/", top, outer, inner, F.concat(name, F.lit(".txt"))))
    return docs.select(F.col("doc_id"), path.alias("path"), text.alias("text"))
