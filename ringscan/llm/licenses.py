"""License scans by MinHash bands over overlapping text windows, in SQL functions only.

A text's words are cut into overlapping windows, wherever its lines end.  Notices are sorted by length into
classes (powers of two); a class of ``c`` words has windows of ``2 * c`` words in steps of ``c``, so that any
passage of a notice's length lies whole in one.  A window that holds CONTAINED of a notice's shingles has at
least a similarity of 0.19 to it (0.8 * c / 2 common shingles in a union of 2 * c + 0.1 * c), and each band is the smallest
hash of one permutation, so that BANDS bands meet with a probability of 1 - 0.81 ** 64, over 0.99999.  Only
windows that hold a shingle which is some notice's smallest in a band can meet it in that band; bands are
computed for these alone.  Notices whose band a window shares are verified by exact shingle containment.
Where two notices share CONTAINED of their shingles (versions of one header), a window must also hold a
shingle that tells the one from the other.

Notices of up to 8 words have shingles of two words, longer ones of four.  All is done inside a document's row.

Defined results: null and empty texts have no licence; repeated rows are judged alike, each for itself, and so are rows
with a null id; an empty table gives no rows; a notice needs two words; comment marks and punctuation between
words don't count.
"""

from __future__ import annotations

import re
from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keyed, table

#: Licence notices, grants, file headers and tags in use.
TEMPLATES = {
    "apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at',
        "SPDX-License-Identifier: Apache-2.0",
    ),
    "mit": (
        "Released under the MIT License.",
        "Licensed under the MIT License.",
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:',
        "SPDX-License-Identifier: MIT",
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "SPDX-License-Identifier: ISC",
    ),
    "bsd": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "SPDX-License-Identifier: BSD-2-Clause",
        "SPDX-License-Identifier: BSD-3-Clause",
    ),
    "gpl-2.0": (
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-2.0",
    ),
    "gpl-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: GPL-3.0",
    ),
    "lgpl-2.1": (
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: LGPL-2.1",
    ),
    "agpl-3.0": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "SPDX-License-Identifier: AGPL-3.0",
    ),
    "mpl-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at",
        "SPDX-License-Identifier: MPL-2.0",
    ),
    "cc-by-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "SPDX-License-Identifier: CC-BY-4.0"),
    "cc-by-sa-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "SPDX-License-Identifier: CC-BY-SA-4.0"),
    "cc-by-nc-sa-4.0": ("Licensed under CC BY-NC-SA 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License.", "SPDX-License-Identifier: CC-BY-NC-SA-4.0"),
    "cc-by-nc-nd-4.0": ("Licensed under CC BY-NC-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License.", "SPDX-License-Identifier: CC-BY-NC-ND-4.0"),
    "cc-by-nd-4.0": ("Licensed under CC BY-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License.", "SPDX-License-Identifier: CC-BY-ND-4.0"),
    "cc-by-nc-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "SPDX-License-Identifier: CC-BY-NC-4.0"),
}
CONTAINED, BANDS = 0.8, 64
#: Words of a shingle, by the words of the notice.
SHORT, LONG, UP_TO = 2, 4, 8
#: A word: letters and digits, and single full stops between them.
_WORD = r"[a-z0-9]+(?:[.][a-z0-9]+)*"


def _lowest(shingles: str, value: str) -> str:
    """Of each band, the smallest shingle hash (struct h, s) under the band's permutation, as ``value`` of it (b: the band)."""
    return f"transform(sequence(0, {BANDS - 1}), b -> transform(array(array_min(transform({shingles}, s -> named_struct('h', xxhash64(s, b), 's', s)))), low -> {value})[0])"


def _next(array: str, by: int) -> str:
    """Hashes of every element with the one that many places on: of words pairs, of pairs runs of four words."""
    left = f"greatest(0, size({array}) - {by})"
    return f"zip_with(slice({array}, 1, {left}), slice({array}, {by + 1}, {left}), (a, b) -> xxhash64(a, b))"


def words_of(text: str) -> list[str]:
    return re.findall(_WORD, text.lower())


def templates(spark, known: dict[str, str | Iterable[str]] = TEMPLATES) -> list:
    """One row a notice (bounded by the list handed in): license, width, k, and its hashed shingles, the smallest of each band, bands,
    and for every notice like it the shingles that tell them apart."""
    every = []
    for name, notices in sorted(known.items()):
        for notice in [notices] if isinstance(notices, str) else notices:
            words = words_of(notice)
            if len(words) < 2:
                raise ValueError(f"a notice needs two words: {notice!r}")
            k = SHORT if len(words) <= UP_TO else LONG
            every.append((name, 1 << (len(words) - 1).bit_length(), k, {tuple(words[i : i + k]) for i in range(len(words) - k + 1)}))
    rows = []
    for name, width, k, own in every:
        near = [sorted(map(list, own - s)) for n, _, j, s in every if n != name and j == k and len(own & s) >= CONTAINED * len(own) and own - s]
        rows.append((name, width, k, sorted(map(list, own)), near))
    df = spark.createDataFrame(rows, "license string, width int, k int, own array<array<string>>, near array<array<array<string>>>")
    hashed = f"CASE WHEN k = {SHORT} THEN xxhash64(x[0], x[1]) ELSE xxhash64(xxhash64(x[0], x[1]), xxhash64(x[2], x[3])) END"
    df = df.selectExpr("license", "width", "k", f"transform(own, x -> {hashed}) AS sh", f"transform(near, a -> transform(a, x -> {hashed})) AS apart")
    return df.selectExpr("*", f"array_distinct({_lowest('sh', 'low.s')}) AS lowest", f"{_lowest('sh', 'xxhash64(low.h, b)')} AS bands").orderBy("license", "sh").collect()


def _longs(values: Iterable[int]) -> str:
    # the smallest 64-bit number has no literal of its own
    return "CAST(array(" + ", ".join(f"{v}L" if v > -(1 << 63) else "-9223372036854775807L - 1L" for v in values) + ") AS ARRAY<BIGINT>)"


def _windows(width: int, k: int, lowest: set[int]) -> str:
    """The candidate windows of a class: the shingles of every window with one of the notices' smallest ones."""
    places = f"filter(sequence(0, size(sh{k}) - 1), p -> array_contains(own, sh{k}[p]))"
    starts = f"filter(array_distinct(flatten(transform({places}, p -> array(p div {width}, p div {width} - 1)))), j -> j >= 0)"
    cut = f"transform({starts}, j -> named_struct('width', {width}, 'sh', slice(sh{k}, CAST(j * {width} + 1 AS INT), {2 * width - k + 1})))"
    none = "CAST(array() AS ARRAY<STRUCT<width: INT, sh: ARRAY<BIGINT>>>)"
    return f"CASE WHEN size(low{k}) > 0 THEN transform(array(array_intersect(low{k}, {_longs(sorted(lowest))})), own -> CASE WHEN size(own) > 0 THEN {cut} ELSE {none} END)[0] ELSE {none} END"


def scan(docs: DataFrame, known: dict[str, str | Iterable[str]] = TEMPLATES) -> DataFrame:
    """(doc_id, licenses, n_licenses): the licences of each document with a verified window, sorted."""
    notices = templates(docs.sparkSession, known)
    words = keyed(docs).selectExpr("doc_id", f"regexp_extract_all(lower(coalesce(text, '')), '{_WORD}', 0) AS w")
    kinds = sorted({(r.width, r.k) for r in notices})
    lowest = {kind: {s for r in notices if (r.width, r.k) == kind for s in r.lowest} for kind in kinds}
    shingled = words.selectExpr("doc_id", f"{_next('w', 1)} AS sh{SHORT}").selectExpr("*", f"{_next(f'sh{SHORT}', 2)} AS sh{LONG}")
    # one look at all classes' shingles first: most rows hold none
    shingled = shingled.selectExpr("*", *(f"array_intersect(sh{k}, {_longs(sorted(set().union(*(v for (_, j), v in lowest.items() if j == k))))}) AS low{k}" for k in (SHORT, LONG)))
    cut = [_windows(width, k, lowest[width, k]) for width, k in kinds]
    windows = shingled.selectExpr("doc_id", f"concat({', '.join(cut) or 'CAST(array() AS ARRAY<STRUCT<width: INT, sh: ARRAY<BIGINT>>>)'}) AS windows")
    banded = windows.selectExpr("doc_id", f"transform(windows, x -> named_struct('width', x.width, 'sh', x.sh, 'bands', {_lowest('x.sh', 'xxhash64(low.h, b)')})) AS windows")
    met = [
        f"CASE WHEN exists(windows, x -> x.width = {r.width} AND arrays_overlap(x.bands, {_longs(r.bands)}) AND size(array_intersect(x.sh, {_longs(r.sh)})) >= {CONTAINED * len(r.sh)}"
        + "".join(f" AND arrays_overlap(x.sh, {_longs(a)})" for a in r.apart)
        + f") THEN '{r.license.replace(chr(39), chr(92) + chr(39))}' END"
        for r in notices
    ]
    found = f"CASE WHEN size(windows) = 0 THEN CAST(array() AS ARRAY<STRING>) ELSE array_sort(array_distinct(array_compact(array({', '.join(met)})))) END" if met else "CAST(array() AS ARRAY<STRING>)"
    return banded.selectExpr("doc_id", f"{found} AS found").selectExpr("doc_id", "array_join(found, ',') AS licenses", "CAST(size(found) AS BIGINT) AS n_licenses")


def op5_licenses(spark, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
