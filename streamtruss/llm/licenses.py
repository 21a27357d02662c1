"""Licence scan: TF-IDF cosine of passages to licence templates, then inheritance from the nearest ancestor directory.

Every run of as many words as a template has is a passage, in any text. Its cosine is bounded from above by running sums:
the dot product is one, and the squared norm is at least the sum of squared weights of its words, as repeats only raise it. Passages
whose bound reaches the threshold, and no others, are scored exactly.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.common import cut, maybe_broadcast, slices, steps

#: Templates of public licences (fixed values): the name, then phrases by which headers and licence files give it.
NOTICES = {
    "MIT": ["released under the mit license", "licensed under the mit license", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"],
    "Apache-2.0": ["licensed under the apache license version 2 0", "apache license version 2 0 january 2004 http www apache org licenses", "you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0"],
    "GPL-3.0": ["this work is licensed under the gnu general public license version 3", "it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version", "gnu general public license version 3 29 june 2007"],
    "GPL-2.0": ["this work is licensed under the gnu general public license version 2", "it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version", "gnu general public license version 2 june 1991"],
    "LGPL-2.1": ["licensed under the gnu lesser general public license version 2 1", "gnu lesser general public license version 2 1 february 1999"],
    "LGPL-3.0": ["licensed under the gnu lesser general public license version 3", "gnu lesser general public license version 3 29 june 2007"],
    "AGPL-3.0": ["licensed under the gnu affero general public license version 3", "gnu affero general public license version 3 19 november 2007"],
    "MPL-2.0": ["this source code form is subject to the terms of the mozilla public license v 2 0", "licensed under the mozilla public license version 2 0"],
    "BSD-2-Clause": ["licensed under the bsd 2 clause license", "bsd 2 clause license", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"],
    "BSD-3-Clause": ["licensed under the bsd 3 clause license", "bsd 3 clause license", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"],
    "ISC": ["permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "licensed under the isc license", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"],
    "Unlicense": ["this is free and unencumbered software released into the public domain"],
    "CC0-1.0": ["licensed under cc0 1 0 universal", "creative commons cc0 1 0 universal public domain dedication"],
    "CC-BY-4.0": ["licensed under cc by 4 0", "licensed under a creative commons attribution 4 0 international license"],
    "CC-BY-SA-4.0": ["licensed under cc by sa 4 0", "licensed under a creative commons attribution sharealike 4 0 international license"],
    "CC-BY-NC-4.0": ["licensed under cc by nc 4 0", "licensed under a creative commons attribution noncommercial 4 0 international license"],
}
#: Names of licence files (fixed values), without their endings.
FILE_NAMES = ["license", "licence", "copying", "unlicense", "notice"]
THRESHOLD = 0.8
#: Passages that one exact step scores.
PASSAGES = 20_000
_TOKEN = re.compile(rb"[a-z0-9\x80-\xff]+")

_vocabulary = sorted({w for phrases in NOTICES.values() for p in phrases for w in p.split()})
_code = {w.encode(): i for i, w in enumerate(_vocabulary)}


def _tokens(text: str | None) -> list[bytes]:
    return _TOKEN.findall((text or "").encode("utf-8", "surrogatepass").lower())


def document_frequencies(files: DataFrame, text_col: str = "text") -> tuple[int, np.ndarray]:
    """Number of texts, and for each word of the notices the number of texts with it; over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n: Counter = Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                n[-1] += 1
                n.update(_code[w] for w in set(_tokens(text)).intersection(_code))
        yield pa.RecordBatch.from_arrays([pa.array(list(n.keys()), pa.int32()), pa.array(list(n.values()), pa.int64())], names=["word", "n"])

    total = dict(files.select(text_col).mapInArrow(run, "word int, n long").groupBy("word").agg(F.sum("n")).collect())  # one row a word of the notices
    return total.get(-1, 0), np.array([total.get(i, 0) for i in range(len(_vocabulary))], dtype=np.float64)


class Matcher:
    """Templates as sparse TF-IDF vectors (codes of words, weights of unit length)."""

    def __init__(self, n: int, frequency: np.ndarray):
        self.idf = np.log((n + 1) / (frequency + 1)) + 1
        self.other = float(np.median(self.idf))  # a word of no template; every one counts as another word
        self.templates = []
        for name, phrases in NOTICES.items():
            for p in phrases:
                tf = Counter(p.split())
                codes = np.array([_code[w.encode()] for w in tf], dtype=np.int64)
                weight = np.array(list(tf.values())) * self.idf[codes]
                self.templates.append((name, len(p.split()), codes, weight / np.linalg.norm(weight)))
        self.squares = np.append(self.idf**2, self.other**2)

    def best(self, text: str | None) -> tuple[str | None, float]:
        """Name and cosine of the nearest template over all passages of one text."""
        return self.best_of([text])[0]

    def best_of(self, texts: list) -> list[tuple[str | None, float]]:
        """For every text the name and cosine of the nearest template over all its passages; none under THRESHOLD.

        A text shorter than a template is one passage. Ties go to the longer template, then to the first name by code point.
        """
        words = [_tokens(t) for t in texts]
        ends = np.cumsum([len(w) for w in words])
        n = int(ends[-1]) if len(texts) else 0
        get = _code.get
        codes = np.fromiter((get(w, -1) for w in chain.from_iterable(words)), dtype=np.int64, count=n)
        owner = np.repeat(np.arange(len(texts)), [len(w) for w in words])
        begin, end = (ends - [len(w) for w in words])[owner], ends[owner]
        known = np.concatenate(([0], np.cumsum(codes >= 0)))
        square = np.concatenate(([0.0], np.cumsum(self.squares[codes])))
        found = [(0.0, 0, "")] * len(texts)
        position = np.arange(n)
        for name, length, terms, weight in self.templates:
            value = np.zeros(len(_vocabulary) + 1)
            value[terms] = self.idf[terms] * weight
            dots = np.concatenate(([0.0], np.cumsum(value[codes])))
            stop = np.minimum(position + length, end)
            dot, floor = dots[stop] - dots[position], square[stop] - square[position]
            # the slack covers the rounding of the running sums
            may = (dot + 1e-7 * (1 + dots[-1] * 1e-6) >= THRESHOLD * np.sqrt(floor)) & (known[stop] > known[position]) & ((stop - position == length) | (position == begin))
            starts = np.flatnonzero(may)
            for lo in range(0, len(starts), max(1, PASSAGES * 40 // length)):
                some = starts[lo : lo + max(1, PASSAGES * 40 // length)]
                cosine = np.round(self._exact(codes, some, stop[some], value), 12)
                for i in np.flatnonzero(cosine >= THRESHOLD):
                    o = int(owner[some[i]])
                    if (cosine[i], length) > found[o][:2] or (cosine[i], length) == found[o][:2] and name < found[o][2]:
                        found[o] = (float(cosine[i]), length, name)
        return [(f[2], min(1.0, f[0])) if f[0] else (None, 0.0) for f in found]

    def _exact(self, codes: np.ndarray, starts: np.ndarray, stops: np.ndarray, value: np.ndarray) -> np.ndarray:
        """Cosines of passages: equal words of each side by side, their counts squared."""
        width = int((stops - starts).max())
        at = starts[:, None] + np.arange(width)
        inside = at < stops[:, None]
        words = np.where(inside, codes[np.minimum(at, len(codes) - 1)], -2)
        dot = value[np.maximum(words, -1)] * (words >= 0)
        loose = (words == -1).sum(axis=1)
        words.sort(axis=1)
        fresh = np.ones(words.shape, dtype=bool)
        fresh[:, 1:] = words[:, 1:] != words[:, :-1]
        run = np.cumsum(fresh.ravel()) - 1
        count = np.bincount(run)
        norm = np.where(words.ravel()[fresh.ravel()] >= 0, count**2 * self.squares[np.maximum(words.ravel()[fresh.ravel()], -1)], 0.0)
        row = np.repeat(np.arange(len(words)), fresh.sum(axis=1))
        total = np.bincount(row, weights=norm, minlength=len(words)) + loose * self.other**2
        return np.where(total > 0, dot.sum(axis=1) / np.sqrt(np.maximum(total, 1e-300)), 0.0)


def scan(files: DataFrame, id_col: str = "doc_id", path_col: str = "path", text_col: str = "text") -> DataFrame:
    """(id, license, score, origin) of every row.

    origin is "header" or "file" where the text itself has a notice, "inherited" where the nearest ancestor directory
    (the file's own first) with a licence file gives it, else null, with a null license and score 0. Of several
    licence files of a directory the highest score counts, then the first name. Null and empty texts have no notice; a null path
    inherits nothing; repeated rows are judged alike; an empty table gives no rows.
    """
    matcher = Matcher(*document_frequencies(files, text_col))
    kind = files.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in slices(whole)):
            found = [f for _, some in steps(batch.column(2).to_pylist()) for f in matcher.best_of(some)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], names=["id", "path", "own", "score"])

    judged = cut(files.select(id_col, F.col(path_col).cast("string"), text_col).mapInArrow(run, f"id {kind}, path string, own string, score double"), "licenses")
    parts = F.split("path", "/")
    name = F.regexp_replace(F.lower(F.element_at(parts, -1)), r"\..*$", "")
    directory = F.array_join(F.slice(parts, 1, F.size(parts) - 1), "/")
    is_file = F.coalesce(name.isin(FILE_NAMES), F.lit(False))
    by_directory = judged.where(is_file & F.col("own").isNotNull()).groupBy(directory.alias("directory")).agg(F.min(F.struct((-F.col("score")).alias("minus"), F.col("own").alias("given"))).alias("best"))
    # every ancestor of a path without a notice of its own, nearest first, meets the directories with a licence file
    paths = judged.where("own IS NULL AND path IS NOT NULL").select("path", parts.alias("parts")).distinct()
    ancestors = paths.select("path", F.explode(F.sequence(F.size("parts") - 1, F.lit(0))).alias("depth"), "parts").select("path", "depth", F.array_join(F.slice("parts", 1, F.col("depth")), "/").alias("directory"))
    inherited = ancestors.join(by_directory, "directory").groupBy("path").agg(F.max_by("best", "depth").alias("best"))
    out = judged.join(inherited, "path", "left")
    given = F.when(F.col("own").isNull(), F.col("best.given"))
    origin = F.when(F.col("own").isNotNull(), F.when(is_file, F.lit("file")).otherwise(F.lit("header"))).when(given.isNotNull(), F.lit("inherited"))
    return out.select(F.col("id").alias(id_col), F.coalesce("own", given).alias("license"), F.when(given.isNotNull(), -F.col("best.minus")).otherwise(F.col("score")).alias("score"), origin.alias("origin"))
