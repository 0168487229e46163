"""Licence scan: sparse TF-IDF cosine of file headers and licence files to templates, then inheritance along directories.

Everything is DataFrame functions. Document frequencies of all words are counted over all files. A text is read in *units*: runs of up to
``RUN`` consecutive pieces, cut at line feeds and behind sentence marks (a notice may be one of several sentences of a line, or be wrapped
over lines), and the whole file. A unit's vector has an entry per distinct word: its count times its inverse document frequency. A file's
own licence is the template with the highest cosine to one of its units, if over the threshold. A file whose whole text is close to a
template, or that is named like a licence file, declares that licence for its directory. A file without its own takes the declaration
of its nearest ancestor directory: directories (not files) are resolved by joining their ancestor paths to the declarations.

Only units that can reach the threshold are scored: by the Cauchy inequality a cosine is at most the root of the shared words' part of
the template's squared norm, so each such unit has one of a template's heavier words. This passes over nothing that could be found.

A null text has no units and no licence of its own; a null path has no directory, so it inherits nothing. Ties go to the
template that is first by name; declarations of one directory tie by cosine, then template. Repeated rows are judged each.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import cut_lineage, materialize

#: Short notices of common licences, as their headers word them. Fixed values.
TEMPLATES = {
    "AGPL-3.0": "This program is licensed under the GNU Affero General Public License, version 3.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Use of this source code is governed by a BSD 3-Clause license.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-3.0": "This library is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This file is subject to the terms of the Mozilla Public License, version 2.0.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
}
LICENCE_FILE_NAME = "(?i)(^|/)(licen[cs]e|copying|notice)(\\.[a-z]+)?$"
#: Directory tables of at most so many rows are broadcast.
BROADCAST_DIRS = 200_000
_SPLIT = "[^a-z0-9]+"
#: Pieces in the longest unit besides the whole file.
RUN = 3


def template_words(templates: dict[str, str]) -> dict[str, dict[str, int]]:
    """Words of each template and how often it has them."""
    import re
    from collections import Counter

    return {k: dict(sorted(Counter(w for w in re.split(_SPLIT, v.lower()) if w).items())) for k, v in sorted(templates.items())}


def words(text: Column) -> Column:
    """The words of a text, in order, with empty strings at its ends."""
    return F.split(F.lower(text), _SPLIT)


def document_frequencies(files: DataFrame, text_col: str) -> DataFrame:
    """``w, c``: the number of files with each word."""
    # outer: an inner one would be filtered by its size before, and the words cut twice
    return files.select(F.explode_outer(F.array_distinct(words(F.col(text_col)))).alias("w")).where("w <> ''").groupBy("w").agg(F.count("*").alias("c"))


def inverse_frequency(n: int, c: int) -> float:
    return math.log((1 + n) / (1 + c)) + 1


def needed_words(vectors: dict[str, dict[str, float]], threshold: float) -> list[str]:
    """Words of which a unit must have one to reach the threshold.

    The lightest words of a template whose squares together stay under the squared threshold can not carry a unit alone.
    """
    need: set[str] = set()
    for v in vectors.values():
        total, left = sum(x * x for x in v.values()), 0.0
        for w in sorted(v, key=lambda w: (v[w], w)):
            left += v[w] ** 2
            if left >= threshold * threshold * total * (1 - 1e-9):
                need.add(w)
    return sorted(need)


def pieces(text: Column) -> Column:
    """A text cut at line feeds and behind sentence marks."""
    return F.split(F.regexp_replace(text, "([.!?;])[ \\t]+", "$1\n"), "\n")


def units(cut: Column, text: Column, wanted: str) -> Column:
    """The runs of ``cut``, the pieces of a text (a column, as it is used many times), that hold a wanted word, and last the whole text."""
    runs = F.flatten(F.transform(F.sequence(F.lit(1), F.size(cut)), lambda i: F.array(*[F.array_join(F.slice(cut, i, k), " ") for k in range(1, RUN + 1)])))
    return F.concat(F.array_distinct(F.filter(runs, lambda u: u.rlike(wanted))), F.array(text))


def _scores(found: DataFrame, frequencies: DataFrame, n: int, vectors: dict[str, dict[str, float]]) -> DataFrame:
    """``k1, k2, whole, best``: the closest template of each unit of ``found`` (k1, k2, u, whole, t), as (cosine, -place, name)."""
    counted = found.select("k1", "k2", "u", "whole", F.explode_outer(words(F.col("t"))).alias("w")).where("w <> ''").groupBy("k1", "k2", "u", "whole", "w").agg(F.count("*").alias("tf"))
    weighed = counted.join(frequencies, "w").withColumn("x", F.col("tf") * (F.log((F.lit(1.0) + n) / (F.lit(1.0) + F.col("c"))) + 1))
    part = lambda v: F.coalesce(F.element_at(F.create_map(*[y for w, x in v.items() for y in (F.lit(w), F.lit(x))]), F.col("w")), F.lit(0.0))
    dots = [F.sum(F.col("x") * part(v)).alias(f"d{i}") for i, v in enumerate(vectors.values())]
    sums = weighed.groupBy("k1", "k2", "u", "whole").agg(F.sum(F.col("x") * F.col("x")).alias("norm2"), *dots)
    length = [math.sqrt(sum(x * x for x in v.values())) for v in vectors.values()]
    each = [F.struct((F.col(f"d{i}") / (F.sqrt("norm2") * F.lit(length[i]))).alias("cosine"), F.lit(-i).alias("place"), F.lit(k).alias("template")) for i, k in enumerate(vectors)]
    return sums.select("k1", "k2", "whole", F.array_max(F.array(*each)).alias("best"))


def scan_licenses(files: DataFrame, path_col: str = "path", text_col: str = "text", templates: dict[str, str] | None = None, threshold: float = 0.6, file_threshold: float = 0.5, carry: tuple[str, ...] = ()) -> DataFrame:
    """``path_col``, the columns ``carry`` and ``own_license, own_cosine, file_cosine, declares, license, license_from``.

    ``own_cosine`` and ``file_cosine`` are given where the file has its own licence. ``license_from`` is 'own', the directory that
    the licence is inherited from, or null.
    """
    tw = template_words(TEMPLATES if templates is None else templates)
    frequencies, n = materialize(document_frequencies(files, text_col), "word-files"), files.count()
    known = {r.w: r.c for r in frequencies.where(F.col("w").isin(sorted({w for v in tw.values() for w in v}))).collect()}  # template words only
    vectors = {k: {w: tf * inverse_frequency(n, known.get(w, 0)) for w, tf in v.items()} for k, v in tw.items()}
    wanted = "(?i)(?<![a-z0-9])(" + "|".join(needed_words(vectors, threshold)) + ")(?![a-z0-9])"
    stays = list(dict.fromkeys([path_col, *carry]))
    keyed = files.select(*stays, F.col(text_col).alias("__lic_text"), F.xxhash64(F.col(path_col), F.col(text_col)).alias("__k1"), F.xxhash64(F.lit("file"), F.col(text_col), F.col(path_col)).alias("__k2"))
    texts = keyed.where(F.col("__lic_text").rlike(wanted)).select(F.col("__k1").alias("k1"), F.col("__k2").alias("k2"), "__lic_text").dropDuplicates(["k1", "k2"])
    cut = texts.select("k1", "k2", F.col("__lic_text").alias("t"), pieces(F.col("__lic_text")).alias("p"))
    cut = cut.select("k1", "k2", units(F.col("p"), F.col("t"), wanted).alias("ts"))
    found = cut.select("k1", "k2", F.size("ts").alias("many"), F.posexplode_outer("ts").alias("u", "t"))
    best = _scores(found.select("k1", "k2", "u", (F.col("u") == F.col("many") - 1).alias("whole"), "t"), frequencies, n, vectors)
    closest = best.groupBy("k1", "k2").agg(F.max("best").alias("__lic_own"), F.max(F.when(F.col("whole"), F.col("best"))).alias("__lic_file")).where(F.col("__lic_own.cosine") >= threshold)
    closest = materialize(closest, "licence-scores")
    clear = F.col("__lic_own").isNotNull()
    second = keyed.drop("__lic_text").join(closest.withColumnsRenamed({"k1": "__k1", "k2": "__k2"}), ["__k1", "__k2"], "left")
    named = F.coalesce(F.col(path_col).rlike(LICENCE_FILE_NAME), F.lit(False))
    slash = F.length(path_col) - F.length(F.substring_index(F.col(path_col), "/", -1)) - 1
    keep = second.select(
        *stays,
        F.when(clear, F.col("__lic_own.template")).alias("own_license"),
        F.when(clear, F.col("__lic_own.cosine")).alias("own_cosine"),
        F.col("__lic_file.cosine").alias("file_cosine"),
        F.when(clear & (named | (F.col("__lic_file.cosine") >= file_threshold)), F.col("__lic_own.template")).alias("declares"),
        F.when(slash >= 0, F.expr(f"substring(`{path_col}`, 1, {_slash_expr(path_col)})")).alias("__lic_dir"),
    )
    keep = materialize(keep, "licence-decisions")  # ids and decisions, no text: the scan runs once
    declared = keep.where("declares is not null and __lic_dir is not null").groupBy(F.col("__lic_dir").alias("_at")).agg(
        F.max_by("declares", F.struct("file_cosine", "declares")).alias("_lic")
    )
    dirs = keep.select("__lic_dir").where("__lic_dir is not null").distinct()
    steps = F.split("__lic_dir", "/")
    above = dirs.select("__lic_dir", F.explode(F.transform(F.sequence(F.lit(1), F.size(steps)), lambda i: F.struct(i.alias("depth"), F.array_join(F.slice(steps, 1, i), "/").alias("_at")))).alias("a"))
    near = above.select("__lic_dir", "a.depth", "a._at").join(declared, "_at").groupBy("__lic_dir").agg(F.max_by(F.struct("_lic", "_at"), "depth").alias("_up"))
    near = cut_lineage(near.select(F.col("__lic_dir").alias("_d"), "_up"))
    small = near.limit(BROADCAST_DIRS + 1).count() <= BROADCAST_DIRS
    out = keep.join(F.broadcast(near) if small else near, F.col("__lic_dir") == F.col("_d"), "left")
    return out.select(
        *stays, "own_license", "own_cosine", "file_cosine", "declares",
        F.coalesce("own_license", "_up._lic").alias("license"),
        F.when(F.col("own_license").isNotNull(), F.lit("own")).otherwise(F.col("_up._at")).alias("license_from"),
    )


def _slash_expr(path_col: str) -> str:
    p = f"`{path_col}`"
    return f"length({p}) - length(substring_index({p}, '/', -1)) - 1"
