"""License scans: exact set-similarity join of text blocks with license templates by containment.

A block's token set must hold at least the threshold's share of a template's tokens. Tokens are ordered by their frequency over all
blocks, rarest first; whatever meets the threshold shares one of a template's first ``n - need + 1`` tokens (prefix filter), has at
least ``need`` template tokens (length filter), and enough tokens from its first shared one on (positional filter). What passes is
confirmed on the full sets, so that the join is exact. All of it is built-in expressions and joins with the template tables, whose
size is that of the templates.

Defined results: a null text is empty and has no labels; blocks are windows of 200 words at steps of 100 over the whole text, whose line
ends part words like blanks do, so that a notice of up to 100 words lies whole in a block however it is wrapped; a template counts once per block, unless a template with more containment has all of its tokens there; repeated rows get the same labels.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fence, row_key

# Phrases of the base scan and their labels.
PHRASES = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
# Notices as their licenses word them, in the scan's normal form.
TEMPLATES = (
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("gpl-3.0", "this work is licensed under the gnu general public license version 3"),
    ("lgpl", "licensed under the gnu lesser general public license version 2 1"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by-sa", "licensed under cc by sa 4 0"),
    ("cc0", "to the extent possible under law the author has waived all copyright and related rights to this work cc0 1 0"),
    ("reserved", "all rights reserved"),
)
THRESHOLD = 0.8
BLOCK_WORDS = 200


def normal(text: Column) -> Column:
    """Lower-cased words of the whole text, one space apart; ASCII other than letters and digits, line ends too, parts words."""
    t = F.lower(F.coalesce(text, F.lit("")))
    return F.trim(F.regexp_replace(t, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " "))


def _need(n: int, threshold: float) -> int:
    return max(1, math.ceil(threshold * n - 1e-9))


def containment_join(blocks: DataFrame, templates: list[tuple[str, str]], threshold: float = THRESHOLD) -> DataFrame:
    """``blocks`` has ``__tokens``, an array of distinct tokens; returns the matching blocks' other columns with ``label``,
    ``containment`` and ``shared`` (the tokens in common), a row for each block and template that it contains."""
    spark = blocks.sparkSession
    sets = [(i, label, sorted(set(text.split()))) for i, (label, text) in enumerate(templates)]
    vocabulary = sorted({w for _, _, s in sets for w in s})
    least = min(_need(len(s), threshold) for _, _, s in sets)
    # only tokens of templates count from here on
    seen = fence(blocks, __own=F.array_intersect("__tokens", F.array(*(F.lit(w) for w in vocabulary)))).drop("__tokens")
    counts = {r.t: r["count"] for r in seen.select(F.explode("__own").alias("t")).groupBy("t").count().collect()}
    order = {w: k for k, w in enumerate(sorted(vocabulary, key=lambda w: (counts.get(w, 0), w)))}
    prefix, full = [], []
    for i, label, s in sets:
        ranked, need = sorted(s, key=order.__getitem__), _need(len(s), threshold)
        prefix += [(w, i, pos, len(s), need) for pos, w in enumerate(ranked[: len(s) - need + 1])]
        full.append((i, label, ranked, need))
    pre = F.broadcast(spark.createDataFrame(prefix, "__t string, __i int, __pos int, __n int, __need int"))
    tab = F.broadcast(spark.createDataFrame(full, "__i int, label string, __all array<string>, __least int"))
    exploded = seen.where(F.size("__own") >= least).select("*", F.explode("__own").alias("__t"))
    hit = exploded.join(pre, "__t").where((F.size("__own") >= F.col("__need")) & (F.col("__n") - F.col("__pos") >= F.col("__need")))
    hit = hit.join(tab, "__i")
    # a pair is met once for each shared prefix token; it counts at the first
    first = F.element_at(F.filter("__all", lambda w: F.array_contains("__own", w)), 1)
    hit = hit.where(F.col("__t") == first)
    shared = F.array_intersect("__own", "__all")
    return hit.where(F.size(shared) >= F.col("__need")).select(*(c for c in blocks.columns if c != "__tokens"), "label", (F.size(shared) / F.col("__n")).alias("containment"), shared.alias("shared"))


def best_labels(match: DataFrame, block: list[str]) -> DataFrame:
    """A row for each block: ``block`` and ``__m``, its matches without those whose tokens a template with more containment shares too."""
    m = match.groupBy(*block).agg(F.collect_list(F.struct("label", "containment", "shared")).alias("__m"))
    better = lambda x, y: (y["containment"] > x["containment"]) & (F.size(F.array_except(x["shared"], y["shared"])) == 0)
    return m.withColumn("__m", F.filter("__m", lambda x: ~F.exists("__m", lambda y: better(x, y))))


def text_blocks(df: DataFrame, text: str, keep: list[str]) -> DataFrame:
    """A row for each text block: ``keep``, ``__at`` (number of its window) and ``__tokens``."""
    step = BLOCK_WORDS // 2
    d = fence(df.select(*keep, F.col(f"`{text}`").alias("__t")), __w=F.split(normal(F.col("__t")), " ")).drop("__t")
    w = F.col("__w")
    windows = F.when(F.size(w) <= BLOCK_WORDS, F.array(w)).otherwise(F.transform(F.sequence(F.lit(0), F.ceil((F.size(w) - BLOCK_WORDS) / step).cast("int")), lambda i: F.slice(w, i * step + 1, F.lit(BLOCK_WORDS))))
    return d.select(*keep, F.posexplode(windows).alias("__at", "__b")).select(*keep, "__at", F.array_distinct("__b").alias("__tokens"))


def _spaces(x: Column) -> Column:
    return F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit("")))


def base_scan(df: DataFrame, text: str) -> DataFrame:
    """Adds ``__n`` (words), ``__base`` (places), ``__first``, ``__last`` and ``__labels`` of the base phrases."""
    d = fence(df, __flat=F.concat(F.lit(" "), normal(F.col(f"`{text}`")), F.lit(" ")))
    f = F.col("__flat")
    n = F.when(f == "  ", F.lit(0)).otherwise(_spaces(f) - 1).cast("long")
    found = []
    for phrase, label in PHRASES:
        k = len(phrase.split())
        gaps = F.split(f, f"(?<= ){phrase}(?= )", -1)
        hit = F.when(f.contains(f" {phrase} "), F.struct((F.size(gaps) - 1).cast("long").alias("n"), (_spaces(F.get(gaps, F.lit(0))) - 1).cast("long").alias("first"), (n - (_spaces(F.element_at(gaps, -1)) - 1) - k).cast("long").alias("last"), F.lit(label).alias("label")))
        found.append(hit)
    d = fence(d, __n=n, __hits=F.filter(F.array(*found), lambda x: x.isNotNull())).drop("__flat")
    h = F.col("__hits")
    return fence(d, __base=F.aggregate(h, F.lit(0).cast("long"), lambda a, x: a + x["n"]), __first=F.array_min(F.transform(h, lambda x: x["first"])), __last=F.array_max(F.transform(h, lambda x: x["last"])), __labels=F.sort_array(F.transform(h, lambda x: x["label"]))).drop("__hits")


def scan(docs: DataFrame, text: str = "text", key: str = "doc_id", templates=TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """A row for each document: key, the base scan, ``__more`` (labels by the join) and ``__best`` (largest containment)."""
    d = docs.select(F.col(f"`{key}`").alias(key), F.col(f"`{text}`").alias("__text"), *row_key(F.col(f"`{key}`"), F.col(f"`{text}`")))
    match = containment_join(text_blocks(d, "__text", ["__k1", "__k2"]), list(templates), threshold)
    # notices differ by few words: those that a better one explains in the same block go
    match = best_labels(match, ["__k1", "__k2", "__at"]).select("__k1", "__k2", F.inline("__m"))
    found = match.groupBy("__k1", "__k2").agg(F.collect_set("label").alias("__more"), F.max("containment").alias("__best"))
    return base_scan(d, "__text").drop("__text").join(found, ["__k1", "__k2"], "left").drop("__k1", "__k2")


def query(spark, sf_dir: str) -> DataFrame:
    d = scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    more = F.coalesce(F.col("__more"), F.array().cast("array<string>"))
    score = F.greatest(F.coalesce(F.col("__best"), F.lit(0.0)), F.when(F.col("__base") > 0, F.lit(1.0)).otherwise(F.lit(0.0)))
    return d.select("doc_id", F.col("__n").alias("n_words"), F.col("__base").alias("n_base"), F.col("__first").alias("first_word"), F.col("__last").alias("last_word"), F.array_join("__labels", ",").alias("base_labels"), F.array_join(F.sort_array(F.array_union(F.col("__labels"), more)), ",").alias("labels"), score.alias("score"))
