"""Licence scan: an exact set-similarity join of text blocks with licence templates, in Spark expressions only.

A block is a window of 48 words, every 24 words, so each passage of up to 24 words lies whole in some block. A template
matches a block that holds at least 90 % of the template's distinct words. Words are ordered by their frequency over all
documents, rarest first. Then a match must share one of a template's first words (prefix filter), the block must hold
enough template words at all (length filter), and enough must be left after the shared word on both sides (positional
filter); what passes is counted in full. A text is cut into words once; a text that as a whole lacks some words of every template is
settled by one hash lookup per word.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import Scratch, let, words

BLOCK, STRIDE = 48, 24
#: Share of a template's distinct words, in hundredths, that a block must hold.
CONTAINMENT = 90

# Base phrases with their labels.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
# Licence sentences with their labels, at most 24 words each.
TEMPLATES = (
    ("agpl", "gnu affero general public license version 3"),
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("apache-2.0", "you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("cc-by-nc-4.0", "licensed under cc by nc 4 0"),
    ("cc-by-4.0", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-sa-4.0", "this work is licensed under a creative commons attribution sharealike 4 0 international license"),
    ("cc0", "has waived all copyright and related or neighboring rights to this work"),
    ("gpl-3.0", "this work is licensed under the gnu general public license version 3"),
    ("gpl", "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("reserved", "copyright all rights reserved no part of this publication may be reproduced"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("warranty", "the software is provided as is without warranty of any kind express or implied"),
)


#: Words of a text before its letters A-Z are lower-cased: digits, ASCII letters and all beyond ASCII.
RAW = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def vocabulary(templates=TEMPLATES, base=BASE) -> list[str]:
    """The words of templates and base phrases, in order."""
    return sorted({w for _, t in templates for w in t.split()} | {w for p, _ in base for w in p.split()})


def scan(docs: DataFrame, text: str = "text", templates=TEMPLATES, base=BASE) -> DataFrame:
    """``docs`` with a struct ``_scan``: all that later steps need of a text, so that each is cut into words once.

    n_words; places (start word and label of all base phrases, ascending); held (the vocabulary's words that the text has); and, only where some
    template has enough of its words in the text (the length filter over the whole text), ids: each word's number in the vocabulary, 0 for others.
    Only A-Z are lower-cased. Null and empty texts have no words. One narrow pass, linear in the words of a text; a column ``_scan`` is replaced.
    """
    vocab = vocabulary(templates, base)
    known = F.array(*map(F.lit, vocab))
    heads = sorted({p.split()[0] for p, _ in base})
    needs = [(sorted(set(t.split())), _need(len(set(t.split())))) for _, t in templates]

    def place_label(hits: Column, x: Column, j: Column) -> Column:
        out = F.lit(None).cast("string")
        for p, label in reversed(base):
            first, *rest = p.split()
            same = x["word"] == first
            for k, w in enumerate(rest, 1):
                nxt = F.get(hits, j + k)
                same = same & F.coalesce((nxt["word"] == w) & (nxt["at"] == x["at"] + k), F.lit(False))
            out = F.when(same, F.lit(label)).otherwise(out)
        return F.when(x["word"].isin(heads), out)

    def of(ws: Column, hits: Column) -> Column:
        held = F.array_distinct(F.transform(hits, lambda x: x["word"]))
        places = F.filter(F.transform(hits, lambda x, j: F.struct(x["at"].alias("at"), place_label(hits, x, j).alias("label"))), lambda x: x["label"].isNotNull())
        possible = F.lit(False)
        for own, need in needs:
            possible = possible | (F.size(F.array_intersect(F.array(*map(F.lit, own)), held)) >= need)
        possible = (F.size(held) >= min(n for _, n in needs)) & possible
        ids = F.transform(ws, lambda w: F.when(is_known(w), F.array_position(known, F.lower(w)).cast("int")).otherwise(F.lit(0)))
        return F.struct(F.size(ws).cast("long").alias("n_words"), places.alias("places"), held.alias("held"), F.when(possible, ids).alias("ids"))

    # a word beyond ASCII may be lower-cased into one of the vocabulary, but doesn't count
    is_known = lambda w: F.lower(w).isin(vocab) & (F.octet_length(w) == F.length(w))
    hit = lambda ws: F.filter(F.transform(ws, lambda w, i: F.when(is_known(w), F.struct(i.cast("long").alias("at"), F.lower(w).alias("word")))), lambda x: x.isNotNull())
    return docs.withColumn("_scan", let(words(F.col(text), RAW), lambda ws: let(hit(ws), lambda hits: of(ws, hits))))


def _need(size: int) -> int:
    return -(-CONTAINMENT * size // 100)


def word_order(scanned: DataFrame, templates=TEMPLATES, base=BASE) -> list[str]:
    """The vocabulary by the number of documents that hold each word, over all documents, rarest first. One row per word of the vocabulary reaches the driver."""
    n = {r["w"]: r["count"] for r in scanned.select(F.explode("_scan.held").alias("w")).groupBy("w").count().collect()}
    return sorted(vocabulary(templates, base), key=lambda w: (n.get(w, 0), w))


def with_licenses(scanned: DataFrame, order: list[str], templates=TEMPLATES, base=BASE) -> DataFrame:
    """``scanned`` (see ``scan``) with a struct ``_lic`` in place of ``_scan``: n_words, places, and blocks, one (start word, label, words held, words of the template) per match."""
    rank = {w: k for k, w in enumerate(order, 1)}
    by_id = F.array(*(F.lit(rank[w]) for w in vocabulary(templates, base)))
    sets = [(label, sorted({rank[w] for w in t.split()})) for label, t in templates]
    prefix = sorted({k for _, r in sets for k in r[: len(r) - _need(len(r)) + 1]})
    known = F.array(*(F.struct(F.lit(label).alias("label"), F.array(*map(F.lit, r)).alias("ranks"), F.array(*map(F.lit, r[: len(r) - _need(len(r)) + 1])).alias("prefix"), F.lit(len(r)).alias("size"), F.lit(_need(len(r))).alias("need")) for label, r in sets))

    def could(br: Column, t: Column) -> Column:
        """Length filter, then prefix and positional filter."""
        left = lambda r: 1 + F.least(t["size"] - F.array_position(t["ranks"], r), F.size(br) - F.array_position(br, r))
        return (F.size(br) >= t["need"]) & F.exists(t["prefix"], lambda r: F.array_contains(br, r) & (left(r) >= t["need"]))

    def matches(ranks: Column, b: Column) -> Column:
        def of(br: Column) -> Column:
            held = F.transform(F.filter(known, lambda t: could(br, t)), lambda t: F.struct((b * STRIDE).cast("long").alias("start"), t["label"].alias("label"), F.size(F.array_intersect(br, t["ranks"])).alias("held"), t["size"].alias("size"), t["need"].alias("need")))
            return F.transform(F.filter(held, lambda m: m["held"] >= m["need"]), lambda m: F.struct(m["start"].alias("start"), m["label"].alias("label"), m["held"].alias("held"), m["size"].alias("size")))

        here = F.slice(ranks, b * STRIDE + 1, F.lit(BLOCK))
        return let(F.sort_array(F.array_distinct(F.filter(here, lambda r: r > 0))), of)

    def blocks(ranks: Column) -> Column:
        last = F.greatest(F.ceil((F.size(ranks) - BLOCK) / F.lit(STRIDE)), F.lit(0)).cast("int")
        hit = F.filter(F.transform(ranks, lambda r, i: F.when(r.isin(prefix), i)), lambda i: i.isNotNull())
        # a word at i is in block i // stride and in the one before it, as a block is two strides long
        near = F.flatten(F.transform(hit, lambda i: F.array(F.floor(i / STRIDE).cast("int"), F.floor(i / STRIDE).cast("int") - 1)))
        cand = F.filter(F.array_distinct(near), lambda b: (b >= 0) & (b <= last))
        return F.flatten(F.transform(F.sort_array(cand), lambda b: matches(ranks, b)))

    none = F.array().cast("array<struct<start:bigint,label:string,held:int,size:int>>")
    ranks = F.transform("_scan.ids", lambda i: F.when(i > 0, F.element_at(by_id, F.greatest(i, F.lit(1)))).otherwise(F.lit(0)))
    found = F.when(F.col("_scan.ids").isNotNull(), let(ranks, blocks)).otherwise(none)
    return scanned.withColumn("_lic", F.struct(F.col("_scan.n_words").alias("n_words"), F.col("_scan.places").alias("places"), found.alias("blocks"))).drop("_scan")


def scan_all(docs: DataFrame, text: str = "text", templates=TEMPLATES, base=BASE) -> DataFrame:
    """Both passes: the columns of ``docs`` but the text, with ``_lic``. What the first finds is written, so texts are read once."""
    kept = Scratch(docs.sparkSession).keep(scan(docs, text, templates, base).drop(text))
    return with_licenses(kept, word_order(kept, templates, base), templates, base)


def license_blocks(docs: DataFrame, text: str = "text") -> DataFrame:
    """One row per match: the columns of ``docs`` but the text, with start (word of the block), label, held and size (words held, words of the template), which replace columns of these names."""
    made = scan_all(docs.drop("start", "label", "held", "size"), text)
    return made.withColumn("_m", F.explode("_lic.blocks")).select("*", "_m.*").drop("_lic", "_m")


def summary(made: DataFrame) -> DataFrame:
    """The per-document digest of ``with_licenses``; places and blocks become counts, ends and labels."""
    p, b = F.col("_lic.places"), F.col("_lic.blocks")
    at = F.transform(p, lambda x: x["at"])
    own = F.transform(p, lambda x: x["label"])
    join = lambda a: F.array_join(F.array_sort(F.array_distinct(a)), ",")
    best = F.coalesce(F.array_max(F.transform(b, lambda m: m["held"] / m["size"])), F.lit(0.0))
    return made.select(
        "doc_id", F.col("_lic.n_words").alias("n_words"), F.size(p).cast("long").alias("n_base"), F.array_min(at).alias("first_word"), F.array_max(at).alias("last_word"),
        join(own).alias("base_labels"), join(F.concat(own, F.transform(b, lambda m: m["label"]))).alias("labels"), F.when(F.size(p) > 0, F.lit(1.0)).otherwise(best).alias("score"), F.size(b).cast("long").alias("n_blocks"),
    )
