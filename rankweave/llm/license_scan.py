"""Licence scans by a positional index of rare words. DataFrame functions only.

Words are runs of ASCII letters, digits and all characters beyond ASCII, A-Z lowered. The index has, for every word of the licence
templates but the commonest of the language, the templates and places where it stands. How rare such a word is comes from all
documents. Every licence word of a document is looked up; a posting that stands at the same distance from the word as
others supports one alignment of the template. A template is found if the best alignment gathers enough of the weight
that its own rare words have, and if its key phrases stand in the text. Plain phrases are counted beside.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, starts

# Phrases and labels of the base, templates with label, words, and key phrases (any of a line's alternatives, all lines).
PHRASES = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
TEMPLATES = (
    ("apache-2.0", "licensed under the apache license version 2 0", ("apache license version 2",)),
    ("apache-2.0", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license", ("apache license version 2",)),
    ("mit", "released under the mit license", ("mit license",)),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", ("permission is hereby granted free of charge",)),
    ("gpl-3.0", "this work is licensed under the gnu general public license version 3", ("gnu general public license version 3",)),
    ("gpl-2.0", "this work is licensed under the gnu general public license version 2", ("gnu general public license version 2",)),
    ("gpl-3.0", "redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3", ("gnu general public license", "version 3")),
    ("lgpl", "licensed under the gnu lesser general public license", ("gnu lesser general public license",)),
    ("agpl", "licensed under the gnu affero general public license", ("gnu affero general public license",)),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0", ("mozilla public license v 2",)),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ("redistribution and use in source and binary forms",)),
    ("cc-by-4.0", "licensed under cc by 4 0", ("cc by 4",)),
    ("cc-by-sa-4.0", "licensed under cc by sa 4 0", ("cc by sa 4",)),
    ("cc-by-nc-4.0", "licensed under cc by nc 4 0", ("cc by nc 4",)),
    ("cc-by-nd-4.0", "licensed under cc by nd 4 0", ("cc by nd 4",)),
    ("cc-by", "this work is licensed under a creative commons attribution international license", ("creative commons attribution",)),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", ("with or without fee is hereby granted",)),
)
COMMON = frozenset("the of and to a in is it or any this that for with by as are be you may not use free work work version v 0 2 3 4 sa either".split())
#: Share of a template's weight that one alignment needs.
ENOUGH = 0.6
_WORD, _GAP = r"[0-9A-Za-z\x80-\x{10FFFF}]", r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def _pattern(*phrases: str) -> str:
    """Any of the phrases, word by word, in either case."""
    return rf"(?i)(?<!{_WORD})(?:{'|'.join(p.replace(' ', _GAP) for p in phrases)})(?!{_WORD})"


def _prefix_tree(words: list[str]) -> str:
    """A pattern of exactly these words that decides letter by letter."""
    after: dict[str, list[str]] = {}
    for w in words:
        after.setdefault(w[:1], []).append(w[1:])
    ways = [c + _prefix_tree(rest) for c, rest in sorted(after.items()) if c]
    joined = ways[0] if len(ways) == 1 else f"(?:{'|'.join(ways)})" if ways else ""
    return f"(?:{joined})?" if ways and "" in after else joined


def _any_word(words: list[str]) -> str:
    """Any of the words, in either case."""
    first = "".join(sorted({w[0] for w in words} | {w[0].upper() for w in words}))
    return rf"(?<!{_WORD})(?=[{first}])(?i:{_prefix_tree(words)})(?!{_WORD})"


def lexicon() -> list[str]:
    """Words of the templates that are worth a posting."""
    return sorted({w for _, t, _ in TEMPLATES for w in t.split()} - COMMON)


def _words(text: Column) -> Column:
    return F.regexp_count(text, F.lit(f"{_WORD}+"))


def rarity(documents: DataFrame) -> dict[str, float]:
    """Weight of each licence word that occurs: the logarithm of all documents over those that have it. At most the lexicon reaches the driver."""
    own = F.array_distinct(F.transform(F.regexp_extract_all("text", F.lit(_any_word(lexicon())), F.lit(0)), F.lower))
    rows = documents.select(F.explode(F.concat(F.array(F.lit("")), F.coalesce(own, F.array()))).alias("w")).groupBy("w").count().collect()
    seen = {r["w"]: r["count"] for r in rows}
    return {w: math.log1p(seen[""] / n) for w, n in sorted(seen.items()) if w}


def _places(text: Column) -> Column:
    """Array of (word, at) of every licence word of the text."""
    pattern = _any_word(lexicon())
    none = F.lit([]).cast("array<struct<word:string,at:int>>")

    def located(rows: Column) -> Column:
        """Words before each: those between, and the licence words themselves."""
        return let(F.transform(rows, lambda x: F.struct(x["word"].alias("word"), _words(x["before"]).alias("n"))), lambda seen: F.zip_with(seen, starts(F.transform(seen, lambda x: x["n"] + 1)), lambda x, before: F.struct(F.lower(x["word"]).alias("word"), (before + x["n"]).alias("at"))))

    zipped = F.arrays_zip(F.split(text, pattern, -1).alias("before"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("word"))
    found = let(zipped, lambda x: let(F.slice(x, F.lit(1), F.size(x) - 1), located))
    return F.when(F.rlike(text, F.lit(pattern)), found).otherwise(none)


def _base(text: Column) -> list[Column]:
    """For each phrase: the pieces of the text between its places, or null where it has none."""
    some = F.rlike(text, F.lit(_pattern(*(p for p, _ in PHRASES))))
    return [F.when(some & F.rlike(text, F.lit(_pattern(p))), F.split(text, _pattern(p), -1)).alias(f"_p{i}") for i, (p, _) in enumerate(PHRASES)]


def _alignments(places: Column, weight: dict[str, float]) -> Column:
    """Array by template: the most weight that the text's licence words lend to one alignment."""
    known = F.create_map(*(x for w, v in weight.items() for x in (F.lit(w), F.lit(v))))
    stands = {w: [(t, i) for t, (_, words, _) in enumerate(TEMPLATES) for i, x in enumerate(words.split()) if x == w] for w in weight}
    posting = F.create_map(*(x for w, ps in stands.items() for x in (F.lit(w), F.array(*(F.struct(F.lit(t).alias("t"), F.lit(i).alias("i")) for t, i in ps)))))
    votes = F.transform(
        places,
        lambda p: F.transform(F.element_at(posting, p["word"]), lambda s: F.struct(s["t"].alias("t"), (p["at"] - s["i"]).alias("off"), F.element_at(known, p["word"]).alias("v"))),
    )

    def add(acc: Column, x: Column) -> Column:
        held = F.when((acc["t"] == x["t"]) & (acc["off"] == x["off"]), acc["v"]).otherwise(0.0) + x["v"]
        best = F.transform(acc["best"], lambda b, i: F.when(i == x["t"], F.greatest(b, held)).otherwise(b))
        return F.struct(x["t"].alias("t"), x["off"].alias("off"), held.alias("v"), best.alias("best"))

    start = F.struct(F.lit(-1).alias("t"), F.lit(0).alias("off"), F.lit(0.0).alias("v"), F.array_repeat(F.lit(0.0), len(TEMPLATES)).alias("best"))
    return F.aggregate(F.array_sort(F.flatten(votes)), start, add, lambda a: a["best"])


def scan(documents: DataFrame) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) for every row.

    base_labels and labels are sorted, distinct and comma-joined; score is the share of the best template found, 0 without one. Null texts are empty;
    other columns are ignored. Counts are over all documents.
    """
    weight = rarity(documents)
    text = F.coalesce("text", F.lit(""))
    read = documents.select("doc_id", text.alias("text")).select("*", F.inline(F.array(F.struct(_words(F.col("text")).alias("_n"), *_base(F.col("text")), _places(F.col("text")).alias("_places")))))
    pieces = [(F.col(f"_p{i}"), len(p.split()), label) for i, (p, label) in enumerate(PHRASES)]
    places = [F.coalesce(F.size(p) - 1, F.lit(0)) for p, *_ in pieces]
    n_base = reduce(Column.__add__, [F.when(p.isNotNull(), n).otherwise(0) for (p, *_), n in zip(pieces, places, strict=True)])
    first = F.least(*(F.when(p.isNotNull(), _words(p[0])) for p, *_ in pieces))
    last = F.greatest(*(F.when(p.isNotNull(), F.col("_n") - n - _words(F.element_at(p, -1))) for p, n, _ in pieces))
    base = F.array_compact(F.array(*(F.when(p.isNotNull(), label) for p, _, label in pieces)))
    shares = F.array_repeat(F.lit(0.0), len(TEMPLATES))
    if weight:
        full = [max(1e-9, sum(sorted(weight[w] for w in t.split() if w in weight))) for _, t, _ in TEMPLATES]
        scored = F.zip_with(_alignments(F.col("_places"), weight), F.array(*map(F.lit, full)), lambda b, f: F.least(F.lit(1.0), b / f))
        shares = F.when(F.size("_places") > 0, scored).otherwise(shares)
    held = read.select("doc_id", "text", F.col("_n").cast("long").alias("n_words"), F.inline(F.array(F.struct(n_base.cast("long").alias("n_base"), first.cast("long").alias("first_word"), last.cast("long").alias("last_word"), base.alias("_base"), shares.alias("_shares")))))
    found = []
    for t, (label, _, phrases) in enumerate(TEMPLATES):
        stands = reduce(Column.__and__, [F.rlike("text", F.lit(_pattern(p))) for p in phrases])
        found.append(F.when(F.when(F.col("_shares")[t] >= ENOUGH, stands).otherwise(F.lit(False)), F.struct(F.lit(label).alias("label"), F.col("_shares")[t].alias("share"))))
    marked = held.select("doc_id", "n_words", "n_base", "first_word", "last_word", "_base", F.inline(F.array(F.struct(F.array_compact(F.array(*found)).alias("_found")))))
    joined = lambda a: F.array_join(F.array_sort(F.array_distinct(a)), ",")
    return marked.select(
        *["doc_id", "n_words", "n_base", "first_word", "last_word"],
        joined(F.col("_base")).alias("base_labels"),
        joined(F.concat("_base", F.transform("_found", lambda f: f["label"]))).alias("labels"),
        F.coalesce(F.array_max(F.transform("_found", lambda f: f["share"])), F.lit(0.0)).alias("score"),
    )
