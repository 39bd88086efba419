"""Licence scan by a positional index of rare template words.

Corpus document frequencies rank the words of all templates. A file looks up its own rarest licence words: for every template,
those of the template's words that the file holds, highest IDF first, one more than may differ at an accepted place plus one.
Of the words at an accepted place at most so many are missing, so that two of the looked-up words at least stand there.
A posting says at which offset of a template a word stands; the places of two looked-up words agree on a start if place less offset
is the same. Starts on which two agree (one, for a template of one word) are then compared in full: a start is accepted
if enough template words stand at their relative places and one of the template's key phrases does so word for word.
Base phrases are templates that must match whole. All of it is DataFrame expressions; the driver sees one count per template word.

Defined cases: a null or empty text has no words; places are counted once each, overlapping ones too; repeated rows are
scanned one by one; kept columns may have any names; a text's words are one array, so a task's memory grows with its longest text.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F

from graftwork.llm.urlfilter import LOWER, UPPER

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BREAK = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


@dataclass(frozen=True)
class Template:
    """``keys``: phrases of the text of which one must match whole. ``base``: counted among the base places."""

    label: str
    text: str
    keys: tuple[str, ...] = ()
    base: bool = False

    @property
    def words(self) -> list[str]:
        return words_of(self.text)


def words_of(text: str | None) -> list[str]:
    return re.findall(WORD, "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


#: The base phrases and their labels.
BASE = (Template("cc-by", "cc by", base=True), Template("gpl", "general public license", base=True), Template("reserved", "all rights reserved", base=True))

#: Notices by which files name their licence, with the phrase that decides.
NOTICES = (
    Template("apache-2.0", "licensed under the apache license version 2 0", ("apache license version 2 0",)),
    Template("mit", "released under the mit license", ("mit license",)),
    Template("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software", ("hereby granted free of charge",)),
    Template("gpl-3.0", "licensed under the gnu general public license version 3", ("general public license version 3",)),
    Template("gpl-2.0", "licensed under the gnu general public license version 2", ("general public license version 2",)),
    Template("lgpl", "gnu lesser general public license", ("lesser general public license",)),
    Template("agpl-3.0", "gnu affero general public license version 3", ("affero general public license",)),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted", ("redistribution and use in source and binary forms",)),
    Template("mpl-2.0", "subject to the terms of the mozilla public license v 2 0", ("mozilla public license",)),
    Template("cc-by-nc", "licensed under cc by nc 4 0", ("cc by nc",)),
    Template("cc-by-sa", "licensed under cc by sa 4 0", ("cc by sa",)),
    Template("cc0", "cc0 1 0 universal public domain dedication", ("cc0 1 0 universal",)),
    Template("epl-2.0", "available under the terms of the eclipse public license 2 0", ("eclipse public license",)),
    Template("unlicense", "free and unencumbered software released into the public domain", ("unencumbered software",)),
    Template(
        "mit",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software"
        " to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense"
        " and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions"
        " the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
        ("to deal in the software without restriction", "sublicense and or sell copies"),
    ),
    Template(
        "apache-2.0",
        "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license"
        " you may obtain a copy of the license at http www apache org licenses license 2 0",
        ("except in compliance with the license", "apache license version 2 0"),
    ),
    Template(
        "bsd",
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"
        " redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
        ("redistributions of source code must retain", "redistribution and use in source and binary forms"),
    ),
)


def word_array(text: Column) -> Column:
    folded = F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)
    return F.array_remove(F.split(folded, BREAK), "")


def document_frequencies(docs: DataFrame, vocabulary: list[str]) -> dict[str, int]:
    """In how many documents each template word stands: one row per word of the vocabulary."""
    seen = docs.select(F.explode(F.array_intersect(F.array(*map(F.lit, vocabulary)), word_array(F.col("text")))).alias("word"))
    return {r["word"]: r["n"] for r in seen.groupBy("word").agg(F.count(F.lit(1)).alias("n")).collect()}


def misses(template: Template, least: float) -> int:
    """How many words of an accepted place may differ from the template's."""
    n = len(template.words)
    return 0 if template.base else max(k for k in range(n + 1) if (n - k) / n >= least)


def ranked(template: Template, df: dict[str, int]) -> list[tuple[str, int]]:
    """(word, offset) of the template's words, the rarest in the corpus first."""
    return [(w, i) for i, w in sorted(enumerate(template.words), key=lambda x: (df.get(x[1], 0), x[0]))]


def looked_up(template: Template, least: float) -> int:
    """How many of a template's words that a file holds are looked up, so that two of them at least stand at an accepted place."""
    return min(len(template.words), misses(template, least) + 2)


def _phrase_starts(template: Template) -> list[tuple[int, list[str]]]:
    """(offset in the template, words) of each key phrase."""
    words, out = template.words, []
    for phrase in template.keys or (template.text,):
        key = words_of(phrase)
        at = next(i for i in range(len(words)) if words[i : i + len(key)] == key)
        out.append((at, key))
    return out


def scan(docs: DataFrame, templates=BASE + NOTICES, least: float = 0.8, keep: list[str] | None = None) -> DataFrame:
    """The kept columns, n_words and ``found``: accepted (template number, start, share of words matched) of every document."""
    keep = ["doc_id"] if keep is None else keep
    vocabulary = sorted({w for t in templates for w in t.words})
    df = document_frequencies(docs, vocabulary)
    own = {c: f"_k{i}" for i, c in enumerate(keep)}
    words = F.col("_words")
    base = docs.select(*[F.col(f"`{c}`").alias(a) for c, a in own.items()], word_array(F.col("text")).alias("_words"))
    # The file's licence words; a template is open only if the file holds enough of them.
    held = base.withColumn("_held", F.array_intersect(F.array(*map(F.lit, vocabulary)), words))
    index = []
    for t, template in enumerate(templates):
        posts = F.array(*[F.struct(F.lit(w).alias("w"), F.lit(t).alias("t"), F.lit(o).alias("o")) for w, o in ranked(template, df)])
        mine = F.filter(posts, lambda p: F.array_contains(F.col("_held"), p["w"]))
        few = len(template.words) - misses(template, least)
        distinct = len(set(template.words)) - misses(template, least)
        enough = (F.size(mine) >= few) & (F.size("_held") >= max(1, distinct))
        index.append(F.when(enough, F.slice(mine, 1, looked_up(template, least))).otherwise(F.slice(posts, 1, 0)))
    opened = held.withColumn("_posts", F.when(F.size("_held") > 0, F.flatten(F.array(*index)))).withColumn("_rare", F.array_distinct(F.transform("_posts", lambda p: p["w"])))
    spot = F.transform(words, lambda w, i: F.struct(w.alias("w"), i.alias("i")))
    placed = opened.withColumn("_places", F.when(F.size("_rare") > 0, F.filter(spot, lambda x: F.array_contains(F.col("_rare"), x["w"]))))
    votes = F.flatten(
        F.transform("_places", lambda x: F.transform(F.filter("_posts", lambda p: p["w"] == x["w"]), lambda p: F.struct(p["t"].alias("t"), (x["i"] - p["o"]).alias("start"))))
    )
    voted = placed.withColumn("_votes", F.array_sort(votes))
    single = F.array(*[F.lit(len(t.words) == 1) for t in templates])
    # Sorted votes: a start that two places agree on has an equal neighbour.
    agreed = F.array_distinct(F.filter("_votes", lambda v, i: F.get(single, v["t"]) | ((i > 0) & (F.get("_votes", i - 1) == v))))
    table = F.array(*[F.array(*map(F.lit, t.words)) for t in templates])

    def at(start: Column, offset: Column | int) -> Column:
        """The word at a place, or null outside of the document."""
        place = start + offset + 1
        return F.when((place >= 1) & (place <= F.size(words)), F.get(words, place - 1))

    def share(v: Column) -> Column:
        mine = F.get(table, v["t"])
        hits = F.aggregate(F.transform(mine, lambda w, j: (at(v["start"], j).eqNullSafe(w)).cast("int")), F.lit(0), lambda a, x: a + x)
        return hits / F.size(mine)

    def phrase(v: Column) -> Column:
        """Whether one of the template's key phrases stands there whole."""
        out = F.lit(False)
        for t, template in enumerate(templates):
            fits = [_all([at(v["start"], o + j).eqNullSafe(w) for j, w in enumerate(key)]) for o, key in _phrase_starts(template)]
            out = F.when(v["t"] == t, _any(fits)).otherwise(out)
        return out

    scored = F.transform(agreed, lambda v: F.struct(v["t"].alias("t"), v["start"].cast("long").alias("start"), share(v).alias("share"), phrase(v).alias("key")))
    found = F.filter(scored, lambda x: x["key"] & (x["share"] >= least))
    none = F.array().cast("array<struct<t:int,start:bigint,share:double,key:boolean>>")
    return voted.select(*[F.col(a).alias(c) for c, a in own.items()], F.size("_words").cast("long").alias("n_words"), F.coalesce(found, none).alias("found"))


def _all(cols: list[Column]) -> Column:
    out = cols[0]
    for c in cols[1:]:
        out = out & c
    return out


def _any(cols: list[Column]) -> Column:
    out = cols[0]
    for c in cols[1:]:
        out = out | c
    return out


def summary(found: DataFrame, templates=BASE + NOTICES) -> DataFrame:
    """One row per document: base places, labels, and the best share of any accepted notice."""
    names = F.array(*[F.lit(t.label) for t in templates])
    is_base = F.array(*[F.lit(t.base) for t in templates])
    base = F.filter("found", lambda x: F.get(is_base, x["t"]))
    listed = lambda a: F.array_join(F.array_sort(F.array_distinct(F.transform(a, lambda x: F.get(names, x["t"])))), ",")
    starts = F.transform(base, lambda x: x["start"])
    return found.select(
        "doc_id", "n_words", F.size(base).cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        listed(base).alias("base_labels"), listed(F.col("found")).alias("labels"), F.coalesce(F.array_max(F.transform("found", lambda x: x["share"])), F.lit(0.0)).alias("score"),
    )


def brute_force(text: str | None, templates=BASE + NOTICES, least: float = 0.8) -> tuple:
    """The summary's columns of one text without an index, for tests; it tries every start."""
    w = words_of(text)
    found = []
    for template in templates:
        t = template.words
        get = lambda i: w[i] if 0 <= i < len(w) else None
        for s in range(-len(t), len(w)):
            share = sum(get(s + j) == x for j, x in enumerate(t)) / len(t)
            if share >= least and any([get(s + o + j) for j in range(len(k))] == k for o, k in _phrase_starts(template)):
                found.append((template, s, share))
    base = [s for t, s, _ in found if t.base]
    return (len(w), len(base), min(base, default=None), max(base, default=None), ",".join(sorted({t.label for t, _, _ in found if t.base})), ",".join(sorted({t.label for t, _, _ in found})), max((x for _, _, x in found), default=0.0))
