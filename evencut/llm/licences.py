"""Licence scans with a positional index of rare words.

The rarest words of each template's key phrase have postings (template, offset). All of them in a file are
looked up; postings that agree on the relative position place a template in the file; its mandatory key phrase is
then verified at that place and the rest of the template is compared word by word.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import alnum_words, pick

#: Phrases of the base scan and their labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Opening words of public licence grants with a key phrase that must stand in its place.
TEMPLATES = {
    "apache-2-notice": ("licensed under the apache license version 2 0", "apache license"),
    "apache-2-grant": ("you may not use this file except in compliance with the license", "in compliance with the license"),
    "bsd-grant": ("redistribution and use in source and binary forms with or without modification are permitted", "source and binary forms"),
    "cc-by-nc-notice": ("licensed under cc by nc 4 0", "cc by nc"),
    "cc0-waiver": ("waived all copyright and related or neighboring rights to this work", "copyright and related or neighboring rights"),
    "gpl-grant": ("redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gnu general public license"),
    "isc-grant": ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "with or without fee"),
    "mit-grant": ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "hereby granted free of charge"),
    "mit-notice": ("released under the mit license", "mit license"),
    "mpl-2-notice": ("subject to the terms of the mozilla public license v 2 0", "mozilla public license"),
    "unlicense-grant": ("this is free and unencumbered software released into the public domain", "unencumbered software"),
}
# short notices; one with a version has the version in its key phrase, so that another version is not taken for it
for _label, _name, _versions in (
    ("gpl", "gnu general public license", ("1", "2", "3")),
    ("lgpl", "gnu lesser general public license", ("2 1", "3")),
    ("agpl", "gnu affero general public license", ("1", "3")),
):
    TEMPLATES[f"{_label}-notice"] = (f"licensed under the {_name}", f"under the {_name}")
    TEMPLATES |= {f"{_label}-{v.replace(' ', '.')}-notice": (f"licensed under the {_name} version {v}", f"under the {_name} version {v}") for v in _versions}
for _label, _code, _name in (("cc-by", "cc by", "attribution"), ("cc-by-sa", "cc by sa", "attribution sharealike")):
    for _v in ("1 0", "2 0", "2 5", "3 0", "4 0"):
        TEMPLATES[f"{_label}-{_v.replace(' ', '.')}-notice"] = (f"licensed under {_code} {_v}", f"under {_code} {_v}")
        TEMPLATES[f"{_label}-{_v.replace(' ', '.')}-full-notice"] = (f"licensed under a creative commons {_name} {_v}", f"creative commons {_name} {_v}")
TEMPLATES |= {f"bsd-{n}-notice": (f"licensed under the bsd {n} clause license", f"bsd {n} clause license") for n in "234"}
TEMPLATES["bsd-notice"] = ("licensed under the bsd license", "under the bsd license")


@dataclass(frozen=True)
class LicenceRule:
    """``min_agreeing``: looked-up words at one relative position. ``min_match``: share of the template's words there.

    Looked up are the ``min_agreeing`` rarest words of every key phrase, however many of them a file has. As the key
    phrase must stand whole in its place, no template that can be verified is left unplaced.
    """

    min_agreeing: int = 2
    min_match: float = 0.7


def _split(templates: dict[str, tuple[str, str]]) -> list[tuple[str, list[str], int, list[str]]]:
    out = []
    for label, (text, key) in sorted(templates.items()):
        words, phrase = text.split(), key.split()
        at = next(i for i in range(len(words)) if words[i : i + len(phrase)] == phrase)
        out.append((label, words, at, phrase))
    return out


def document_shares(docs: DataFrame, templates: dict[str, tuple[str, str]] = TEMPLATES) -> dict[str, float]:
    """Share of all documents that have each template word. The driver gets one number for each word of the templates."""
    vocabulary = sorted({w for _, words, _, _ in _split(templates) for w in words})
    n = docs.count()
    present = pick(docs, "text").select(F.explode(F.array_intersect(alnum_words(F.col("text")), F.lit(vocabulary))).alias("word"))
    seen = {r[0]: r[1] for r in present.groupBy("word").count().collect()}
    return {w: seen.get(w, 0) / max(1, n) for w in vocabulary}


def lookup_words(shares: dict[str, float], rule: LicenceRule, templates: dict[str, tuple[str, str]] = TEMPLATES) -> list[list[str]]:
    """For each template, in the order of labels, the words of its key phrase of the highest inverse document frequency, ties by the word."""
    return [sorted(set(phrase), key=lambda w: (shares[w], w))[: rule.min_agreeing] for _, _, _, phrase in _split(templates)]


def _count(text: Column, phrase: str) -> Column:
    return F.regexp_count(text, F.lit(f"(?<= ){phrase}(?= )"))


def _word_number(before: Column) -> Column:
    """Words in a part of the normalised text, which has one blank before and after each word."""
    return (F.length(before) - F.length(F.replace(before, F.lit(" "), F.lit("")))).cast("long")


def licence_report(docs: DataFrame, rule: LicenceRule = LicenceRule(), templates: dict[str, tuple[str, str]] = TEMPLATES) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): words, base places and labels, all labels, and the best template match.

    A null or empty text has no words and no labels, score 0. A base place scores 1, else the score is the
    matched share of the best template that was placed and verified.
    """
    split = _split(templates)
    looked_up = lookup_words(document_shares(docs, templates), rule, templates)
    postings = F.array(*[F.struct(F.lit(w).alias("word"), F.lit(t).alias("template"), F.lit(at + o).alias("offset")) for t, (_, _, at, phrase) in enumerate(split) for o, w in enumerate(phrase) if w in looked_up[t]])
    known = F.lit(sorted({w for ws in looked_up for w in ws}))
    rows = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), alnum_words(F.col("text")).alias("words"))
    rows = rows.select("doc_id", "words", F.size("words").cast("long").alias("n_words"), F.concat(F.lit(" "), F.array_join("words", " "), F.lit(" ")).alias("norm"))

    # the base scan
    counts = {p: _count(F.col("norm"), p) for p in BASE_PHRASES}
    rows = rows.withColumn("_counts", F.when(F.col("norm").rlike("mit license|apache license|cc by nc"), F.array(*counts.values())).otherwise(F.array(*[F.lit(0)] * len(counts))))
    firsts, lasts, labels = [], [], []
    for i, (phrase, label) in enumerate(BASE_PHRASES.items()):
        has = F.col("_counts")[i] > 0
        firsts.append(F.when(has, _word_number(F.substring_index("norm", f" {phrase} ", 1))))
        lasts.append(F.when(has, F.col("n_words") - len(phrase.split()) - _word_number(F.substring_index("norm", f" {phrase} ", -1))))
        labels.append(F.when(has, F.lit(label)))
    # the rare-word index
    rows = rows.withColumn("_rare", F.array_intersect("words", known))
    places = F.filter(
        F.transform(F.when(F.size("_rare") >= rule.min_agreeing, F.col("words")).otherwise(F.array().cast("array<string>")), lambda w, i: F.struct(w.alias("word"), i.alias("at"))),
        lambda s: F.array_contains("_rare", s["word"]),
    )
    rows = rows.withColumn("_places", places)
    votes = F.flatten(F.transform("_places", lambda p: F.transform(F.filter(postings, lambda q: q["word"] == p["word"]), lambda q: F.struct(q["template"].alias("template"), (p["at"] - q["offset"]).alias("start")))))
    # equal votes stand in a row once sorted
    rows = rows.withColumn("_votes", F.array_sort(votes))
    agreeing = F.filter("_votes", lambda v, i: (i >= rule.min_agreeing - 1) & (v == F.get(F.col("_votes"), F.greatest(i - (rule.min_agreeing - 1), F.lit(0)))))
    rows = rows.withColumn("_placed", F.array_distinct(agreeing))
    tables = F.array(*[F.struct(F.lit(label).alias("label"), F.lit(words).alias("words"), F.lit(at).alias("key_at"), F.lit(phrase).alias("phrase")) for label, words, at, phrase in split])

    def judged(v: Column) -> Column:
        t = F.get(tables, v["template"])
        key_at = v["start"] + t["key_at"]
        key = (key_at >= 0) & (F.slice("words", F.greatest(key_at + 1, F.lit(1)), F.size(t["phrase"])) == t["phrase"])
        # no template starts so early that more than its head is missing; words before the file's first never match
        found = F.aggregate(F.sequence(F.lit(0), F.size(t["words"]) - 1), F.lit(0), lambda a, o: a + F.when((v["start"] + o >= 0) & (F.get(F.col("words"), F.greatest(v["start"] + o, F.lit(0))) == F.get(t["words"], o)), 1).otherwise(0))
        return F.struct(t["label"].alias("label"), F.when(key, found / F.size(t["words"])).otherwise(F.lit(0.0)).alias("score"))

    rows = rows.withColumn("_judged", F.filter(F.transform("_placed", judged), lambda j: j["score"] >= rule.min_match))
    n_base = sum((F.col("_counts")[i] for i in range(1, len(counts))), F.col("_counts")[0]).cast("long")
    base = F.array_sort(F.array_distinct(F.array_compact(F.array(*labels))))
    every = F.array_sort(F.array_distinct(F.concat(base, F.transform("_judged", lambda j: j["label"]))))
    best = F.coalesce(F.array_max(F.transform("_judged", lambda j: j["score"])), F.lit(0.0))
    return rows.select(
        "doc_id", "n_words", n_base.alias("n_base"), F.array_min(F.array(*firsts)).alias("first_word"), F.array_max(F.array(*lasts)).alias("last_word"),
        F.array_join(base, ",").alias("base_labels"), F.array_join(every, ",").alias("labels"), F.when(n_base > 0, F.lit(1.0)).otherwise(best).alias("score"),
    )
