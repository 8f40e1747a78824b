"""License scans: known phrases, plus an exact set-similarity join of text blocks with notice templates.

A block is a line, or a run of words over any lines: runs are longer than the template by what the threshold
leaves for foreign words, and start at each of the template's words.  Tokens are ordered by their document frequency over the whole corpus, rarest first;
a block meets a template when it holds at least ``threshold`` of the template's distinct tokens.  A
block can only do so if it has one of the template's first ``size - needed + 1`` tokens (prefix), at
least ``needed`` template tokens (length), and enough tokens left from the first shared one on
(position).  Up to ``EXPRESSIONS`` templates the join is an expression over one row: no shuffle, and
only documents that hold a prefix token are split into blocks.  More templates make a table, joined with the
documents' tokens by prefix token; candidates are verified in the same way, so the results are the same.

DataFrame functions only.  A null text is empty; empty texts have no words and no labels; repeated rows
are scanned each.
"""

from __future__ import annotations

import json
import math
import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, UPPER, fold_ascii

#: What parts words, the base phrases and their labels.
PARTS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
PARTS_IN_LINE = r"[\x00-\x09\x0B-\x2F\x3A-\x60\x7B-\x7F]+"
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Short public notices. A template may share its label with a phrase.
TEMPLATES = (
    ("mit", "Released under the MIT License."),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("apache-2", "Licensed under the Apache License, Version 2.0."),
    ("apache-2", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."),
    ("gpl-3", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl-3", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0."),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
)
THRESHOLD = 0.8

#: Templates up to which the join is an expression; it changes the plan and never the rows.
EXPRESSIONS = 200


def tokens(text: str) -> list[str]:
    """Distinct words of a template."""
    folded = text.translate(str.maketrans(UPPER, LOWER))
    return sorted({w for w in re.split(PARTS, folded) if w})


def _needed(size: int, threshold: float) -> int:
    return max(1, math.ceil(threshold * size - 1e-9))


def _normal(text: Column) -> Column:
    """Words of ``text``, parted by one space."""
    return F.trim(F.regexp_replace(fold_ascii(text), PARTS, " "))


def _words(normal: Column) -> Column:
    return F.filter(F.split(normal, " "), lambda w: w != "")


def _span(text: str, threshold: float) -> int:
    """Words of a run that may hold the template: its own, repeated ones too, and as many more as may be missing."""
    n = len([w for w in re.split(PARTS, text) if w])
    return n + math.floor((1 - threshold) * n + 1e-9)


def _run_share(words: Column, present: Column, ordered: list[str], span: int, threshold: float) -> Column:
    """Largest share of the template in a run of ``span`` words, null below the threshold.

    Runs start at a word of the template, since a run that does not holds no more than the one after its first words.
    """
    need, whole = _needed(len(ordered), threshold), F.array(*map(F.lit, ordered))
    prefix = F.array(*map(F.lit, ordered[: len(ordered) - need + 1]))
    starts = F.filter(F.transform(words, lambda w, i: F.when(F.array_contains(whole, w), i + 1)), lambda i: i.isNotNull())
    best = F.array_max(F.transform(starts, lambda i: F.size(F.array_intersect(whole, F.slice(words, i, F.lit(span))))))
    can = F.arrays_overlap(present, prefix) & (F.size(F.array_intersect(whole, present)) >= need)
    return F.when(can, F.when(best >= need, best / F.lit(float(len(ordered)))))


def _rows(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A table of what the caller gave."""
    return spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")))


def document_frequencies(docs: DataFrame, vocabulary: list[str], text: str = "text", joined: bool = False) -> dict[str, int]:
    """In how many documents each word of the vocabulary stands: one row per word reaches the driver."""
    words = F.split(_normal(F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))), " ")
    if joined:
        known = _rows(docs.sparkSession, [{"w": w} for w in vocabulary], "w: string")
        here = docs.select(F.explode(F.array_distinct(words)).alias("w")).join(known, "w", "left_semi")
    else:
        here = docs.select(F.explode(F.array_intersect(F.array(*map(F.lit, vocabulary)), words)).alias("w"))
    return {r["w"]: r["n"] for r in here.groupBy("w").agg(F.count(F.lit(1)).alias("n")).collect()}


def _joined_hits(docs: DataFrame, text: str, parsed: list[tuple[str, list[str]]], spans: list[int], rank: dict[str, int], threshold: float) -> DataFrame:
    """``__key, __found, __share``: labels and largest share of every text (by its hash) that meets a template of the table."""
    spark, table = docs.sparkSession, []
    for tid, ((label, words), span) in enumerate(zip(parsed, spans, strict=True)):
        table.append({"tid": tid, "label": label, "tw": sorted(words, key=rank.get), "need": _needed(len(words), threshold), "span": span})
    prefixes = [{"w": w, "tid": x["tid"]} for x in table for w in x["tw"][: len(x["tw"]) - x["need"] + 1]]
    t = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    texts = docs.select(F.sha2(t, 256).alias("__key"), t.alias("__t"))
    tokens_of = texts.select("__key", F.explode(F.array_distinct(F.split(_normal(F.col("__t")), " "))).alias("w"))
    pairs = tokens_of.join(_rows(spark, prefixes, "w: string, tid: int"), "w").select("__key", "tid").distinct()
    candidates = pairs.groupBy("__key").agg(F.collect_list("tid").alias("tids"))

    # one copy of each candidate text, with all templates that it may meet
    one = texts.join(candidates, "__key").groupBy("__key").agg(F.first("__t").alias("__t"), F.first("tids").alias("tids"))
    split = one.select(
        "__key",
        _words(_normal(F.col("__t"))).alias("ws"),
        F.split(F.regexp_replace(fold_ascii(F.col("__t")), PARTS_IN_LINE, " "), "\n").alias("lines"),
        F.explode("tids").alias("tid"),
    )
    met = split.join(_rows(spark, table, "tid: int, label: string, tw: array<string>, need: int, span: int"), "tid")
    met = met.where(F.size(F.array_intersect("tw", "ws")) >= F.col("need"))
    held = lambda words: F.size(F.array_intersect(F.col("tw"), words))
    starts = F.filter(F.transform("ws", lambda w, i: F.when(F.array_contains("tw", w), i + 1)), lambda i: i.isNotNull())
    runs = F.array_max(F.transform(starts, lambda i: held(F.slice("ws", i, F.col("span")))))
    lines = F.array_max(F.transform("lines", lambda line: held(F.split(line, " "))))
    met = met.select("__key", "label", "need", F.size("tw").cast("double").alias("of"), F.greatest(runs, lines).alias("best")).where("best >= need")
    return met.groupBy("__key").agg(F.collect_set("label").alias("__found"), F.max(F.col("best") / F.col("of")).alias("__share"))


def _overlaps_itself(phrase: list[str]) -> bool:
    return any(phrase[:k] == phrase[-k:] for k in range(1, len(phrase)))


def _met(block: Column, templates: list[tuple[str, list[str]]], rank: dict[str, int], threshold: float) -> Column:
    """Structs (label, containment) of the templates that a block's ordered tokens meet."""
    out = []
    for label, words in templates:
        ordered = sorted(words, key=rank.get)
        need = _needed(len(ordered), threshold)
        prefix = ordered[: len(ordered) - need + 1]
        whole = F.array(*map(F.lit, ordered))
        shared = F.array_intersect(whole, block)
        first = F.try_element_at(F.array_intersect(F.array(*map(F.lit, prefix)), block), F.lit(1))
        can = (F.size(block) >= need) & first.isNotNull()
        can = can & (F.least(F.lit(len(ordered)) - F.array_position(whole, first), F.size(block) - F.array_position(block, first)) + 1 >= need)
        out.append(F.when(can, F.when(F.size(shared) >= need, F.struct(F.lit(label).alias("label"), (F.size(shared) / F.lit(float(len(ordered)))).alias("share")))))
    return F.filter(F.array(*out), lambda x: x.isNotNull())


def _expressed_hits(df: DataFrame, parsed: list[tuple[str, list[str]]], spans: list[int], order: list[str], rank: dict[str, int], threshold: float) -> DataFrame:
    """``df`` with ``__found, __share``: labels and largest share of the templates that its ``__t, __words`` meet."""
    prefixes = sorted({w for _, ws in parsed for w in sorted(ws, key=rank.get)[: len(ws) - _needed(len(ws), threshold) + 1]}, key=rank.get)
    blocks = F.transform(
        F.split(F.regexp_replace(fold_ascii(F.col("__t")), PARTS_IN_LINE, " "), "\n"),
        lambda line: F.array_intersect(F.array(*map(F.lit, order)), F.split(line, " ")),
    )
    some = F.arrays_overlap(F.array(*map(F.lit, prefixes)), F.col("__words"))
    candidates = F.when(some, F.filter(blocks, lambda b: F.arrays_overlap(b, F.array(*map(F.lit, prefixes)))))
    present = F.when(some, F.array_intersect(F.array(*map(F.lit, order)), F.col("__words")))
    df = df.withColumns({"__present": present, "__blocks": candidates})
    hits = F.flatten(F.transform(F.coalesce("__blocks", F.array().cast("array<array<string>>")), lambda b: _met(b, parsed, rank, threshold)))
    none = F.array().cast("array<struct<label:string,share:double>>")
    shares = [_run_share(F.col("__words"), F.col("__present"), sorted(ws, key=rank.get), span, threshold) for (_, ws), span in zip(parsed, spans, strict=True)]
    runs = [F.struct(F.lit(label).alias("label"), share.alias("share")) for (label, _), share in zip(parsed, shares, strict=True)]
    over_lines = F.when(F.size("__present") > 0, F.filter(F.array(*runs), lambda h: h["share"].isNotNull())) if runs else none
    df = df.withColumn("__hits", F.concat(F.when(F.size("__blocks") > 0, hits).otherwise(none), F.coalesce(over_lines, none)))
    return df.withColumns({"__found": F.transform("__hits", lambda h: h["label"]), "__share": F.array_max(F.transform("__hits", lambda h: h["share"]))})


def scan(
    docs: DataFrame,
    doc_id: str = "doc_id",
    text: str = "text",
    templates: tuple[tuple[str, str], ...] = TEMPLATES,
    threshold: float = THRESHOLD,
    phrases: dict[str, str] = PHRASES,
    expressions: int = EXPRESSIONS,
) -> DataFrame:
    """``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score`` of every row."""
    joined = len(templates) > expressions
    parsed = [(label, tokens(t)) for label, t in templates if tokens(t)]
    spans = [_span(t, threshold) for _, t in templates if tokens(t)]
    vocabulary = sorted({w for _, ws in parsed for w in ws})
    seen = document_frequencies(docs, vocabulary, text, joined)
    order = sorted(vocabulary, key=lambda w: (seen.get(w, 0), w))
    rank = {w: i for i, w in enumerate(order)}

    t = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    df = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), t.alias("__t"), _normal(t).alias("__n"))
    df = df.withColumn("__words", F.split("__n", " ")).withColumn("n_words", F.when(F.col("__n") == "", 0).otherwise(F.size("__words")).cast("long"))
    # each word between spaces of its own, so that neighbouring places of a phrase do not share one
    spaced = F.concat(F.lit(" "), F.replace(F.col("__n"), F.lit(" "), F.lit("  ")), F.lit(" "))
    n_in = lambda s: F.floor((F.length(s) - F.length(F.replace(s, F.lit(" "), F.lit("")))) / 2)
    counts, firsts, lasts, found = [], [], [], []
    for phrase, label in phrases.items():
        n = len(phrase.split())
        literal = " " + phrase.replace(" ", "  ") + " "
        has = F.contains(F.concat(F.lit(" "), F.col("__n"), F.lit(" ")), F.lit(f" {phrase} "))
        found.append(F.when(has, F.lit(label)))
        if _overlaps_itself(phrase.split()):  # places may share words, so each is looked at
            whole = F.array(*map(F.lit, phrase.split()))
            at = F.filter(F.transform("__words", lambda _, i: F.when(F.slice("__words", i + 1, n) == whole, i)), lambda i: i.isNotNull())  # noqa: B023
            counts.append(F.when(has, F.size(at)).otherwise(0))
            firsts.append(F.when(has, F.array_min(at)))
            lasts.append(F.when(has, F.array_max(at)))
            continue
        gaps = F.split(spaced, literal, -1)
        counts.append(F.when(has, F.size(gaps) - 1).otherwise(0))
        firsts.append(F.when(has, n_in(F.element_at(gaps, 1))))
        lasts.append(F.when(has, F.col("n_words") - n_in(F.element_at(gaps, -1)) - n))
    one = len(phrases) == 1
    df = df.select(
        "doc_id",
        "n_words",
        "__t",
        "__words",
        sum(counts[1:], counts[0]).cast("long").alias("n_base"),
        (firsts[0] if one else F.least(*firsts)).cast("long").alias("first_word"),
        (lasts[0] if one else F.greatest(*lasts)).cast("long").alias("last_word"),
        F.array_sort(F.array_distinct(F.array_compact(F.array(*found)))).alias("__base"),
    )
    if joined:
        hits = _joined_hits(docs, text, parsed, spans, rank, threshold)
        df = df.withColumn("__key", F.sha2("__t", 256)).drop("__t", "__words").join(hits, "__key", "left")
    else:
        df = _expressed_hits(df, parsed, spans, order, rank, threshold)
    both = F.array_sort(F.array_distinct(F.concat("__base", F.coalesce("__found", F.array().cast("array<string>")))))
    return df.select(
        "doc_id",
        "n_words",
        "n_base",
        "first_word",
        "last_word",
        F.array_join("__base", ",").alias("base_labels"),
        F.array_join(both, ",").alias("labels"),
        F.greatest(F.when(F.col("n_base") > 0, 1.0).otherwise(0.0), F.coalesce("__share", F.lit(0.0))).alias("score"),
    )


def _oracle() -> str:
    values = ", ".join(f"({i}, '{label}', [{', '.join(repr(w) for w in tokens(t))}])" for i, (label, t) in enumerate(TEMPLATES))
    phrases = ", ".join(f"([{', '.join(repr(w) for w in p.split())}], '{label}')" for p, label in PHRASES.items())
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') AS t FROM documents),
tpl(tid, label, tw) AS (VALUES {values}),
ph(pw, label) AS (VALUES {phrases}),
w AS (SELECT rid, doc_id, regexp_extract_all(t, '{word}') AS ws FROM d),
places AS (
  SELECT rid, label, unnest(list_filter(range(len(ws)), lambda i: ws[i + 1:i + len(pw)] = pw)) AS a FROM w, ph),
base AS (SELECT rid, count(*) AS n, min(a) AS lo, max(a) AS hi, list_sort(list_distinct(list(label))) AS ls FROM places GROUP BY rid),
blocks AS (SELECT rid, list_distinct(regexp_extract_all(unnest(string_split(t, chr(10))), '{word}')) AS b FROM d),
met AS (
  SELECT rid, label, len(list_intersect(tw, b)) / len(tw) AS share FROM blocks, tpl
  WHERE len(list_intersect(tw, b)) >= greatest(1, ceil({THRESHOLD} * len(tw) - 1e-9))),
m AS (SELECT rid, max(share) AS share, list_distinct(list(label)) AS ls FROM met GROUP BY rid)
SELECT doc_id, len(ws) AS n_words, coalesce(n, 0) AS n_base, CAST(lo AS BIGINT) AS first_word, CAST(hi AS BIGINT) AS last_word,
       coalesce(array_to_string(base.ls, ','), '') AS base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(base.ls, []), coalesce(m.ls, [])))), ','), '') AS labels,
       greatest(CASE WHEN n > 0 THEN 1.0 ELSE 0.0 END, coalesce(share, 0.0))::DOUBLE AS score
FROM w LEFT JOIN base USING (rid) LEFT JOIN m USING (rid)
"""


ORACLE_SQL = _oracle()
