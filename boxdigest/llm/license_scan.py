"""Exact set-similarity join of text blocks with license templates, by containment.

A block is a window of ``2 * stride`` words, every ``stride`` words, so any run of up to
``stride`` words lies within one block. A template's stride is 32 or, if it is longer, the
next power of two, so each template is found wherever its words follow each other. A block
matches a template when it holds at least ``threshold`` of the template's distinct words.
The join is exact and filtered:

* tokens are ordered by their frequency over all documents, rarest first;
* prefix filter: of a template of m words of which o are needed, one of the first
  m - o + 1 must be in the block, else it is no candidate;
* length filter: the block must have o distinct template words at least;
* positional filter: what is left behind the first shared word, on either side, must
  still reach o.

The template side is a bounded constant, so it travels with the plan: nothing is
shuffled but the word counts, and rows are never grouped. DataFrame functions only.

Base labels stand for fixed phrases whose words follow each other.

Defined results: null, empty and wordless texts have no words, no label and score 0;
repeated rows are scanned each on their own; an empty table gives no rows (and templates
keep their given word order); extra columns are left out.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxdigest.llm.common import WORD, word_count, word_line

THRESHOLD = 0.9
STRIDE = 32

#: The base phrases and their labels.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Well-known license notices and their labels.
TEMPLATES = [
    ("mit", "released under the mit license"),
    ("mit", "licensed under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software"),
    ("apache", "licensed under the apache license version 2 0"),
    ("apache", "you may not use this file except in compliance with the license"),
    ("gpl", "this work is licensed under the gnu general public license version 3"),
    ("gpl", "redistribute it and or modify it under the terms of the gnu general public license"),
    ("lgpl", "licensed under the gnu lesser general public license"),
    ("agpl", "licensed under the gnu affero general public license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd", "licensed under the bsd license"),
    ("cc-by", "licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by-sa", "licensed under cc by sa 4 0"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose"),
    ("public-domain", "free and unencumbered software released into the public domain"),
]


def template_words(text: str) -> list[str]:
    """The distinct words of a template, in order."""
    return list(dict.fromkeys(re.findall(WORD, text.lower())))


def stride_of(text: str) -> int:
    """The stride of the blocks that a template is looked for in: its length in words at least."""
    n = len(re.findall(WORD, text.lower()))
    return max(STRIDE, 1 << (n - 1).bit_length() if n else STRIDE)


def needed(words: int, threshold: float) -> int:
    return max(1, math.ceil(threshold * words - 1e-9))


def token_counts(docs: DataFrame, tokens: list[str], text_col: str = "text") -> DataFrame:
    """In how many documents each of the tokens occurs: at most ``len(tokens)`` rows."""
    held = F.array_intersect(F.lit(tokens), F.split(word_line(docs[text_col]), " "))
    return docs.select(F.explode(held).alias("token")).groupBy("token").agg(F.count("*").alias("n"))


def ordered_templates(docs: DataFrame, templates=TEMPLATES, text_col: str = "text") -> tuple[list[str], list[tuple[str, list[str], int]]]:
    """All template tokens, rarest in the documents first, and each template's words in that order and its stride."""
    cut = [(label, template_words(text), stride_of(text)) for label, text in templates]
    tokens = sorted({w for _, words, _ in cut for w in words})
    seen = {r["token"]: r["n"] for r in token_counts(docs, tokens, text_col).collect()}  # bounded by the templates
    order = sorted(tokens, key=lambda w: (seen.get(w, 0), w))
    rank = {w: i for i, w in enumerate(order)}
    return order, [(label, sorted(words, key=rank.__getitem__), stride) for label, words, stride in cut]


def _matches(words: Column, order: list[str], templates: list[tuple[str, list[str], int]], threshold: float) -> Column:
    """array<struct<label, score>> of the (block, template) pairs that meet the threshold: blocks of each stride meet its templates."""
    strides = sorted({stride for _, _, stride in templates})
    found = [_matches_of(words, order, [(label, ws) for label, ws, own in templates if own == stride], threshold, stride) for stride in strides]
    return F.concat(*found)


def _matches_of(words: Column, order: list[str], templates: list[tuple[str, list[str]]], threshold: float, stride: int) -> Column:
    shape = "array<struct<label:string,words:array<string>,prefix:array<string>,need:int>>"
    index = F.array(
        *(
            F.struct(
                F.lit(label).alias("label"),
                F.lit(ws).alias("words"),
                F.lit(ws[: len(ws) - needed(len(ws), threshold) + 1]).alias("prefix"),
                F.lit(needed(len(ws), threshold)).alias("need"),
            )
            for label, ws in templates
        )
    ).cast(shape)
    starts = F.sequence(F.lit(0), F.greatest(F.lit(0), F.floor((F.size(words) - stride - 1) / stride).cast("int")))
    # array_intersect keeps the order of its first side: the block's template words, rarest first
    blocks = F.transform(starts, lambda b: F.array_intersect(F.lit(order), F.slice(words, b * stride + 1, 2 * stride)))

    def candidates(block: Column) -> Column:
        def passes(t: Column) -> Column:
            shared = F.array_intersect(t["prefix"], block)
            first = F.try_element_at(shared, F.lit(1))
            left = F.least(
                F.size(t["words"]) - F.array_position(t["words"], first), F.size(block) - F.array_position(block, first)
            )
            return (F.size(block) >= t["need"]) & (F.size(shared) > 0) & (left + 1 >= t["need"])

        verified = F.transform(
            F.filter(index, passes),
            lambda t: F.struct(
                t["label"].alias("label"),
                F.size(F.array_intersect(t["words"], block)).alias("overlap"),
                t["need"].alias("need"),
                F.size(t["words"]).alias("words"),
            ),
        )
        return F.transform(
            F.filter(verified, lambda v: v["overlap"] >= v["need"]),
            lambda v: F.struct(v["label"].alias("label"), (v["overlap"] / v["words"]).alias("score")),
        )

    return F.flatten(F.transform(blocks, candidates))


def _phrases(words: Column) -> Column:
    """array<struct<label, start>> of the places of the base phrases."""

    def at(word: Column, i: Column) -> Column:
        label, start = F.lit(None).cast("string"), F.lit(None).cast("int")
        for phrase, name in PHRASES.items():
            parts = phrase.split(" ")
            hit = word == parts[-1]
            for back, part in enumerate(reversed(parts[:-1]), 1):
                hit = hit & (F.get(words, i - back) == part)
            label = F.when(hit, F.lit(name)).otherwise(label)
            start = F.when(hit, i - (len(parts) - 1)).otherwise(start)
        return F.struct(label.alias("label"), start.cast("long").alias("start"))

    return F.filter(F.transform(words, at), lambda p: p["label"].isNotNull())


def scan(
    docs: DataFrame,
    templates=TEMPLATES,
    *,
    threshold: float = THRESHOLD,
    id_col: str = "doc_id",
    text_col: str = "text",
) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score for every document."""
    order, cut = ordered_templates(docs, templates, text_col)
    rare = sorted({w for _, ws, _ in cut for w in ws[: len(ws) - needed(len(ws), threshold) + 1]})
    lines = docs.select(docs[id_col].cast("long").alias("doc_id"), word_line(docs[text_col]).alias("line"))
    held = lines.select("doc_id", word_count(F.col("line")).alias("n_words"), F.split("line", " ").alias("words"), "line")
    ends = sorted({p.split(" ")[-1] for p in PHRASES})
    none = F.array().cast("array<struct<label:string,start:bigint>>")
    no_match = F.array().cast("array<struct<label:string,score:double>>")
    may_hold = F.lit(False)
    for end in ends:
        may_hold = may_hold | F.contains(F.col("line"), F.lit(end))
    found = held.select(
        "doc_id",
        "n_words",
        F.when(may_hold, _phrases(F.col("words"))).otherwise(none).alias("base"),
        F.when(F.arrays_overlap(F.col("words"), F.lit(rare)), _matches(F.col("words"), order, cut, threshold))
        .otherwise(no_match)
        .alias("matches"),
    )
    base = F.transform("base", lambda p: p["label"])
    own = F.transform("matches", lambda m: m["label"])
    starts = F.transform("base", lambda p: p["start"])
    joined = lambda labels: F.array_join(F.array_sort(F.array_distinct(labels)), ",")
    best = F.coalesce(F.array_max(F.transform("matches", lambda m: m["score"])), F.lit(0.0))
    return found.select(
        "doc_id",
        "n_words",
        F.size("base").cast("long").alias("n_base"),
        F.array_min(starts).alias("first_word"),
        F.array_max(starts).alias("last_word"),
        joined(base).alias("base_labels"),
        joined(F.concat(base, own)).alias("labels"),
        F.when(F.size("base") > 0, F.lit(1.0)).otherwise(best).alias("score"),
    )


def reference_sql() -> str:
    """The same rows in DuckDB SQL: every block is compared with every template, without filters. All templates here have one stride."""
    assert {stride_of(text) for _, text in TEMPLATES} == {STRIDE}
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    listed = lambda ws: "[" + ", ".join(map(quote, ws)) + "]"
    rows = ",\n ".join(
        f"({quote(label)}, {listed(ws)}, {needed(len(ws), THRESHOLD)})"
        for label, ws in ((label, template_words(text)) for label, text in TEMPLATES)
    )
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    hits = " UNION ALL ".join(
        "SELECT d.doc_id, d.row_no, {name} AS label, i - 1 AS start FROM cut d, range(1, len(words) + 1) r(i) WHERE {test}".format(
            name=quote(name), test=" AND ".join(f"words[i + {k}] = {quote(p)}" for k, p in enumerate(phrase.split(" ")))
        )
        for phrase, name in PHRASES.items()
    )
    return f"""
WITH templates(label, words, need) AS (VALUES {rows}),
cut AS (SELECT doc_id, row_number() OVER () AS row_no,
  regexp_extract_all(translate(coalesce(text, ''), '{upper}', '{lower}'), '{WORD}') AS words FROM documents),
base AS ({hits}),
base_of AS (SELECT row_no, count(*) AS n_base, min(start) AS first_word, max(start) AS last_word,
  string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM base GROUP BY row_no),
blocks AS (SELECT row_no, words[b * {STRIDE} + 1 : b * {STRIDE} + {2 * STRIDE}] AS block
  FROM cut, range(0, greatest(0, (len(words) - {STRIDE} - 1) // {STRIDE}) + 1) r(b)
  WHERE list_has_any(words, ['license', 'licensed', 'permission', 'redistribute', 'redistribution', 'software', 'compliance', 'mozilla', 'gnu', 'cc', 'file', 'copy', 'purpose', 'domain', 'public', 'binary'])),
matched AS (SELECT row_no, label, len(list_intersect(list_distinct(block), t.words)) AS held, len(t.words) AS m, need
  FROM blocks, templates t),
own AS (SELECT row_no, label, max(held / m) AS score FROM matched WHERE held >= need GROUP BY row_no, label),
every AS (SELECT row_no, label FROM own UNION SELECT row_no, label FROM base),
all_of AS (SELECT row_no, string_agg(label, ',' ORDER BY label) AS labels FROM every GROUP BY row_no),
score_of AS (SELECT row_no, max(score) AS score FROM own GROUP BY row_no)
SELECT doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(coalesce(n_base, 0) AS BIGINT) AS n_base,
  CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels,
  CAST(CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(score, 0.0) END AS DOUBLE) AS score
FROM cut LEFT JOIN base_of USING (row_no) LEFT JOIN all_of USING (row_no) LEFT JOIN score_of USING (row_no)
"""
