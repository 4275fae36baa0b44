"""Licence scan by diagonal voting: DataFrame functions only.

Every rolling word gram of every text is hashed and joined with the places where that gram stands in a licence
template.  A hit at word ``p`` of the text and word ``t`` of the template votes for the diagonal ``p - t``; votes are
counted for each diagonal, diagonals a few words apart are merged (words inserted or dropped), and a merged span counts
if it holds enough different grams of its template.  Phrases of up to four words are voted for by their word pairs and
must hold all of them on one diagonal, so they are exact; longer notices use grams of four words.

Null text counts as empty.  Texts of any length work; null or repeated ids give a row for each input row.  An empty
table gives an empty result.  Other columns, whatever their names, are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from foldspan.llm.common import ascii_lower, table

# The phrases whose places are counted, and their labels.
BASE_PHRASES = [
    ("gnu general public license", "gpl"),
    ("apache license", "apache"),
    ("cc by", "cc-by"),
    ("mit license", "mit"),
]
# Further names of licences, and sentences of well-known public licence notices.
OTHER_PHRASES = [
    ("cc by nc", "cc-by-nc"),
    ("cc by sa", "cc-by-sa"),
    ("cc by nd", "cc-by-nd"),
    ("mozilla public license", "mpl"),
    ("eclipse public license", "epl"),
    ("gnu lesser general public", "lgpl"),
    ("gnu affero general public", "agpl"),
    ("bsd license", "bsd"),
    ("boost software license", "bsl"),
    ("isc license", "isc"),
]
NOTICES = [
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "mit"),
    ("licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license", "apache"),
    ("this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gpl"),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "bsd"),
    ("this source code form is subject to the terms of the mozilla public license v 2 0", "mpl"),
    ("this is free and unencumbered software released into the public domain", "unlicense"),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "isc"),
]
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
PHRASE_GRAM, NOTICE_GRAM = 2, 4
#: A notice counts if its merged span holds this share of its grams; diagonals at most MERGE words apart are merged.
COVERAGE, MERGE = 0.6, 3


def template_rows(phrases=None, notices=None) -> list[tuple]:
    rows = []
    listed = [(x, 0) for x in (BASE_PHRASES if phrases is None else phrases)]
    listed += [(x, 1) for x in (OTHER_PHRASES if phrases is None else [])]
    listed += [(x, 2) for x in (NOTICES if notices is None else notices)]
    for i, ((text, label), kind) in enumerate(listed):
        words, k = text.split(), NOTICE_GRAM if kind == 2 else PHRASE_GRAM
        n = len(words) - k + 1
        rows += [(i, label, kind, k, p, " ".join(words[p : p + k]), n) for p in range(n)]
    return rows


def templates(spark: SparkSession, phrases=None, notices=None) -> DataFrame:
    """One row for each gram of each template: template, label, kind (0 base phrase, 1 other, 2 notice), k, tpos, gram
    and n_grams, the template's grams.  A few hundred rows."""
    rows = template_rows(phrases, notices)
    frame = spark.createDataFrame(rows, "template int, label string, kind int, k int, tpos int, gram string, n_grams int")
    w = F.split("gram", " ")
    pair = lambda i: F.xxhash64(w[i], w[i + 1])
    return frame.withColumn("h", F.when(F.col("k") == PHRASE_GRAM, pair(0)).otherwise(F.xxhash64(pair(0), pair(2))))


def scan(docs: DataFrame, known: DataFrame | None = None, coverage: float = COVERAGE, merge: int = MERGE) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, n_words, spans.

    ``spans`` is an array of (template, label, kind, first_word, last_gram, covered), sorted, of verified spans only;
    ``covered`` is the share of the template's grams found.  ``best`` is the largest share of any span, verified or not.
    """
    spark = docs.sparkSession
    known = templates(spark) if known is None else known
    words = docs.select(
        "doc_id",
        F.xxhash64("doc_id", "text").alias("key"),
        F.array_remove(F.split(ascii_lower(F.col("text")), SEPARATORS), "").alias("words"),
    )
    n = F.size("words")
    # Lambdas see only their own arguments, so no rule can move the splitting of a text into them.
    tail = lambda column, start, drop: F.slice(column, start, F.greatest(n - drop, F.lit(0)))
    words = words.withColumn("pairs", F.zip_with(tail("words", 1, 1), tail("words", 2, 1), lambda x, y: F.xxhash64(x, y)))
    fours = F.zip_with(tail("pairs", 1, 3), tail("pairs", 3, 3), lambda x, y: F.xxhash64(x, y))
    # Both kinds of gram in one array, each behind its length: position = index within its kind.
    placed = words.select(
        "doc_id", "key", "words", F.size("words").alias("n_words"),
        F.concat(F.array(F.lit(None).cast("bigint")), "pairs", fours).alias("hashes"),
    )
    # Place 0 is the document's own row; it takes part in no join and keeps texts without a hit.
    rows = placed.select("doc_id", "key", "words", "n_words", F.posexplode_outer("hashes").alias("at", "h"))
    pairs = F.greatest(F.col("n_words") - (PHRASE_GRAM - 1), F.lit(0))
    k_here = F.when(F.col("at") <= pairs, PHRASE_GRAM).otherwise(NOTICE_GRAM)
    pos = F.col("at") - 1 - F.when(F.col("at") <= pairs, 0).otherwise(pairs)
    t = F.broadcast(known.withColumnRenamed("h", "th"))
    same = (F.col("h") == F.col("th")) & (F.col("k") == k_here) & (F.array_join(F.slice("words", pos + 1, F.col("k")), " ") == F.col("gram"))
    hits = rows.join(t, same, "left").where((F.col("at") == 0) | F.col("template").isNotNull())
    votes = hits.groupBy("doc_id", "key", "n_words", "template", "label", "kind", "n_grams", (pos - F.col("tpos")).alias("diagonal")).agg(
        F.collect_set("tpos").alias("grams"), F.min(pos).alias("first_word"), F.max(pos).alias("last_gram"), F.count(F.lit(1)).alias("rows_here")
    )
    # Neighbouring diagonals of a notice merge; those of a phrase never do.
    along = W.partitionBy("key", "doc_id", "template").orderBy("diagonal")
    apart = F.col("diagonal") - F.lag("diagonal").over(along)
    starts = F.when((F.col("kind") < 2) | apart.isNull() | (apart > merge), 1).otherwise(0)
    merged = (
        votes.withColumn("starts", starts)
        .withColumn("span", F.sum("starts").over(along))
        .groupBy("doc_id", "key", "n_words", "template", "label", "kind", "n_grams", "span")
        .agg(F.array_distinct(F.flatten(F.collect_list("grams"))).alias("grams"), F.min("first_word").alias("first_word"), F.max("last_gram").alias("last_gram"), F.max("rows_here").alias("rows_here"))
    )
    covered = F.when(F.col("template").isNotNull(), F.size("grams") / F.col("n_grams")).otherwise(0.0)
    good = F.col("template").isNotNull() & (F.col("covered") >= F.when(F.col("kind") == 2, coverage).otherwise(1.0))
    span = F.struct("template", "label", "kind", "first_word", "last_gram", "covered")
    per_text = (
        merged.withColumn("covered", covered)
        .groupBy("doc_id", "key")
        .agg(
            F.max("n_words").alias("n_words"),
            F.max("covered").alias("best"),
            F.array_sort(F.collect_list(F.when(good, span))).alias("spans"),
            F.max(F.when(F.col("template").isNull(), F.col("rows_here"))).alias("copies"),
        )
    )
    return per_text.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("doc_id", "n_words", "spans", "best")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"] == 0)
    starts = F.transform(base, lambda s: s["first_word"].cast("long"))
    label = lambda spans: F.array_join(F.array_sort(F.array_distinct(F.transform(spans, lambda s: s["label"]))), ",")
    return found.select(
        "doc_id",
        F.col("n_words").cast("long").alias("n_words"),
        F.size(base).cast("long").alias("n_base"),
        F.array_min(starts).alias("first_word"),
        F.array_max(starts).alias("last_word"),
        label(base).alias("base_labels"),
        label(F.col("spans")).alias("labels"),
        F.col("best").cast("double").alias("score"),
    )


def oracle_sql() -> str:
    """The query in SQL: grams compared as text instead of by hash."""
    values = ", ".join(f"({i}, '{label}', {kind}, {k}, {p}, '{gram}', {n})" for i, label, kind, k, p, gram, n in template_rows())
    gram = lambda k: " || ' ' || ".join(f"w[pos + {j}]" for j in range(1, k + 1))
    hits = " UNION ALL ".join(f"SELECT p.doc_id, t.*, pos - tpos AS diag, pos FROM p JOIN t ON k = {k} AND gram = {gram(k)}" for k in (PHRASE_GRAM, NOTICE_GRAM))
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return f"""WITH t(template, label, kind, k, tpos, gram, n) AS (VALUES {values}),
    d AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{upper}', '{upper.lower()}'), '{SEPARATORS}'), lambda x: x <> '') AS w FROM documents),
    p AS (SELECT doc_id, w, unnest(range(len(w))) AS pos FROM d), hits AS ({hits}),
    v AS (SELECT DISTINCT doc_id, template, kind, diag FROM hits),
    s AS (SELECT *, sum(CASE WHEN kind < 2 OR gap IS NULL OR gap > {MERGE} THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id, template ORDER BY diag ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS span
        FROM (SELECT *, diag - lag(diag) OVER (PARTITION BY doc_id, template ORDER BY diag) AS gap FROM v)),
    c AS (SELECT h.doc_id, h.label, h.kind, count(DISTINCT h.tpos) / max(h.n) AS covered, min(h.pos) AS first_word FROM hits h JOIN s USING (doc_id, template, diag) GROUP BY h.doc_id, h.template, h.label, h.kind, s.span),
    g AS (SELECT doc_id, max(covered) AS best, list(first_word) FILTER (kind = 0 AND covered >= 1) AS starts, list(label) FILTER (kind = 0 AND covered >= 1) AS base, list(label) FILTER (covered >= CASE WHEN kind = 2 THEN {COVERAGE} ELSE 1 END) AS every FROM c GROUP BY doc_id)
    SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(starts), 0) AS BIGINT) AS n_base, list_min(starts) AS first_word, list_max(starts) AS last_word,
        coalesce(array_to_string(list_sort(list_distinct(base)), ','), '') AS base_labels, coalesce(array_to_string(list_sort(list_distinct(every)), ','), '') AS labels, coalesce(best, 0.0) AS score
    FROM d LEFT JOIN g USING (doc_id)"""
