"""License scans: base phrases, and an exact set-similarity join of text blocks with license templates.

Only DataFrame expressions are used.  A block is a line, or a window of as many words
as the template has, wherever lines break; its
tokens and a template's are ordered by how many documents hold them, rare ones first.  A
template of ``m`` distinct tokens is met by a block that holds at least
``a = ceil(threshold * m)`` of them.  Then one of the template's first ``m - a + 1``
tokens and one of the block's first ``b - a + 1`` template tokens (of ``b``) are the
same (prefix filter), ``b`` is at least ``a`` (length filter), and what stands
behind the first common token in both orders leaves room for ``a`` (positional
filter).  What passes is verified by the full intersection.  A window that meets a
template holds one of the template's first ``m - a + 1`` tokens too, so the windows
around every such word of a text are all that need be looked at.
"""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linrec.llm.urlfilter import _LOWER, _UPPER

#: Phrase and label: the base labels.
PHRASES = [("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit")]
#: Label and notice: public license notices, cut where their lines or sentences end.
TEMPLATES = [
    ("gpl", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("lgpl", "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License"),
    ("apache", "Licensed under the Apache License, Version 2.0."),
    ("apache", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("mit", "Released under the MIT License."),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0."),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0."),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License"),
]
THRESHOLD_PERCENT = 80
#: Words that tell a license from its kin: a match needs those of the label that its template holds.
NAMES = {"gpl": {"gnu", "program"}, "lgpl": {"lesser"}, "apache": {"apache"}, "mit": {"mit"}, "cc-by": {"attribution"}, "cc-by-nc": {"nc"}, "cc-by-sa": {"sa"}, "mpl": {"mozilla"}}
_SEPARATORS = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"


def lowered(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER)


def words_of(low: Column) -> Column:
    """The words of a text whose A-Z are lower-cased: runs of digits, letters a-z and non-ASCII characters."""
    return F.array_remove(F.split(low, _SEPARATORS), "")


def _texts(values: list[str]) -> Column:
    return F.array(*(F.lit(v) for v in values))


def _standing(phrase: list[str]):
    """Whether the words of a phrase stand from a place on in the column ``words``."""
    return lambda k: reduce(lambda x, y: x & y, (F.get("words", k + d) == F.lit(w) for d, w in enumerate(phrase)))


def every_word(text: str) -> list[str]:
    return [w for w in re.split(_SEPARATORS, text.lower()) if w]


def template_words(text: str) -> list[str]:
    return list(dict.fromkeys(every_word(text)))


def token_order(docs: DataFrame, vocabulary: list[str]) -> dict[str, int]:
    """Rank of every vocabulary token by the number of documents with it, rare first, then by the token; all of ``docs`` (column ``text``) count.

    The vocabulary is that of the templates, so the result is as small as they are.
    """
    held = docs.select(F.explode(F.array_intersect(words_of(lowered(F.col("text"))), _texts(vocabulary))).alias("token"))
    counts = {r["token"]: r["n"] for r in held.groupBy("token").agg(F.count("*").alias("n")).collect()}
    return {t: k for k, t in enumerate(sorted(vocabulary, key=lambda t: (counts.get(t, 0), t)))}


def scan(
    docs: DataFrame,
    templates: list[tuple[str, str]] = TEMPLATES,
    phrases: list[tuple[str, str]] = PHRASES,
    percent: int = THRESHOLD_PERCENT,
) -> DataFrame:
    """``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, matches`` for every row of ``docs`` (``doc_id``, ``text``).

    ``matches`` lists every met pair of block and template: line number from 0 (of
    a window that of its first word), label, number of the template, shared tokens,
    tokens of the template.  A window is listed where no line of the text shares as many.
    ``score`` is the highest containment of a met template, else 0.  A null text
    counts as empty; repeated rows stay apart; labels without any are empty
    strings, the places null.

    A block is a line of at most twice the template's words, or any window of as many
    words as the template has; it must hold the template's ``NAMES``.
    """
    sets = [(label, words) for label, text in templates if (words := template_words(text))]
    vocabulary = sorted({w for _, words in sets for w in words})
    rank = token_order(docs, vocabulary) if vocabulary else {}
    spark = docs.sparkSession
    need = [-(-percent * len(words) // 100) for _, words in sets]
    ordered = [sorted(words, key=rank.__getitem__) for _, words in sets]
    prefixes = [o[: len(o) - a + 1] for o, a in zip(ordered, need)]
    spread = [len(every_word(text)) for _, text in templates if template_words(text)]
    reach = max(spread, default=1)
    rows = [(w, t, i, len(o), a, n) for t, (o, a, p, n) in enumerate(zip(ordered, need, prefixes, spread)) for i, w in enumerate(p)]
    heads = spark.createDataFrame(rows, "token string, template int, i int, m int, a int, spread int")
    leads = sorted({w for p in prefixes for w in p})

    base = docs.select("doc_id", lowered(F.col("text")).alias("low")).withColumn("words", words_of(F.col("low")))
    anchors = sorted({p.split()[-1] for p, _ in phrases})
    places = [
        F.filter(
            F.sequence(F.lit(0), F.size("words") - 1),
            _standing(p.split()),
        )
        for p, _ in phrases
    ]
    none = F.array().cast("array<int>")
    anchored = F.arrays_overlap("words", _texts(anchors))
    base = base.withColumns({f"__p{k}": F.when(anchored, x).otherwise(none) for k, x in enumerate(places)})
    every = F.concat(*(F.col(f"__p{k}") for k in range(len(phrases))))
    found = F.filter(F.array(*(F.when(F.size(f"__p{k}") > 0, F.lit(label)) for k, (_, label) in enumerate(phrases))), lambda x: x.isNotNull())
    # blocks: every line, and the surroundings of every lead word (at its place ``at`` in them)
    blank = F.array().cast("array<struct<lines:array<int>,words:array<string>,at:int>>")
    lines = F.transform("parts", lambda x, n: F.struct(F.array(n).alias("lines"), x.alias("words"), F.lit(None).cast("int").alias("at")))
    spots = F.filter(F.sequence(F.lit(0), F.size("words") - 1), lambda p: F.get("words", p).isin(leads))

    def around(p: Column) -> Column:
        start = F.greatest(p - (reach - 1), F.lit(0))
        cut = lambda c: F.slice(c, start + 1, p - start + reach)
        return F.struct(cut("line_of").alias("lines"), cut("words").alias("words"), (p - start).alias("at"))

    led = F.arrays_overlap("words", _texts(leads)) if leads else F.lit(False)
    base = base.withColumn("parts", F.when(led, F.transform(F.split("low", "\n"), words_of)))
    base = base.withColumn("line_of", F.when(F.size("parts") > 0, F.flatten(F.transform("parts", lambda x, n: F.array_repeat(n, F.size(x))))))
    blocks = F.when(F.size("parts") > 0, F.concat(lines, F.transform(spots, around))).otherwise(blank) if leads else blank
    base = base.select(
        F.monotonically_increasing_id().alias("row"),
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        F.size(every).cast("long").alias("n_base"),
        F.array_min(every).cast("long").alias("first_word"),
        F.array_max(every).cast("long").alias("last_word"),
        F.array_sort(F.array_distinct(found)).alias("base"),
        blocks.alias("blocks"),
    )
    keys = ["row", "doc_id", "n_words", "n_base", "first_word", "last_word", "base"]
    # the rank of each template token, as a lookup inside expressions
    by_rank = sorted(rank, key=rank.__getitem__)
    ranks = F.transform("block.words", lambda w: F.array_position(_texts(by_rank), w).cast("int")) if by_rank else none
    blocks = base.select(*keys, F.explode_outer("blocks").alias("block")).select(*keys, "block.lines", "block.at", ranks.alias("ranks"))
    blocks = blocks.withColumn("held", F.coalesce(F.array_sort(F.array_distinct(F.filter("ranks", lambda r: r > 0))), none))
    least = min(need, default=1)
    front = F.when(F.size("held") < least, none).when(F.col("at").isNull(), F.slice("held", 1, F.size("held") - least + 1)).otherwise(F.array(F.get("ranks", F.col("at"))))
    probes = blocks.select(*keys, "lines", "at", "ranks", "held", F.posexplode_outer(front).alias("j", "r"))
    heads = heads.withColumn("r", F.array_position(_texts(by_rank), F.col("token")).cast("int")).drop("token") if by_rank else heads.withColumn("r", F.lit(0)).drop("token")
    named = [NAMES.get(label, set()) & set(words) for label, words in sets]
    full = spark.createDataFrame(
        [(t, label, [rank[w] + 1 for w in o], [rank[w] + 1 for w in sorted(k)]) for t, ((label, _), o, k) in enumerate(zip(sets, ordered, named))],
        "template int, label string, tokens array<int>, names array<int>",
    )
    heads = F.broadcast(heads.join(full, "template"))
    size = F.size("held")
    room = (size >= F.col("a")) & (F.col("j") <= size - F.col("a")) & (F.least(F.col("m") - F.col("i"), size - F.col("j")) >= F.col("a") - F.least("i", "j"))
    met = probes.join(heads, "r", "left")
    # of the windows that hold the lead word the fullest, then the first
    window = lambda c, s: F.slice(c, s + 1, F.col("spread"))
    holds = lambda block: F.size(F.array_except("names", block)) == 0
    fits = lambda s: holds(window("ranks", s))
    short = (F.size("ranks") <= 2 * F.col("spread")) & holds(F.col("held"))
    starts = F.filter(F.sequence(F.greatest(F.lit(0), F.col("at") - F.col("spread") + 1), F.col("at")), fits)
    fullest = F.array_max(F.transform(starts, lambda s: F.struct(F.size(F.array_intersect(window("ranks", s), F.col("tokens"))).alias("shared"), (-s).alias("less"))))
    in_line = F.when(F.col("at").isNull() & room & short, F.struct(F.size(F.array_intersect("held", "tokens")).alias("shared"), F.lit(0).alias("less")))
    met = met.withColumn("found", F.when(F.col("at").isNotNull() & (size >= F.col("a")), fullest).otherwise(in_line))
    line_no = F.get("lines", -F.col("found.less")).alias("line_no")
    hit = F.when(F.col("found.shared") >= F.col("a"), F.struct(line_no, "label", "template", F.col("found.shared").alias("shared"), F.col("m").alias("of")))
    whole, wide = F.when(F.col("at").isNull(), hit), F.when(F.col("at").isNotNull(), hit)
    grouped = met.groupBy(*keys).agg(F.collect_set(whole).alias("whole"), F.collect_set(wide).alias("wide"))
    wider = F.filter("wide", lambda x: ~F.exists("whole", lambda y: (y["template"] == x["template"]) & (y["shared"] >= x["shared"])))
    grouped = grouped.select(*keys, F.array_sort(F.array_union("whole", wider)).alias("matches"))
    labels = F.array_sort(F.array_union("base", F.transform("matches", lambda x: x["label"])))
    score = F.coalesce(F.array_max(F.transform("matches", lambda x: x["shared"] / x["of"])), F.lit(0.0))
    return grouped.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base", ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), score.alias("score"), "matches"
    )
