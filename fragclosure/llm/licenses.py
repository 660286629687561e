"""License scans by diagonal voting, with DataFrame functions only.

Every rolling gram of ``K`` words is joined by hash to the grams of the templates; words that only share a hash are
dropped. A hit votes for the diagonal ``position in the text - position in the template``. Votes are kept by diagonal
as the template's places that were hit. Diagonals up to ``SLACK`` apart (words put in or left out) are merged into a
span, which starts at its first diagonal, so a span is never longer than its template and the slack. A span is
verified by its *distinct* template places: they must be ``SHARE`` of the template's grams, and the grams that tell
the template from its relatives must be among them. One gram that a text repeats is one place, however often it
votes. A phrase is a template that needs all its grams on one diagonal, so it counts exact places.

The templates are a fixed list, so their grams are broadcast; a text's own hits are summed before they move.
Null texts count as empty: no words, no labels. Each input row gives one row, also where ids repeat or are null;
other columns are ignored. Of equally good spans all count; labels are distinct and sorted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .urls import LOWER, UPPER

SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
K = 2
SLACK = 3  # a span's diagonals are at most so far from its first
SHARE = 0.7  # of a template's grams

#: Phrases whose places are counted, and their labels.
PHRASES = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}

#: Well-known wording of licences, lower case, words only; a label, and the two-word runs without which
#: it is not that licence.
WORDINGS = (
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "mit", ("free of", "person obtaining")),
    ("the software is provided as is without warranty of any kind express or implied", "mit", ("software is", "without warranty")),
    ("licensed under the apache license version 2 0", "apache", ("apache license",)),
    ("you may not use this file except in compliance with the license", "apache", ("this file", "in compliance")),
    ("this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", "gpl", ("gnu general",)),
    ("this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license", "lgpl", ("lesser general",)),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "bsd", ("source and", "are permitted")),
    ("this source code form is subject to the terms of the mozilla public license v 2 0", "mpl", ("mozilla public",)),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "isc", ("without fee",)),
    ("this is free and unencumbered software released into the public domain", "unlicense", ("unencumbered software",)),
    ("this work is licensed under a creative commons attribution 4 0 international license", "cc-by", ("attribution 4",)),
    ("licensed under cc by nc 4 0", "cc-by-nc", ("by nc",)),
    ("licensed under cc by sa 4 0", "cc-by-sa", ("by sa",)),
    ("released under the mit license", "mit", ("mit license",)),
    ("this work is licensed under the gnu general public license version 3", "gpl", ("gnu general",)),
)


def templates() -> list[tuple[list[str], str, bool, list[int]]]:
    """(words, label, exact, places of the grams that must be there) of all phrases and wordings."""
    out = [(p.split(" "), label, True, []) for p, label in PHRASES.items()]
    for wording, label, must in WORDINGS:
        w = wording.split(" ")
        out.append((w, label, False, [[f"{a} {b}" for a, b in zip(w, w[1:], strict=False)].index(m) for m in must]))
    return out


def template_grams(spark) -> DataFrame:
    """(first, second, template, label, exact, grams, must, at): as many rows as the fixed list has grams."""
    rows = [(w[i], w[i + 1], t, label, exact, len(w) - K + 1, must, i) for t, (w, label, exact, must) in enumerate(templates()) for i in range(len(w) - K + 1)]
    return spark.createDataFrame(rows, "first string, second string, template int, label string, exact boolean, grams int, must array<int>, at int")


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_base, first_word, last_word, base_labels, labels, score) of each row."""
    text = F.translate(F.coalesce(F.col(text_col).cast("string"), F.lit("")), UPPER, LOWER)
    words = docs.select(F.col(id_col).alias("d"), F.monotonically_increasing_id().alias("r"), F.array_remove(F.split(text, SEPARATORS), "").alias("w"))
    # place -1 stands for the text itself, so that texts without hits stay
    places = words.select("d", "r", "w", F.explode(F.sequence(F.lit(-1), F.greatest(F.size("w") - K, F.lit(-1)))).alias("p"))
    gram = F.when(F.col("p") >= 0, F.xxhash64(F.get("w", F.col("p")), F.get("w", F.col("p") + 1)))
    grams = template_grams(docs.sparkSession).withColumn("h", F.xxhash64("first", "second"))
    same = (F.get("w", F.col("p")) == F.col("first")) & (F.get("w", F.col("p") + 1) == F.col("second"))
    hits = (
        places.withColumn("h", gram)
        .join(F.broadcast(grams), "h", "left")
        .where((F.col("p") < 0) | same)
        .select("d", "r", "template", "label", "exact", "grams", "must", "at", (F.col("p") - F.col("at")).alias("diagonal"), F.when(F.col("p") < 0, F.size("w")).alias("n"))
    )
    # a diagonal has each template place at most once, so its votes are its distinct places
    votes = hits.groupBy("d", "r", "template", "label", "exact", "grams", "must", "diagonal").agg(F.collect_list("at").alias("hit"), F.max("n").alias("n"))
    near = Window.partitionBy("d", "r", "template").orderBy("diagonal").rangeBetween(0, SLACK)
    merged = F.when(F.col("exact"), F.col("hit")).otherwise(F.array_distinct(F.flatten(F.collect_list("hit").over(near))))
    spans = votes.withColumn("hit", merged)
    share = F.when(F.col("grams").isNotNull(), F.size("hit") / F.col("grams"))
    base = F.col("exact") & (F.size("hit") == F.col("grams"))
    good = base | (~F.col("exact") & (share >= SHARE) & (F.size(F.array_except("must", "hit")) == 0))
    joined = lambda cond: F.array_join(F.array_sort(F.collect_set(F.when(cond, F.col("label")))), ",")
    return spans.groupBy("d", "r").agg(
        F.max("n").cast("long").alias("n_words"),
        F.count(F.when(base, 1)).alias("n_base"),
        F.min(F.when(base, F.col("diagonal"))).cast("long").alias("first_word"),
        F.max(F.when(base, F.col("diagonal"))).cast("long").alias("last_word"),
        joined(base).alias("base_labels"),
        joined(good).alias("labels"),
        F.coalesce(F.max(share), F.lit(0.0)).alias("score"),
    ).withColumnRenamed("d", id_col).drop("r")


def oracle() -> str:
    """DuckDB's SQL without diagonals or votes: templates are laid on the text at every start and their words compared.

    A phrase is found where a slice of the text equals it. For a wording, each start that has any word pair in place
    is tried; a template's place counts if its two words stand there, or up to ``SLACK`` words further on.
    """
    rows = [f"({t}, '{label}', {str(exact).lower()}, {w!r}, {must!r}::INT[])" for t, (w, label, exact, must) in enumerate(templates())]
    return rf"""
WITH templates(template, label, exact, t, must) AS (VALUES {", ".join(rows)}),
words AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents),
firsts AS (SELECT DISTINCT t[1] AS first FROM templates WHERE exact),
heads AS (SELECT doc_id, p, w[p + 1 : p + 8] AS here FROM (SELECT doc_id, w, unnest(range(0, len(w))) AS p FROM words) WHERE w[p + 1] IN (SELECT first FROM firsts)),
phrases AS (SELECT doc_id, p, label FROM heads JOIN templates ON exact AND here[1 : len(t)] = t),
pairs AS (SELECT doc_id, p, w[p + 1] AS a, w[p + 2] AS b FROM (SELECT doc_id, w, unnest(range(0, len(w) - 1)) AS p FROM words WHERE len(w) > 1)),
wanted AS (SELECT template, unnest(range(0, len(t) - 1)) AS i, unnest(t[1:-2]) AS a, unnest(t[2:]) AS b FROM templates),
starts AS (SELECT DISTINCT doc_id, template, p - i AS start FROM pairs JOIN wanted USING (a, b)),
laid AS (SELECT s.doc_id, s.template, s.start, x.i, max((w[s.start + x.i + k.k + 1] = x.a AND w[s.start + x.i + k.k + 2] = x.b AND s.start + x.i + k.k >= 0)::INT) AS there
  FROM starts s JOIN words USING (doc_id) JOIN wanted x ON x.template = s.template JOIN (VALUES (0), {", ".join(f"({k})" for k in range(1, SLACK + 1))}) k(k) ON TRUE
  JOIN templates m ON m.template = s.template AND (NOT m.exact OR k.k = 0) GROUP BY ALL),
tried AS (SELECT doc_id, template, start, coalesce(sum(there), 0)::DOUBLE / count(*) AS share, list(i) FILTER (there = 1) AS found FROM laid GROUP BY doc_id, template, start),
added AS (SELECT doc_id, label FROM tried JOIN templates USING (template) WHERE NOT exact AND share >= {SHARE} AND list_has_all(found, must)),
base AS (SELECT doc_id, count(*) AS n_base, min(p) AS first_word, max(p) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM phrases GROUP BY doc_id),
every AS (SELECT doc_id, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM (SELECT doc_id, label FROM phrases UNION ALL SELECT doc_id, label FROM added) GROUP BY doc_id),
best AS (SELECT doc_id, max(share) AS score FROM tried GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0) AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0) AS score
FROM words LEFT JOIN base USING (doc_id) LEFT JOIN every USING (doc_id) LEFT JOIN best USING (doc_id)"""
