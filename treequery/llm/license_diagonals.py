"""License scans by diagonal voting, in DataFrame functions alone.

Every run of k words of every text is hashed and joined with the table of the templates' runs, which
has a fixed number of rows. A hit votes for the diagonal text position - template position. Votes are
summed by (text, template, diagonal); diagonals at most `slack` apart are merged, which bridges
inserted and dropped words; a merged span is verified by the share of the template's runs it holds and
by its length. A base phrase is a template whose diagonal has all votes: its words stand consecutively. The runs of a template
that were hit are kept as bits, in pieces of PIECE runs, so that a template may be a licence of any length.

One marker row for each text survives the join as well, so that texts without a hit keep their counts.

Words: ASCII letters are lower-cased; a word is a run of characters other than ASCII non-alphanumerics.
Null and empty texts have no words: counts 0, places null, labels empty, score 0. Repeated rows are
rows of their own; an empty table gives an empty one; extra columns are ignored. Very long texts only
take part in expressions on their own row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treequery.llm.common import two_columns

#: Base phrases and the labels they carry.
BASE = (("mit", "mit license"), ("apache", "apache license"), ("gpl", "general public license"))
#: Notices in common use, as words in lower case.
NOTICES = (
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("bsd-text", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("cc-by-4.0", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-nc-4.0", "licensed under cc by nc 4 0"),
    ("gpl-3.0", "this work is licensed under the gnu general public license version 3"),
    ("gpl-text", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    (
        "mit-full",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without "
        "restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the "
        "software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions "
        "of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a "
        "particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract "
        "tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    ),
    ("mit-notice", "released under the mit license"),
    ("mit-text", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
)
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
K, SLACK, COVERAGE, STRETCH = 2, 2, 0.7, 2
MARKER = -1
PIECE = 62  #: runs whose bits fit a number


def lowered(text):
    """ASCII letters in lower case. Of all characters beyond ASCII, two alone turn into ASCII ones; they are kept from it."""
    for sign in ("K", "İ"):
        text = F.replace(text, F.lit(sign), F.lit("ĸ"))
    return F.lower(text)


def template_table(spark, notices=NOTICES, base=BASE) -> DataFrame:
    """(h, tpl, at, g0..): one row for each run of K words of each template, and the marker's row."""
    names = [f"g{j}" for j in range(K)]
    rows = []
    for tpl, (_, phrase) in enumerate((*base, *notices)):
        words = phrase.split()
        if len(words) < K or (tpl < len(base) and len(words) >= K + PIECE):
            raise ValueError(f"a template needs at least {K} words, a base phrase at most {K + PIECE - 1}")
        rows += [(tpl, i, *words[i : i + K]) for i in range(len(words) - K + 1)]
    rows.append((MARKER, 0, *[None] * K))
    table = spark.createDataFrame(rows, "tpl int, at int, " + ", ".join(f"t_{n} string" for n in names))
    hashed = F.when(F.col("tpl") == MARKER, F.lit(0)).otherwise(F.xxhash64(*(f"t_{n}" for n in names)))
    return table.withColumn("t_hash", hashed)


def scan(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", notices=NOTICES, base=BASE) -> DataFrame:
    """Per row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans.

    spans: (label, first_word, last_word, share of the template's runs) of each verified span, by label and place.
    """
    spark = df.sparkSession
    names = [f"g{j}" for j in range(K)]
    words = two_columns(df, id_col, text_col).select(
        F.monotonically_increasing_id().alias("row"), "doc_id", F.regexp_extract_all(lowered(F.col("text")), F.lit(WORD), F.lit(0)).alias("w")
    )
    runs = F.arrays_zip(F.col("w").alias("g0"), *(F.slice("w", j + 1, F.greatest(F.size("w") - j, F.lit(0))).alias(f"g{j}") for j in range(1, K)))
    rows = words.select("row", "doc_id", F.posexplode_outer(runs).alias("pos", "g")).select("row", "doc_id", "pos", *(F.col(f"g.{n}").alias(n) for n in names))
    last = F.col("g1").isNull()
    keyed = rows.withColumn("h", F.when(last, F.lit(0)).otherwise(F.xxhash64(*names)))
    table = F.broadcast(template_table(spark, notices, base))
    same = F.when(F.col("tpl") == MARKER, last).otherwise(F.expr(" AND ".join(f"{n} = t_{n}" for n in names)))
    hits = keyed.join(table, (F.col("h") == F.col("t_hash")) & same)
    votes = (
        hits.select("row", "doc_id", "tpl", "at", "pos", (F.col("pos") - F.col("at")).alias("diagonal"), F.expr(f"at div {PIECE}").alias("piece"))
        .repartition("row")
        .groupBy("row", "doc_id", "tpl", "diagonal", "piece")
        .agg(F.bit_or(F.expr(f"shiftleft(1L, at % {PIECE})")).alias("mask"), F.min("pos").alias("low"), F.max("pos").alias("high"))
    )
    by_diagonal = Window.partitionBy("row", "tpl").orderBy("diagonal")
    opens = F.coalesce((F.col("diagonal") - F.lag("diagonal").over(by_diagonal) > SLACK).cast("int"), F.lit(1))
    whole = (F.col("mask") == _by_template(notices, base, lambda n: (1 << min(n, PIECE)) - 1)).cast("long")
    merged = (
        votes.withColumn("opens", opens)
        .withColumn("alone", F.sum(F.bit_count("mask")).over(by_diagonal.rangeBetween(0, 0)))  # runs on this diagonal, in all pieces
        .withColumn("span", F.sum("opens").over(by_diagonal))
        .withColumn("whole", whole)
        .groupBy("row", "doc_id", "tpl", "span", "piece")
        .agg(
            F.bit_or("mask").alias("mask"), F.min("low").alias("low"), F.max("high").alias("high"), F.sum("whole").alias("places"),
            F.min(F.when(F.col("whole") == 1, F.col("diagonal"))).alias("first"), F.max(F.when(F.col("whole") == 1, F.col("diagonal"))).alias("last"),
            F.max("diagonal").alias("top"), F.max("alone").alias("alone"),
        )
        .groupBy("row", "doc_id", "tpl", "span")
        .agg(
            F.sum(F.bit_count("mask")).alias("runs"), F.min("low").alias("low"), F.max("high").alias("high"), F.sum("places").alias("places"), F.min("first").alias("first"),
            F.max("last").alias("last"), F.max("top").alias("top"), F.max("alone").alias("alone"),
        )
    )
    is_base = (F.col("tpl") >= 0) & (F.col("tpl") < len(base))
    runs_of = _by_template(notices, base, lambda n: n)
    fits = (F.col("high") - F.col("low") + K) <= STRETCH * (runs_of + K - 1)
    # a span drawn out by repeated parts counts by its best diagonal, which is never longer than the template
    share = F.round(F.when(fits, F.col("runs")).otherwise(F.col("alone")) / runs_of, 6)
    found = is_base & (F.col("places") > 0)
    noticed = (F.col("tpl") >= len(base)) & (share >= COVERAGE)
    label = F.element_at(F.array(*(F.lit(n) for n, _ in (*base, *notices))), F.col("tpl") + 1)
    named = merged.withColumn("label", F.when(F.col("tpl") >= 0, label))
    span = F.struct(
        "label", F.col("low").cast("long").alias("first_word"), (F.col("high") + K - 1).cast("long").alias("last_word"), F.when(is_base, F.lit(1.0)).otherwise(share).alias("share")
    )
    out = named.groupBy("row", "doc_id").agg(
        F.coalesce(F.max(F.when(F.col("tpl") == MARKER, F.col("top") + 1)), F.lit(0)).cast("long").alias("n_words"),
        F.coalesce(F.sum(F.when(found, F.col("places"))), F.lit(0)).cast("long").alias("n_base"),
        F.min(F.when(found, F.col("first"))).cast("long").alias("first_word"),
        F.max(F.when(found, F.col("last"))).cast("long").alias("last_word"),
        F.array_join(F.sort_array(F.collect_set(F.when(found, F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.sort_array(F.collect_set(F.when(found | noticed, F.col("label")))), ",").alias("labels"),
        F.coalesce(F.max(F.when(found, F.lit(1.0)).when(noticed, share)), F.lit(0.0)).alias("score"),
        F.sort_array(F.collect_list(F.when(found | noticed, span))).alias("spans"),
    )
    return out.drop("row")


def _by_template(notices, base, rule):
    """A number that depends on the template, as an expression."""
    values = [rule(len(p.split()) - K + 1) for _, p in (*base, *notices)]
    return F.coalesce(F.get(F.array(*(F.lit(v).cast("long") for v in values)), F.col("tpl")), F.lit(0))
