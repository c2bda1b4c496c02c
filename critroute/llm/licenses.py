"""License scan by diagonal voting, in DataFrame functions alone.

Every text is cut into words; each rolling pair of words is joined, by its
hash, to the positions where a license template holds that pair. A hit votes
for the diagonal ``word position - template position``. Votes are summed by
diagonal, neighbouring diagonals of one template are merged into spans, and a
span counts if enough of the template's pairs were found in it, each pair
counted once however many diagonals of the span show it. The join
compares the two words themselves beside the hash, so a span is verified by
the words it rests on, never by hashes alone.

Edge cases: a null or empty text has no words and no labels; a null id is a
group of its own per text; repeated rows vote once and give repeated results; further
columns of the input are ignored; an empty table gives an empty result.

Scale: the template table is a constant and is broadcast. Only hits are
shuffled, never texts; the widest group is one template in one document.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

# The base phrases, and openings of public license notices.
BASE_PHRASES = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
EXACT_PHRASES = {
    "gnu general public license version 2": "gpl-2",
    "gnu general public license version 3": "gpl-3",
    "gnu lesser general public license": "lgpl",
    "apache license version 2 0": "apache-2.0",
    "cc by nc": "cc-by-nc",
    "cc by sa": "cc-by-sa",
    "mozilla public license": "mpl",
}
NOTICES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit-notice",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd-notice",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl-notice",
    "you may not use this file except in compliance with the license you may obtain a copy of the license at": "apache-notice",
    "this work is licensed under a creative commons attribution 4 0 international license": "cc-by-notice",
}


@dataclass(frozen=True)
class Template:
    phrase: str
    label: str
    base: bool
    slack: int  # how far apart diagonals of one span may lie
    share: float  # least part of the pairs that a span must show


def templates() -> list[Template]:
    return (
        [Template(p, x, True, 0, 1.0) for p, x in BASE_PHRASES.items()]
        + [Template(p, x, False, 0, 1.0) for p, x in EXACT_PHRASES.items()]
        + [Template(p, x, False, 4, 0.6) for p, x in NOTICES.items()]
    )


def template_pairs(spark: SparkSession, rules: list[Template]) -> DataFrame:
    """One row per template and position of a pair of its words."""
    rows = []
    for number, rule in enumerate(rules):
        words = rule.phrase.split()
        rows += [(number, rule.label, rule.base, rule.slack, rule.share, len(words), i, words[i], words[i + 1]) for i in range(len(words) - 1)]
    shape = "tpl int, label string, base boolean, slack int, share double, tpl_words int, tpl_pos int, tw1 string, tw2 string"
    return spark.createDataFrame(rows, shape).withColumn("gram", F.xxhash64("tw1", "tw2"))


def spans(docs: DataFrame, rules: list[Template] | None = None) -> DataFrame:
    """Verified license spans: (doc_id, text_key, text_key2, label, base, start, stop, share); templates have at most 64 words."""
    rules = templates() if rules is None else rules
    words = docs.select("doc_id", F.xxhash64("text").alias("text_key"), F.xxhash64(F.lit(7), "text").alias("text_key2"), common.alnum_words(F.col("text")).alias("w"))
    pairs = words.where(F.size("w") > 1).select(
        "doc_id", "text_key", "text_key2", F.posexplode(F.arrays_zip(F.col("w").alias("a"), F.expr("slice(w, 2, size(w) - 1)").alias("b"))).alias("pos", "pair")
    )
    grams = pairs.select("doc_id", "text_key", "text_key2", "pos", F.col("pair.a").alias("a"), F.col("pair.b").alias("b")).withColumn("gram", F.xxhash64("a", "b"))
    table = F.broadcast(template_pairs(docs.sparkSession, rules))
    hits = grams.join(table, "gram").where("a = tw1 and b = tw2")
    by = ["doc_id", "text_key", "text_key2", "tpl", "label", "base", "slack", "share", "tpl_words"]
    # The pairs of a template that a diagonal shows, as bits: rows of one id and text set the same bits once.
    bit = F.expr(" | ".join(f"case when tpl_pos = {i} then {1 << i}l else 0l end" for i in range(max(len(r.phrase.split()) for r in rules) - 1)) or "0l")
    votes = hits.groupBy(*by, (F.col("pos") - F.col("tpl_pos")).alias("diag")).agg(F.bit_or(bit).alias("seen"), F.min("pos").alias("lo"), F.max("pos").alias("hi"))
    line = Window.partitionBy(*by).orderBy("diag")
    fresh = (F.col("diag") - F.lag("diag").over(line) <= F.col("slack")) & (F.col("lo") - F.lag("hi").over(line) <= F.col("tpl_words"))
    runs = votes.withColumn("fresh", F.when(fresh, 0).otherwise(1)).withColumn("run", F.sum("fresh").over(line))
    merged = runs.groupBy(*by, "run").agg(F.bit_or("seen").alias("seen"), F.min("lo").alias("start"), (F.max("hi") + 2).alias("stop"))
    found = F.bit_count("seen") / (F.col("tpl_words") - 1)
    return merged.withColumn("found", F.round(found, 6)).where(F.col("found") >= F.col("share")).select(
        "doc_id", "text_key", "text_key2", "label", "base", "start", "stop", F.col("found").alias("share")
    )


def scan(docs: DataFrame, rules: list[Template] | None = None) -> DataFrame:
    """One row per document: its words, base places, labels and best share."""
    found = spans(docs, rules).groupBy("doc_id", "text_key", "text_key2").agg(
        F.count_if("base").alias("n_base"),
        F.min(F.when(F.col("base"), F.col("start"))).alias("first_word"),
        F.max(F.when(F.col("base"), F.col("start"))).alias("last_word"),
        F.array_sort(F.collect_set(F.when(F.col("base"), F.col("label")))).alias("base_set"),
        F.array_sort(F.collect_set("label")).alias("label_set"),
        F.max("share").alias("score"),
    )
    rows = docs.select("doc_id", F.xxhash64("text").alias("text_key"), F.xxhash64(F.lit(7), "text").alias("text_key2"), F.size(common.alnum_words(F.col("text"))).cast("long").alias("n_words"))
    same = rows["doc_id"].eqNullSafe(found["doc_id"]) & (rows["text_key"] == found["text_key"]) & (rows["text_key2"] == found["text_key2"])
    return rows.join(found, same, "left").select(
        rows["doc_id"],
        "n_words",
        F.coalesce("n_base", F.lit(0).cast("long")).alias("n_base"),
        F.col("first_word").cast("long").alias("first_word"),
        F.col("last_word").cast("long").alias("last_word"),
        F.coalesce(F.array_join("base_set", ","), F.lit("")).alias("base_labels"),
        F.coalesce(F.array_join("label_set", ","), F.lit("")).alias("labels"),
        F.coalesce("score", F.lit(0.0)).alias("score"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(common.load(spark, sf_dir, "documents"))


def sql() -> str:
    """The same votes, spans and labels for DuckDB."""
    rows = []
    for number, rule in enumerate(templates()):
        words = rule.phrase.split()
        rows += [f"({number},'{rule.label}',{str(rule.base).lower()},{rule.slack},{rule.share},{len(words)},{i},'{words[i]}','{words[i + 1]}')" for i in range(len(words) - 1)]
    return f"""
with tpl(tpl, label, base, slack, least, tpl_words, tpl_pos, tw1, tw2) as (values {", ".join(rows)}),
d as (select row_number() over () nr, doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{common.UPPER}', '{common.LOWER}'),
      '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') w from documents),
g as (select nr, w, unnest(range(1, len(w))) p from d),
h as (select nr, p - 1 as pos, w[p] a, w[p + 1] b from g),
hit as (select nr, pos, tpl.* from h join tpl on a = tw1 and b = tw2),
v as (select nr, tpl, label, base, slack, least, tpl_words, pos - tpl_pos diag, list(distinct tpl_pos) seen, min(pos) lo, max(pos) hi
      from hit group by all),
f as (select *, case when diag - lag(diag) over q <= slack and lo - lag(hi) over q <= tpl_words then 0 else 1 end fresh
      from v window q as (partition by nr, tpl order by diag)),
r as (select *, sum(fresh) over (partition by nr, tpl order by diag rows unbounded preceding) run from f),
s as (select nr, label, base, min(lo) as start, round(len(list_distinct(flatten(list(seen))))::double / (tpl_words - 1), 6) share, any_value(least) least
      from r group by nr, tpl, label, base, tpl_words, run),
k as (select nr, count(*) filter (base) n_base, min(start) filter (base) first_word, max(start) filter (base) last_word,
      string_agg(distinct label, ',' order by label) filter (base) base_labels, string_agg(distinct label, ',' order by label) labels,
      max(share) score from s where share >= least group by nr)
select d.doc_id, len(w)::bigint n_words, coalesce(n_base, 0)::bigint n_base, first_word::bigint first_word, last_word::bigint last_word,
       coalesce(base_labels, '') base_labels, coalesce(labels, '') labels, coalesce(score, 0.0)::double score
from d left join k using (nr)"""
