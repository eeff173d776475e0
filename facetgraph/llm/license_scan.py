"""License scans with DataFrame functions only: stated phrases, and an exact containment join of text blocks with templates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import UPPER, LOWER, materialise, table

PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Label -> notice texts. A block (a line, or a window of words over lines) carries the label where it holds the threshold's share of a notice's different words.
TEMPLATES = {
    "mit": ["released under the mit license", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction"],
    "apache-2": ["licensed under the apache license version 2 0", "you may not use this file except in compliance with the license you may obtain a copy of the license at apache org licenses"],
    "gpl-3": ["licensed under the gnu general public license version 3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"],
    "cc-by-nc": ["licensed under cc by nc 4 0"],
    "bsd-3": ["redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"],
}
THRESHOLD_PERCENT = 80
_NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: What stands between two paragraphs: lines without a word, so marks of comments and rules too.
_GAP = r"\n[\x00-\x2F\x3A-\x60\x7B-\x7F]*\n"


def _words(text: Column) -> Column:
    return F.filter(F.split(F.translate(text, UPPER, LOWER), _NOT_WORD), lambda w: w != "")


def _spots(words: Column, phrase: list[str]) -> Column:
    """Start places of the phrase."""
    last = F.size(words) - len(phrase)
    at = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))

    def stands(i):
        hit = F.lit(True)
        for k, w in enumerate(phrase):
            hit = hit & (F.get(words, i + k) == w)
        return hit

    return F.filter(at, stands)


def template_join(df: DataFrame, templates: dict, percent: int, id_col: str, text_col: str) -> DataFrame:
    """(row id, label, containment) for every text block that holds percent of a template's different words.

    Blocks are lines and, so that a notice counts however it is wrapped, windows of successive words of a paragraph (a
    run of lines that have words) of several lines. A window is as long as the template by 100 / percent, room for the
    words that percent lets differ; in a whole paragraph, words that have nothing to do with each other would do.

    An exact set-similarity join. Tokens are ordered by how many blocks of the whole corpus hold them, rarest first.
    A block that holds `need` of a template's `size` tokens must hold one of its size - need + 1 rarest: an index from
    these tokens to templates gives a block's candidates (prefix filter). It must have `need` tokens of the order
    (length filter), and of the first token that both have on, neither may have fewer than `need` left (positional
    filter); what is left is counted exactly. Templates are a parameter of a few hundred short texts, so the index is a
    small literal table."""
    notices = [(label, i, sorted(set(t.split()))) for label, texts in templates.items() for i, t in enumerate(texts)]
    vocabulary = sorted({w for _, _, ws in notices for w in ws})
    spark = df.sparkSession
    if not vocabulary:
        return df.select(F.col(id_col).alias(id_col), F.lit("").alias("label"), F.lit(0.0).alias("containment")).limit(0)
    vocab = F.array(*map(F.lit, vocabulary))
    least = min(-(-percent * len(ws) // 100) for _, _, ws in notices)
    low = F.split(F.translate(F.coalesce(F.col(text_col), F.lit("")), UPPER, LOWER), _GAP, -1)
    cut = F.transform(low, lambda p: F.transform(F.split(p, "\n", -1), lambda x: F.filter(F.split(x, _NOT_WORD), lambda w: w != "")))
    width = [-(-100 * len(t.split()) // max(1, percent)) for ts in templates.values() for t in ts]
    wide = F.array(*[F.struct(F.lit(i).alias("t"), F.array(*map(F.lit, ws)).alias("words"), F.lit(-(-percent * len(ws) // 100)).alias("need"), F.lit(width[i]).alias("width")) for i, (_, _, ws) in enumerate(notices)])

    def best_window(words, t):
        starts = F.filter(F.sequence(F.lit(1), F.size(words)), lambda i: F.array_contains(t["words"], F.get(words, i - 1)))
        held = F.transform(starts, lambda i: F.array_intersect(F.slice(words, i, t["width"]), t["words"]))
        return F.array_max(F.transform(held, lambda d: F.struct(F.size(d).alias("n"), d.alias("d"))))["d"]

    def windows(words):
        # Bound once by the outer transform; only templates that the paragraph holds at all are looked for.
        own = F.flatten(F.transform(F.array(F.array_intersect(words, vocab)), lambda b: F.filter(wide, lambda t: F.size(F.array_intersect(b, t["words"])) >= t["need"])))
        return F.transform(own, lambda t: F.struct(best_window(words, t).alias("_d"), t["t"].alias("_of")))

    lines = F.transform("_l", lambda x: F.struct(F.array_distinct(x).alias("_d"), F.lit(-1).alias("_of")))
    over = F.when(F.size("_l") > 1, F.flatten(F.transform(F.array(F.flatten("_l")), windows)))
    # The outer forms have the same rows (a text has a line at least), and Spark adds no filter that cuts the words twice.
    every = df.select(id_col, F.explode_outer(cut).alias("_l")).select(id_col, F.explode_outer(F.when(F.size("_l") > 1, F.concat(lines, over)).otherwise(lines)).alias("_x"))
    rough = every.select(id_col, "_x._d", "_x._of").filter(F.size("_d") >= least)  # length filter before words are compared
    blocks = materialise(rough.select(id_col, F.array_intersect("_d", vocab).alias("_b"), "_of")).filter(F.size("_b") > 0)
    counts = {r["w"]: r["n"] for r in blocks.select(F.explode("_b").alias("w")).groupBy("w").agg(F.count("*").alias("n")).collect()}  # at most one row for each template word
    ordered = sorted(vocabulary, key=lambda w: (counts.get(w, 0), w))
    rank = {w: i for i, w in enumerate(ordered, 1)}
    rows, index = [], [[] for _ in ordered]
    for at, (label, _, ws) in enumerate(notices):
        own = sorted(rank[w] for w in ws)
        need = -(-percent * len(ws) // 100)
        rows.append((label, at, own, need))
        for r in own[: len(own) - need + 1]:
            index[r - 1].append(at)
    side = F.array(*[F.struct(F.lit(a).alias("label"), F.array(*map(F.lit, c)).alias("order"), F.lit(d).alias("need"), F.lit(b).alias("t")) for a, b, c, d in rows])
    no_one = F.array().cast("array<int>")
    by_rank = F.array(*[F.array(*map(F.lit, ts)) if ts else no_one for ts in index])
    # A block's tokens as ranks in the common order; templates are met under the tokens of their prefixes only.
    ranked = blocks.filter(F.size("_b") >= least).select(id_col, "_of", F.array_sort(F.transform("_b", lambda w: F.array_position(F.array(*map(F.lit, ordered)), w).cast("int"))).alias("_r"))
    met = F.array_distinct(F.flatten(F.transform("_r", lambda r: F.element_at(by_rank, r))))

    def survives(t):
        shared = F.array_intersect("_r", t["order"])
        first = F.element_at(shared, 1)
        after = F.least(F.size(t["order"]) - F.array_position(t["order"], first), F.size("_r") - F.array_position("_r", first))
        return F.col("_of").isin(-1, t["t"]) & (F.size("_r") >= t["need"]) & (after + 1 >= t["need"])

    pairs = ranked.select(id_col, "_r", F.explode_outer(F.filter(F.transform(met, lambda i: F.element_at(side, i + 1)), survives)).alias("_t")).filter("_t is not null")
    shared = F.size(F.array_intersect("_r", "_t.order"))
    hits = pairs.select(id_col, F.col("_t.label").alias("label"), F.col("_t.need").alias("_need"), shared.alias("_shared"), F.size("_t.order").alias("_size")).filter("_shared >= _need")
    return hits.select(id_col, "label", (F.col("_shared") / F.col("_size")).alias("containment"))


def scan_licenses(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases: dict | None = None, templates: dict | None = None, percent: int = THRESHOLD_PERCENT) -> DataFrame:
    """One row for each row of df: id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    Words are runs of digits, letters and all non-ASCII characters, A-Z lower-cased. n_base counts the places of all
    phrases; score is 1 with a phrase, else the largest containment that passed, else 0. Null or empty text: no words,
    no labels (empty strings), null places. Rows with the same id are scanned each; labels found by the template join
    belong to the row's id and text. Other columns are not read."""
    phrases = PHRASES if phrases is None else phrases
    templates = TEMPLATES if templates is None else templates
    rows = df.select(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")).alias("_t"))
    text_id = F.xxhash64(F.coalesce(F.col(id_col).cast("string"), F.lit("\0")), F.col("_t"))
    found = template_join(rows.withColumn("_row", text_id), templates, percent, "_row", "_t")
    per_row = found.groupBy("_row").agg(F.collect_set("label").alias("_labels"), F.max("containment").alias("_best"))
    spots = {p: _spots(F.col("_w"), p.split()) for p in phrases}
    low = F.concat(F.lit(" "), F.array_join("_w", " "), F.lit(" "))
    none = F.array().cast("array<int>")
    base = rows.select(id_col, text_id.alias("_row"), _words(F.col("_t")).alias("_w")).withColumn("_low", low)
    # The phrase search runs where the joined words hold the phrase at all.
    places = {p: F.when(F.col("_low").contains(f" {p} "), s).otherwise(none) for p, s in spots.items()}
    base = base.select(id_col, "_row", F.size("_w").cast("long").alias("n_words"), *[x.alias(f"_p{i}") for i, x in enumerate(places.values())])
    cols = [F.col(f"_p{i}") for i in range(len(phrases))]
    every = F.concat(*cols) if cols else none
    labelled = F.concat(*[F.when(F.size(c) > 0, F.array(F.lit(lab))).otherwise(F.array().cast("array<string>")) for c, lab in zip(cols, phrases.values(), strict=True)]) if cols else F.array().cast("array<string>")
    base = base.select(id_col, "_row", "n_words", every.alias("_all"), labelled.alias("_base"))
    # One row for each different (id, text), so that equal rows don't multiply; this side is small: it has hits only.
    out = base.join(per_row, "_row", "left")
    score = F.when(F.size("_all") > 0, F.lit(1.0)).otherwise(F.coalesce("_best", F.lit(0.0)))
    both = F.array_sort(F.array_distinct(F.concat("_base", F.coalesce("_labels", F.array().cast("array<string>")))))
    return out.select(
        id_col, "n_words", F.size("_all").cast("long").alias("n_base"), F.array_min("_all").cast("long").alias("first_word"), F.array_max("_all").cast("long").alias("last_word"),
        F.array_join(F.array_sort(F.array_distinct("_base")), ",").alias("base_labels"), F.array_join(both, ",").alias("labels"), score.alias("score"),
    )


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def _sql() -> str:
    """Every line against every template, counted plainly."""
    words = lambda c: f"list_filter(regexp_split_to_array(translate({c}, '{UPPER}', '{LOWER}'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '')"
    temps = ", ".join(f"('{lab}', {sorted(set(t.split()))})" for lab, ts in TEMPLATES.items() for t in ts)
    spots = " UNION ALL ".join(f"SELECT doc_id, '{lab}' lab, unnest(list_filter(range(len(w)), lambda i: list_slice(w, i + 1, i + {len(p.split())}) = {p.split()})) spot FROM d WHERE contains(j, ' {p} ')" for p, lab in PHRASES.items())
    return f"""
WITH d0 AS (SELECT doc_id, coalesce(text, '') t FROM documents), d1 AS (SELECT doc_id, t, {words("t")} w FROM d0),
d AS (SELECT *, ' ' || array_to_string(w, ' ') || ' ' j FROM d1),
p AS ({spots}), b AS (SELECT doc_id, count(*) n, min(spot) f, max(spot) l, list(DISTINCT lab) labs FROM p GROUP BY doc_id),
ln AS (SELECT doc_id, unnest(string_split(t, chr(10))) line FROM d0), lw AS (SELECT doc_id, list_distinct({words("line")}) s FROM ln),
tm(lab, ws) AS (VALUES {temps}),
h AS (SELECT doc_id, lab, len(list_intersect(s, ws)) k, len(ws) z FROM lw JOIN tm ON len(s) >= 4 AND 100 * len(list_intersect(s, ws)) >= {THRESHOLD_PERCENT} * len(ws)),
m AS (SELECT doc_id, list(DISTINCT lab) labs, max(k / z) best FROM h GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) n_words, CAST(coalesce(b.n, 0) AS BIGINT) n_base, b.f first_word, b.l last_word,
  coalesce(array_to_string(list_sort(b.labs), ','), '') base_labels,
  coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labs, []), coalesce(m.labs, [])))), ','), '') labels,
  CASE WHEN b.n > 0 THEN 1.0::DOUBLE ELSE coalesce(m.best, 0)::DOUBLE END score
FROM d LEFT JOIN b USING (doc_id) LEFT JOIN m USING (doc_id)"""


SQL = _sql()
