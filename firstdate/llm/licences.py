"""Licence scans by a positional rare-token index, in DataFrame functions only.

Templates are short licence notices; their words and places form the index, which has a fixed size.  The words
of the vocabulary are weighed by inverse document frequency over the whole corpus.  Of each file the RARE
highest-IDF words of each template are looked up; each occurrence votes for (template, file place - template place), so
votes for one template at one relative position are the intersection of the postings there; a template is a
label of the file if enough of its looked-up words agree at one position and its key phrase stands at the place
that this position gives.  Base phrases are counted wherever their words stand consecutively.  The rarest word of each phrase and key phrase
is looked up first; a file without any of them can have no label, and only its words are counted.

Defined results: null text counts as empty, with no words, places or labels and score 0; ties between
template positions go to the smaller; repeated rows and null ids keep their rows; other columns are not read.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: (label, words of the notice, key phrase that must stand in it).
TEMPLATES = [
    ("mit", "released under the mit license", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "permission is hereby granted free of charge"),
    ("apache", "licensed under the apache license version 2 0", "apache license version"),
    ("gpl", "this work is licensed under the gnu general public license version 3", "gnu general public license"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", "gnu general public license"),
    ("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted", "redistribution and use in source and binary forms"),
    ("all-rights-reserved", "all rights reserved", "all rights reserved"),
]
#: Base phrases and their labels.
PHRASES = [("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl")]
#: Looked-up words of a template in a file, and the share of a template's looked-up words that must agree.
RARE = 12
SHARE = 0.6
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: What stands between words before lower-casing: `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` are the words after it.
BETWEEN = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def vocabulary() -> list[str]:
    return sorted({w for _, words, _ in TEMPLATES for w in words.split()})


def _words(text: Column) -> Column:
    return F.filter(F.split(text, BETWEEN), lambda w: w != "")


def _count_words(text: Column) -> Column:
    """Number of words; only the first and the last part of a split can be empty."""

    def real(parts: Column) -> Column:
        last = F.size(parts) - 1
        return (last + 1 - (F.get(parts, F.lit(0)) == "").cast("int") - ((last > 0) & (F.get(parts, last) == "")).cast("int")).cast("long")

    return F.get(F.transform(F.array(F.split(text, BETWEEN)), real), F.lit(0))


def gate(weight: dict[str, float]) -> str:
    """Pattern of all texts that can have a label: the rarest word of each phrase and key phrase, in any case.

    A label needs its whole phrase, so no text without these words has one; short words stand between the borders of words.
    """
    edge = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
    phrases = [p for p, _ in PHRASES] + [k for _, _, k in TEMPLATES]
    rare = sorted({max(p.split(), key=lambda w: (weight.get(w, 0.0), len(w), w)) for p in phrases})
    return "(?i)" + "|".join(w if len(w) > 3 else f"(?:^|{edge}){w}(?:{edge}|$)" for w in rare)


def _literal(values) -> Column:
    return F.array(*[F.lit(v) for v in values])


def idf(docs: DataFrame, text: str = "text") -> dict[str, float]:
    """IDF of each word of the vocabulary over all documents; the result has at most that many rows."""
    known = vocabulary()
    total = docs.count()
    seen = docs.select(F.explode(F.array_intersect(_words(F.translate(text, UPPER, LOWER)), _literal(known))).alias("w")).groupBy("w").count()
    df = {r["w"]: r["count"] for r in seen.collect()}
    return {w: math.log((total + 1) / (df.get(w, 0) + 1)) for w in known}


def _phrase_at(words: Column, start: Column, phrase: list[str]) -> Column:
    """Whether the phrase's words stand from a place (0-based) on."""
    test = F.get(words, start) == phrase[0]
    for k, w in enumerate(phrase[1:], 1):
        test = test & F.coalesce(F.get(words, start + k) == w, F.lit(False))
    return F.coalesce(test, F.lit(False))


def _base(words: Column) -> Column:
    """Places of base phrases as (place, label)."""

    def places(phrase: list[str], label: str) -> Column:
        # the last word is the same for all phrases and rare; look back from it
        back = len(phrase) - 1
        ends = F.filter(F.transform(words, lambda w, i: F.when(w == phrase[-1], i - back)), lambda i: i.isNotNull() & (i >= 0))
        return F.transform(F.filter(ends, lambda i: _phrase_at(words, i, phrase)), lambda i: F.struct(i.cast("long").alias("place"), F.lit(label).alias("label")))

    return F.flatten(F.array(*[places(phrase.split(), label) for phrase, label in PHRASES]))


def _bind(value: Column, body) -> Column:
    """body(value) with the value worked out once; inlined, lambdas would do it for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _votes(words: Column, weight: dict[str, float]) -> Column:
    """Agreeing votes as (share, template, offset), of each template's rarest words in the file."""
    ranked = sorted(weight, key=lambda w: (-weight[w], w))
    postings: dict[str, list[tuple[int, int]]] = {w: [] for w in ranked}
    for t, (_, notice, _) in enumerate(TEMPLATES):
        for p, w in enumerate(notice.split()):
            postings[w].append((t, p))
    index = F.create_map(*[c for w in ranked for c in (F.lit(w), F.array(*[F.struct(F.lit(t).alias("t"), F.lit(p).alias("p")) for t, p in postings[w]]))])
    sizes = _literal([len(n.split()) for _, n, _ in TEMPLATES])
    own = [_literal([w for w in ranked if w in n.split()]) for _, n, _ in TEMPLATES]

    def chosen(present: Column) -> Column:
        """(word, places) of the looked-up words; a template's choice does not hang on what other notices stand in the file."""
        rare = F.array(*[F.slice(F.array_intersect(o, present), 1, RARE) for o in own])
        places = lambda r: F.transform(present, lambda w: F.struct(w.alias("w"), F.filter(F.element_at(index, w), lambda q: F.array_contains(F.get(r, q["t"]), w)).alias("at")))
        return F.filter(_bind(rare, places), lambda e: F.size(e["at"]) > 0)

    def tally(entries: Column) -> Column:
        return _bind(F.struct(F.map_from_entries(entries).alias("at"), entries["w"].alias("w"), _most(entries).alias("most")), count)

    def count(known: Column) -> Column:
        hits = F.filter(F.transform(words, lambda w, i: F.when(F.array_contains(known["w"], w), F.struct(w.alias("w"), i.alias("i")))), lambda h: h.isNotNull())
        votes = F.array_sort(F.flatten(F.transform(hits, lambda h: F.transform(F.element_at(known["at"], h["w"]), lambda q: F.struct(q["t"].alias("t"), (h["i"] - q["p"]).alias("o"))))))

        def runs(v: Column) -> Column:
            heads = F.filter(F.sequence(F.lit(0), F.size(v) - 1), lambda i: (i == 0) | (F.get(v, i) != F.get(v, i - 1)))
            return _bind(heads, lambda h: F.transform(h, lambda i, k: F.struct((F.coalesce(F.get(h, k + 1), F.size(v)) - i).alias("m"), F.get(v, i)["t"].alias("t"), F.get(v, i)["o"].alias("o"))))

        return _bind(votes, lambda v: F.when(F.size(v) > 0, F.transform(runs(v), lambda r: F.struct((r["m"] / F.greatest(F.get(known["most"], r["t"]), F.least(F.get(sizes, r["t"]), F.lit(3)))).alias("share"), r["t"].alias("t"), r["o"].alias("o")))))

    return F.coalesce(_bind(F.array_intersect(_literal(ranked), words), lambda present: _bind(chosen(present), tally)), F.array().cast("array<struct<share:double,t:int,o:int>>"))


def _most(entries: Column) -> Column:
    """Places of the looked-up words in each template: as many votes as one position can get."""
    return _bind(F.flatten(entries["at"]), lambda q: F.transform(F.sequence(F.lit(0), F.lit(len(TEMPLATES) - 1)), lambda t: F.size(F.filter(q, lambda x: x["t"] == t))))


def scan(docs: DataFrame, weight: dict[str, float], key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_words, n_base, first_word, last_word, base_labels, labels and score of every row."""
    body = F.coalesce(F.col(text), F.lit(""))
    cut = docs.select(
        F.col(key).alias("k"),
        _count_words(body).alias("n_words"),
        F.when(body.rlike(gate(weight)), F.translate(body, UPPER, LOWER)).alias("x"),
    )

    def look(words: Column) -> Column:
        passing = F.filter(_votes(words, weight), lambda v: (v["share"] >= SHARE) & _keyed(words, v))
        return F.struct(_base(words).alias("base"), passing.alias("more"))

    got = cut.select("k", "n_words", F.when(F.col("x").isNotNull(), F.get(F.transform(F.array(_words(F.col("x"))), look), F.lit(0))).alias("r"))
    names = _literal([label for label, _, _ in TEMPLATES])
    base = F.coalesce(F.col("r.base"), F.array().cast("array<struct<place:bigint,label:string>>"))
    more = F.coalesce(F.col("r.more"), F.array().cast("array<struct<share:double,t:int,o:int>>"))
    got = got.select("k", "n_words", base.alias("base"), more.alias("more"))
    own = F.array_distinct(F.col("base.label"))
    return got.select(
        F.col("k").alias(key),
        "n_words",
        F.size("base").cast("long").alias("n_base"),
        F.array_min("base.place").alias("first_word"),
        F.array_max("base.place").alias("last_word"),
        F.array_join(F.array_sort(own), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat(own, F.transform("more", lambda v: F.get(names, v["t"]))))), ",").alias("labels"),
        F.greatest(F.when(F.size("base") > 0, 1.0).otherwise(0.0), F.least(F.coalesce(F.array_max("more.share"), F.lit(0.0)), F.lit(1.0))).alias("score"),
    )


def _keyed(words: Column, vote: Column) -> Column:
    """The key phrase of the vote's template at the place that its offset gives."""
    test = F.lit(False)
    for t, (_, notice, phrase) in enumerate(TEMPLATES):
        n, p = notice.split(), phrase.split()
        at = next(i for i in range(len(n)) if n[i : i + len(p)] == p)
        test = test | ((vote["t"] == t) & (vote["o"] + at >= 0) & _phrase_at(words, vote["o"] + at, p))
    return test


def _sql() -> str:
    """The same rows in DuckDB; postings, templates and phrases are the tables above."""
    post = ", ".join(f"({t}, {p}, '{w}')" for t, (_, n, _) in enumerate(TEMPLATES) for p, w in enumerate(n.split()))
    kinds = []
    for t, (label, notice, key) in enumerate(TEMPLATES):
        n, k = notice.split(), key.split()
        at = next(i for i in range(len(n)) if n[i : i + len(k)] == k)
        kinds.append(f"({t}, '{label}', {len(n)}, '{key}', {at}, {len(k)})")
    phrases = ", ".join(f"('{p}', '{label}', {len(p.split())})" for p, label in PHRASES)
    return rf"""
with post(t, p, w) as (values {post}), kind(t, label, size, phrase, key_at, n) as (values {", ".join(kinds)}), phrase(phrase, label, n) as (values {phrases}),
d as materialized (select row_number() over () as r, doc_id,
    regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from documents),
tok as materialized (select r, w, i from (select r, unnest(ws) as w, generate_subscripts(ws, 1) - 1 as i from d) where w in (select w from post)),
df as (select w, (select count(distinct r) from tok where tok.w = v.w) as df from (select distinct w from post) v),
base as (select tok.r, tok.i, label from tok join phrase on tok.w = split_part(phrase, ' ', 1) join d on d.r = tok.r where array_to_string(ws[i + 1 : i + n], ' ') = phrase),
chosen as (select r, t, w from (select distinct r, t, w from tok join post using (w)) join df using (w) qualify row_number() over (partition by r, t order by df, w) <= {RARE}),
most as (select r, t, count(*) as m from chosen join post using (t, w) group by r, t),
votes as (select r, t, i - p as o, count(*) as v from chosen join post using (t, w) join tok using (r, w) group by all),
passing as (select votes.r, label, v / greatest(m, least(size, 3)) as share from votes join most using (r, t) join kind using (t) join d on d.r = votes.r
  where v / greatest(m, least(size, 3)) >= {SHARE} and o + key_at >= 0 and array_to_string(ws[o + key_at + 1 : o + key_at + n], ' ') = phrase),
b as (select r, count(*) as n_base, min(i) as first_word, max(i) as last_word, string_agg(distinct label, ',' order by label) as base_labels from base group by r),
l as (select r, string_agg(distinct label, ',' order by label) as labels from (select r, label from base union all select r, label from passing) group by r),
s as (select r, max(share) as share from passing group by r)
select doc_id, cast(len(ws) as bigint) as n_words, coalesce(n_base, 0) as n_base, cast(first_word as bigint) as first_word, cast(last_word as bigint) as last_word,
  coalesce(base_labels, '') as base_labels, coalesce(labels, '') as labels, greatest(case when n_base > 0 then 1.0::double else 0.0::double end, least(coalesce(share, 0.0), 1.0::double)) as score
from d left join b using (r) left join l using (r) left join s using (r)
"""


SQL = _sql()
