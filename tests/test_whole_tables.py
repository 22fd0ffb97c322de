"""Registered queries on small tables of their own, with ids beyond any subset, against brute force."""

import datetime
import re

from firstdate.plans import QUERIES
from firstdate.sources import catalogue


def put(spark, folder, **tables):
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def got(spark, folder, name):
    return sorted(tuple(r) for r in QUERIES[name](spark, folder).collect())


def test_intervals_of_every_part(spark, tmp_path):
    parts = [(k, 1 + k * 7 % 50) for k in [*range(1, 20), *range(295, 310), *range(20_000, 20_020)]]
    put(spark, tmp_path, part=(parts, "p_partkey long, p_size int"))
    spans = {k: (10 * n, 10 * n + k % 25) for k, n in parts}
    want = sorted((a, b) for a in spans for b in spans if a < b and spans[a][0] <= spans[b][1] and spans[b][0] <= spans[a][1])
    assert got(spark, tmp_path, "o25_interval") == want and any(a > 300 for a, _ in want)


def test_spines_read_the_orders(spark, tmp_path):
    """Years and decades come with the orders of a given table, also those without one."""
    days = ["1995-01-01", "1995-01-01", "1998-04-18", "2001-08-02"]
    put(spark, tmp_path, orders=([(k, datetime.date.fromisoformat(d)) for k, d in enumerate(days)], "o_orderkey long, o_orderdate date"))
    years = dict(got(spark, tmp_path, "o09_year_spine"))
    want = [1700 + 222 * (datetime.date.fromisoformat(d) - datetime.date(1995, 1, 1)).days // 2405 for d in days]
    assert sorted(years) == list(range(1700, 1923)) and {y: n for y, n in years.items() if n} == {y: want.count(y) for y in want}
    decades = {d: n for d, _, n in got(spark, tmp_path, "o53_cte")}
    assert sorted(decades) == list(range(1700, 1930, 10)) and {d: n for d, n in decades.items() if n} == {d: sum(y // 10 * 10 == d for y in want) for d in {y // 10 * 10 for y in want}}


def test_words_of_every_document(spark, tmp_path):
    texts = {1: "one two\n\nthree", 199: "a", 200: "Über\nx y", 10_000: "1 2 3", 54_321: "p\nq\nr s"}
    put(spark, tmp_path, documents=(list(texts.items()), "doc_id long, text string"))
    want = []
    for k, t in texts.items():
        pages = [p for p, block in enumerate(t.split("\n")) for _ in re.findall(r"[^\W\d_]+", block)]
        if pages:
            want.append((k, len(pages), max(pages)))
    assert got(spark, tmp_path, "o72_table_function") == sorted(want)


def test_editions_of_every_long_document(spark, tmp_path):
    """Each document of 50 words or more gives five editions, whatever its id; two copies lend each other their dates."""
    long = " ".join(f"word{'abcdefghij'[i % 10]}{'klmnopqrst'[i // 10]}" for i in range(60))
    other = " ".join(f"term{'abcdefghij'[i % 10]}{'klmnopqrst'[i // 10]}" for i in range(50))
    texts = {1: long, 2: other, 3: "too short", 5: long, 6: other + " end", 7: None}
    put(spark, tmp_path, documents=([(k, t, f"src{k}", "en") for k, t in texts.items()], "doc_id long, text string, source string, lang string"))
    works = [1, 2, 5, 6]
    editions = catalogue.planted_editions(spark, str(tmp_path)).collect()
    assert sorted(r["record_id"] for r in editions) == sorted(10 * k + e for k in works for e in range(5))
    for name in ("w05_rights", "w05_early", "w05_metadata_dedup", "w05_content_dedup", "w05_combined"):
        assert sorted(r["work_id"] for r in QUERIES[name](spark, str(tmp_path)).collect()) == works, name
    held = [r for r in editions if r["held"]]
    content = {r["work_id"]: r["estimate"] for r in QUERIES["w05_content_dedup"](spark, str(tmp_path)).collect()}
    for group in ((1, 5), (2, 6)):
        first = min(r["year"] for r in held if r["work_id"] in group)
        assert {content[k] for k in group} == {first}


def test_arrays_of_whole_texts(spark, tmp_path):
    texts = {1: "the short one", 2: " ".join(f"word{i % 13}" for i in range(40)) + " la", 3: ""}
    put(spark, tmp_path, documents=(list(texts.items()), "doc_id long, text string"))
    want = []
    for k, t in texts.items():
        w = t.split(" ")
        want.append((k, t.lower(), sum(len(x) > 4 for x in w), sum(map(len, w)), " ".join(w[:2]), len(set(w)), min(w), " ".join(sorted(set(w))), bool({"the", "der", "la"} & set(w))))
    assert got(spark, tmp_path, "o57_array") == sorted(want)
