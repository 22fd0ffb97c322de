"""Core operators on nulls, empty texts and tables, ties, repeated rows and foreign columns, and the larger joins against brute force."""

import random

import pytest
from pyspark.sql import functions as F

from firstdate.operators import bayes, evidence, explain, measures, metadate, neardup, ngrams, ridge, sampling, textops, validate
from firstdate.sources.tables import year_spine

TEXT = "doc_id long, author string, text string, year int"


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(2)
    words = [f"{a}{b}" for a in "abcdefgh" for b in "xyz"]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 40))) for _ in range(25)]
    texts += texts[:6] + [t + " end of it" for t in texts[:8]] + [" ".join(texts[k : k + 3]) for k in (1, 9)] + [None, "", "one", "two words", "  \n ", "x " * 3000]
    rows = [(i, f"author {i % 5}" if i % 4 else None, t, 1800 + i if i % 6 else None) for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[3], (None, None, texts[0], None)], TEXT).withColumn("other", F.lit("kept")).cache()


@pytest.fixture(scope="module")
def sets(docs):
    return textops.shingles(textops.tokens(docs.where("doc_id is not null").dropDuplicates(["doc_id"]))).select(F.col("doc_id").alias("record_id"), "shingles", "year", "other").cache()


def pairs_by_hand(sets):
    have = {r["record_id"]: set(r["shingles"]) for r in sets.collect() if r["shingles"]}
    return {(a, b): (len(x & y), len(x | y), min(len(x), len(y))) for a, x in have.items() for b, y in have.items() if a < b and x & y}


def leading(sets):
    own = sets.where(F.size("shingles") > 0)
    return own.join(neardup.members(own, values="shingles").where("record_id = leader").select("record_id"), "record_id", "left_semi")


def test_members_are_equal_sets(sets):
    got = {r["record_id"]: r["leader"] for r in neardup.members(sets.where(F.size("shingles") > 0), values="shingles").collect()}
    have = {r["record_id"]: frozenset(r["shingles"]) for r in sets.collect() if r["shingles"]}
    assert got == {k: min(j for j, w in have.items() if w == v) for k, v in have.items()}


@pytest.mark.parametrize("share", [0.1, 0.3, 0.8, 1.0])
def test_exact_pairs_by_rarest_shingles(sets, share):
    lead = leading(sets)
    got = {(r["a"], r["b"]): r["inter"] for r in neardup.exact_jaccard(lead, at_least=share).collect()}
    assert got == {p: i for p, (i, u, _) in pairs_by_hand(lead).items() if round(i / u, 6) >= share}
    got = {(r["a"], r["b"]): r["inter"] for r in neardup.containment(lead, min_c=share).collect()}
    assert got == {p: i for p, (i, _, m) in pairs_by_hand(lead).items() if round(i / m, 6) >= share}


def test_buckets_in_parts(spark, sets):
    sigs = neardup.minhash(sets, m=20).cache()
    bands = neardup.bands(sigs, n=10)
    whole = {tuple(r) for r in neardup.candidates(bands).collect()}
    assert whole and {tuple(r) for r in neardup.candidates(bands, tile=2).collect()} == whole


def test_dates_of_groups_and_pairs(sets):
    pairs, group = neardup.duplicates(sets, m=100, min_agree=40)
    got = {r["record_id"]: (r["content_date"], r["n_duplicates"], r["other"]) for r in neardup.content_date(sets, pairs, "year", group=group).collect()}
    lead = {r["record_id"]: r["leader"] for r in group.collect()}
    linked = {(r["a"], r["b"]) for r in pairs.collect()}
    years = {r["record_id"]: r["year"] for r in sets.collect()}
    assert set(got) == set(years)
    for k in years:
        near = [j for j in lead if k in lead and (lead[j] == lead[k] or tuple(sorted((lead[j], lead[k]))) in linked)] or [k]
        known = [years[j] for j in near if years[j] is not None]
        assert got[k] == (min(known) if known else None, len(near) - 1, "kept"), k
    grid = {(r["record_id"], r["k"]): r["content"] for r in neardup.dates_by_threshold(sets, sets, pairs, "year", [40, 101], group=group).collect()}
    assert all(grid[k, 40] == got[k][0] for k in years)


def test_graph_date_follows_chains(spark):
    rows = spark.createDataFrame([(1, "t", "a", 1900), (2, "t", "a", 1890), (3, "u", "b", 1880), (4, "u", "b", 1870), (5, "", "b", 1700), (6, "", "b", 1600), (7, None, None, 1500)], "record_id long, title string, author string, year int")
    group = rows.select("record_id", F.col("record_id").alias("leader"))
    pairs = spark.createDataFrame([(2, 3, 200)], "a long, b long, agree int")
    got = {r["record_id"]: r["graph_date"] for r in neardup.graph_date(rows, pairs, group, "year", [F.left("title", F.lit(25)), F.left("author", F.lit(25))]).collect()}
    assert got == {1: 1870, 2: 1870, 3: 1870, 4: 1870, 5: 1700, 6: 1600, 7: 1500}


def test_core_tokens(spark):
    rows = spark.createDataFrame([(n, [f"w{i}" for i in range(n)]) for n in (0, 1, 9, 10, 20, 21, 30, 35, 200)] + [(-1, None)], "n int, tokens array<string>")
    got = {r["n"]: r["tokens"] for r in textops.core_tokens(rows, min_head=0).collect()}
    assert got[0] == got[1] == got[10] == got[20] == [] and not got[-1]
    assert got[30] == [f"w{i}" for i in range(10, 20)] and got[35] == [f"w{i}" for i in range(10, 30)]
    assert got[200] == [f"w{i}" for i in range(20, 180)]


def test_models_on_odd_texts(spark, docs):
    rows = textops.tokens(docs.where("doc_id is not null").dropDuplicates(["doc_id"]))
    years = year_spine(spark, 1800, 1850)
    bags = textops.bag(rows, ["doc_id"])
    counts = bags.join(rows.select("doc_id", "year"), "doc_id").groupBy("term", "year").agg(F.sum("tf").alias("cnt"))
    vocabulary = textops.vocabulary(bags)
    assert [r["term_id"] for r in vocabulary.orderBy(F.desc("total"), "term").collect()] == list(range(vocabulary.count()))
    priors = bayes.prior(rows, years, "year")
    dense = bayes.predict_dense(rows, counts, years, vocabulary, priors, [3])
    assert dense.count() == rows.count() and dense.where("predicted_year is null").isEmpty()
    none = rows.where("false")
    assert bayes.predict_dense(none, counts, years, vocabulary, priors, [1]).isEmpty()
    blank = bayes.predict_dense(rows, counts.where("false"), years, vocabulary.where("false"), bayes.prior(none, years, "year"), [1]).select("predicted_year").distinct().collect()
    assert [r[0] for r in blank] == [1800]  # all years alike: the earliest
    x = ridge.indicators(bags, vocabulary)
    labels = rows.select("doc_id", F.col("year").alias("y"))
    beta, free = ridge.fit(x, labels, 5.0, "lbfgs", size=vocabulary.count())
    exact, level = ridge.fit(x.join(labels.where("y is not null").select("doc_id"), "doc_id", "left_semi"), labels.where("y is not null"), 5.0, "dual")
    a, b = ({r["doc_id"]: r["predicted"] for r in ridge.predict(x, labels, t, f).collect()} for t, f in ((beta, free), (exact, level)))
    assert set(a) == set(b) and all(abs(a[k] - b[k]) < 1e-3 for k in a)
    plain = ridge.fit_vectors(ridge.vectors(rows, [r["term"] for r in vocabulary.orderBy("term_id").collect()]).withColumn("label", F.col("year").cast("double")), 5.0)
    assert abs(plain.intercept - level) < 1e-3


def test_grams_and_sizes(docs):
    rows = textops.tokens(docs)
    built = ngrams.build(rows, "year", n_max=3).groupBy("n", "year").agg(F.count("*").alias("ngrams"), F.sum("cnt").alias("cnt"), F.max("cnt").alias("largest"))
    assert {tuple(r) for r in ngrams.sizes(rows, "year", n_max=3).select(*built.columns).collect()} == {tuple(r) for r in built.collect()}
    once = ngrams.build(rows.withColumn("g", F.lower("text")), "year", n_max=1, dedupe="g")
    assert once.agg(F.sum("cnt")).first()[0] < ngrams.build(rows, "year", n_max=1).agg(F.sum("cnt")).first()[0]


def test_evidence_with_gaps(spark):
    ev = spark.createDataFrame([(1, "s", None, True), (1, None, 1850, None), (1, "t", 1850, None), (1, "t", 1860, False), (2, "s", None, None)], "work_id long, source string, year int, approximate boolean")
    assert [tuple(r) for r in evidence.resolve(ev, approx_policy="drop").collect()] == [(1, 1850, "t", 1, True)]
    assert evidence.resolve(ev.where("false")).isEmpty()
    bad = spark.createDataFrame([(1, None, None, None), (2, "", "en", "a"), (3, "!!!! 12", "en", "")], "doc_id long, text string, lang string, author string")
    assert {tuple(r) for r in evidence.exclusions(bad).collect()} == {(1, "non_english"), (1, "no_author"), (2, "non_text"), (3, "non_text"), (3, "no_author")}


def test_samples_and_folds_with_gaps(spark, docs):
    assert sampling.uniform(docs, "doc_id", 10_000).count() == docs.count()
    assert sampling.uniform(docs.where("false"), "doc_id", 5).isEmpty()
    assert {r["n"] for r in sampling.by_stratum(docs, F.col("author"), "doc_id", 2).groupBy("author").agg(F.count("*").alias("n")).collect()} == {2}
    for balance in ("hash", "greedy"):
        folds = validate.author_folds(docs, k=3, balance=balance)
        assert folds.count() == docs.count() and folds.groupBy("author").agg(F.count_distinct("fold").alias("n")).where("n > 1").isEmpty()
        assert validate.author_folds(docs.where("false"), k=3, balance=balance).isEmpty()
    assert validate.exclude_authors(docs, docs.where("author = 'author 1'")).where("author is null").count() == docs.where("author is null").count()


def test_greedy_folds_are_even(spark):
    """Authors of very different sizes, most of them too small to be dealt one by one."""
    sizes = [200, 150, 120, 100, 90, 80, 70, 60, 50, 40] + [1] * 800
    rows = spark.createDataFrame([(f"a{i}", n) for i, n in enumerate(sizes)], "author string, n int").select("author", F.explode(F.sequence(F.lit(1), "n")))
    load = [r["count"] for r in validate.author_folds(rows, k=5, balance="greedy").groupBy("fold").count().collect()]
    assert len(load) == 5 and max(load) - min(load) <= 60


def test_explanations_with_gaps(spark):
    con = spark.createDataFrame([(1, 5, 1.0, 2.0, 2.0), (1, 6, 1.0, 2.0, 2.0), (1, 7, 1.0, -1.0, -1.0)], "doc_id long, term_id int, x double, beta double, contribution double")
    books = spark.createDataFrame([(1, 10.0, 8.5), (2, 10.0, 10.0), (3, 10.0, 1.0)], "doc_id long, predicted double, target double")
    got = {r["doc_id"]: (r["n_removed"], r["reached"], [x["term_id"] for x in r["removed"]]) for r in explain.counterfactual(con, books).collect()}
    assert got == {1: (1, True, [5]), 2: (0, True, []), 3: (None, False, [])}
    near = explain.closer_to(spark.createDataFrame([(1.0, None, 5.0)], "p double, a double, b double"), "p", "a", "b").first()
    assert near["nearer"] == "tie"


def test_measures_with_gaps(spark):
    rows = spark.createDataFrame([(i, "g", float(i % 7)) for i in range(30)] + [(99, "g", None), (100, "h", None)], "id long, s string, e double")
    got = {r["s"]: r for r in measures.bootstrap_ci(rows, "e", ["s"], "id", B=50).collect()}
    assert got["g"]["lo"] <= got["g"]["mae"] <= got["g"]["hi"] and got["h"]["mae"] is None
    none = spark.createDataFrame([], "a long, b long")
    assert tuple(measures.pair_errors(none, none).first()) == (0, 0, 0, None, None)
    spent = measures.cost(rows.repartition(3).groupBy("s").count())
    assert spent["rows"] == 2 and spent["shuffle_bytes"] > 0
    assert measures.join_cost(5, 11) == {"candidates": 5, "all_pairs": 55, "reduction_ratio": 1 - 5 / 55}


def test_years_out_of_range(spark):
    rows = spark.createDataFrame([("1850",), ("18x0",), ("99",), (None,), ("3000",)], "y string")
    assert [r[0] for r in rows.select(metadate.clean_year(F.col("y"))).collect()] == [1850, None, None, None, None]
