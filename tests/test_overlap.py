"""Candidates by shared weight, on sets whose pairs are known, and how few of them there are."""

import numpy as np
from pyspark.sql import functions as F

from firstdate.llm import jaccard, spans
from firstdate.operators import neardup, overlap, textops
from firstdate.sources import tables


def rows(spark, seed=1, base=30):
    rng = np.random.default_rng(seed)
    sets, common = [], rng.integers(0, 2**28, 40)
    for i in range(base):
        own = rng.integers(0, 2**28, int(rng.integers(3, 200)))
        for j in range(int(rng.integers(1, 5))):
            changed = np.where(rng.random(len(own)) < 0.12 * j, rng.integers(0, 2**28, len(own)), own)
            sets.append((10 * i + j, sorted({int(x) for x in [*changed, *common[: i % 40]]})))
    return spark.createDataFrame(sets, "record_id long, shingles array<long>").repartition(4).cache()


def test_signature_pairs_are_those_of_shared_buckets(spark):
    sets = rows(spark)
    for least in (25, 150):
        pairs, group = neardup.duplicates(sets, min_agree=least)
        sigs = neardup.minhash(sets).join(group.where("record_id = leader").select("record_id"), "record_id").cache()
        want = {tuple(r) for r in neardup.verify(neardup.candidates(neardup.bands(sigs)), sigs, min_agree=least).select("a", "b", "agree").collect()}
        assert want and {tuple(r) for r in pairs.select("a", "b", "agree").collect()} == want


def test_chance_items_make_no_candidates(spark):
    """each set shares one item with its neighbours; such pairs went to the comparison of whole sets."""
    sets = spark.createDataFrame([(i, [1000 * i + j for j in range(99)] + [7 + i // 2]) for i in range(1, 60)], "record_id long, shingles array<long>")
    table = overlap.rarity(sets, "shingles", overlap.set_items)
    head = overlap.postings(sets, "record_id", "shingles", overlap.set_items, table, lambda n: 0)
    assert head.count() < 200 and overlap.meeting(head, head, "x < y", "1").count() > 20
    assert overlap.meeting(head, head, "x < y", "0.2 * nx").isEmpty()


def test_large_components_are_joined(spark, monkeypatch):
    sets = rows(spark, 2)
    want = {tuple(r) for r in neardup.exact_jaccard(sets).collect()}
    monkeypatch.setattr(overlap, "MEMBERS", 2)
    assert want and {tuple(r) for r in neardup.exact_jaccard(sets).collect()} == want


def test_shingle_sets_in_batches(spark):
    texts = [(1, "Ünder the wide sky the wide sky the wide"), (2, "a b"), (3, None), (4, ""), (5, "x y z"), (6, "x y z")]
    docs = textops.tokens(spark.createDataFrame(texts, "record_id long, text string"))
    want = {r[0]: list(r[1]) for r in textops.shingles(docs).select("record_id", F.sort_array("shingles")).collect()}
    assert {r[0]: list(r[1]) for r in textops.shingle_sets(docs).collect()} == want


def test_tables_that_nothing_reads_are_deleted(spark):
    """op10_ngram_jaccard_join: prefixes and sets stayed on disk until the session's end."""
    docs = spark.createDataFrame([(i, " ".join(f"w{j}" for j in range(40 + i % 3))) for i in range(30)], "doc_id long, text string")
    since = tables.made()
    assert {r["component_id"] for r in jaccard.classes(docs).collect()} == {0}
    left = [path.split("-")[-1] for path in tables._made[since:]]
    assert left and not {"prefixes", "sets", "likely"} & set(left)


def test_postings_and_signatures_do_not_stay(spark):
    """signatures, postings and candidates stayed on disk; those of containment were stored though read once."""
    sets, n = rows(spark), []
    for found in (lambda: neardup.duplicates(sets)[0], lambda: neardup.exact_jaccard(sets), lambda: neardup.containment(sets)):
        since = tables.made()
        assert found().count() > 0
        columns = [set(spark.read.parquet(path).columns) for path in tables._made[since:]]
        assert not [c for c in columns if "sig" in c or "s" in c]
        n.append(len(columns))
    assert max(n) < 8


def test_signatures_of_like_sets_in_a_row(spark):
    """What such sets have in common is hashed once, and so are the words of such texts."""
    rng, (a, b) = np.random.default_rng(3), neardup.family(40)
    base = rng.integers(0, 2**31 + 5, 200).tolist()
    ends = [(v - y) * pow(x, -1, neardup.PRIME) % neardup.PRIME for x, y in zip(a, b, strict=True) for v in (0, neardup.PRIME - 1)]
    sets = [base, base, base[9:], base + rng.integers(0, 2**28, 30).tolist(), [5], ends, ends[:1], [neardup.PRIME], *([h] for h in ends)]
    got = {r[0]: list(r[1]) for r in neardup.minhash(spark.createDataFrame(list(enumerate(sets)), "record_id long, shingles array<long>").coalesce(1), m=40).collect()}
    assert got == {i: [min((x * h + y) % neardup.PRIME for h in s) for x, y in zip(a, b, strict=True)] for i, s in enumerate(sets)}
    shared = neardup._minima
    hashed = []
    try:
        neardup._minima = lambda own, *c: hashed.append(len(own)) or shared(own, *c)
        near = [np.unique(np.array(s) % neardup.PRIME) for s in sets[1:4]]
        neardup._signatures(near, *neardup._scaled(40))
    finally:
        neardup._minima = shared
    assert sum(hashed) == len(np.unique(np.concatenate(near)))


def test_large_components_are_dealt_to_tasks(spark, monkeypatch):
    sets = rows(spark, 4, 8)
    want = {tuple(r) for r in neardup.duplicates(sets, min_agree=25)[0].collect()}
    monkeypatch.setattr(overlap, "SHARE", 2)
    assert want and {tuple(r) for r in neardup.duplicates(sets, min_agree=25)[0].collect()} == want


def test_shuffle_files_go_before_large_steps(spark, monkeypatch):
    """op10_ngram_jaccard_join: whether they had gone was left to the time since the last collection."""
    forced = []
    monkeypatch.setattr(jaccard, "sweep", lambda spark, now=False: forced.append(now))
    docs = spark.createDataFrame([(i, " ".join(f"w{j}" for j in range(40 + i % 3))) for i in range(9)], "doc_id long, text string")
    assert {r["component_id"] for r in jaccard.classes(docs).collect()} == {0} and len(forced) > 3 and all(forced)


def test_batches_of_texts_are_bounded(spark):
    """pipeline, suffix-array dedup: 10,000 texts at once, however long, took an executor's memory."""
    import pyarrow as pa

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.nbytes])], ["n"])

    docs = spark.range(0, 4000, 1, 1).selectExpr("id as doc_id", "repeat(cast(id as string), 1000) as text")
    usual = spark.conf.get(tables._BATCH)
    own = [r["n"] for r in tables.stored(docs.mapInArrow(sizes, "n long"), batch=1 << 20).collect()]
    assert len(own) > 9 and max(own) < 1 << 21 and spark.conf.get(tables._BATCH) == usual


def test_texts_are_taken_in_bounded_batches(spark, monkeypatch):
    """pipeline: the steps that get whole texts give no bound."""
    bounded = set()
    for module in (jaccard, spans):
        monkeypatch.setattr(module, "stored", lambda df, what="table", batch=None: bounded.add(what if batch else "") or tables.stored(df, what, batch))
    docs = spark.createDataFrame([(i, " ".join(f"w{j}" for j in range(60 + i % 3))) for i in range(9)], "doc_id long, text string")
    assert jaccard.classes(docs).count() == spans.report(docs).count() == 9
    assert {"prefixes", "sets", "pieces", "runs"} <= bounded


def test_pairs_of_wanted_records(spark, monkeypatch):
    """F11 w05_mae_table: all pairs of the library were made for the dates of a few sampled works."""
    sets = rows(spark, 6)
    only = sets.where("record_id % 10 = 1").select("record_id")
    for least in (25, 150):
        pairs, group = neardup.duplicates(sets, min_agree=least)
        led = {r[0] for r in group.join(only, "record_id").select("leader").collect()}
        want = {tuple(r) for r in pairs.select("a", "b", "agree").collect() if r["a"] in led or r["b"] in led}
        assert want and len(want) < pairs.count()
        for few in (neardup.WANTED, 3):
            monkeypatch.setattr(neardup, "WANTED", few)
            got = [tuple(r) for r in neardup.duplicates(sets, min_agree=least, only=only)[0].select("a", "b", "agree").collect()]
            assert len(got) == len(set(got)) and set(got) == want
        monkeypatch.undo()
    assert neardup.duplicates(sets, only=only.where("false"))[0].isEmpty()


def test_comparison_without_a_near_pair():
    """a block of pairs of which none reaches the bound ended in an error."""
    a, b = np.arange(10), np.arange(10) + 100
    found, (agree,) = neardup.agreeing(2, 3)([a, b], [a, b], np.array([0]), np.array([1]))
    assert len(found) == len(agree) == 0


def test_prefixes_are_shuffled_in_turns(spark, monkeypatch):
    """op10_ngram_jaccard_join: all shingles of all prefixes were on disk at once."""
    kept = []
    monkeypatch.setattr(jaccard, "stored", lambda df, what="table", batch=None: kept.append((what, tables.stored(df, what, batch))) or kept[-1][1])
    docs = spark.createDataFrame([(i, " ".join(f"w{j}" for j in range(40 + i % 3))) for i in range(9)], "doc_id long, text string")
    assert {r["component_id"] for r in jaccard.classes(docs).collect()} == {0}
    parts = [{r["tok"] for r in t.select("tok").distinct().collect()} for what, t in kept if what == "postings"]
    assert len(parts) == jaccard.TURNS > 1 and sum(map(len, parts)) == len(set().union(*parts)) > 0


def signature_pairs(sets, least=150):
    """What duplicates() gives, and the pairs by buckets between the same leaders."""
    pairs, group = neardup.duplicates(sets, min_agree=least)
    sigs = neardup.minhash(sets).join(group.where("record_id = leader").select("record_id").distinct(), "record_id").cache()
    want = {tuple(r) for r in neardup.verify(neardup.candidates(neardup.bands(sigs)), sigs, min_agree=least).select("a", "b", "agree").collect()}
    return sorted(tuple(r) for r in pairs.select("a", "b", "agree").collect()), sorted(want)


def test_like_signatures_are_looked_up_as_one(spark, monkeypatch):
    """every edition's items were joined with those of all its like ones."""
    rng, met, whole = np.random.default_rng(3), [], overlap.meeting
    sets = [(10 * i + j, sorted({int(x) for x in own[j * 4 :]})) for i in range(40) for own in [rng.integers(0, 2**28, 120)] for j in range(3)]
    monkeypatch.setattr(overlap, "meeting", lambda left, right, *a: met.append(left.count()) or whole(left, right, *a))
    got, want = signature_pairs(spark.createDataFrame(sets, "record_id long, shingles array<long>").coalesce(2))
    assert got == want and len(got) == 120 and sum(met) < 100


def test_frequent_items_are_counted_by_blocks(spark, monkeypatch):
    """a passage that many sets have made join rows by the square of them."""
    rng, met, whole = np.random.default_rng(5), [], overlap.meeting
    common, sets = rng.integers(0, 2**28, 60), []
    for i in range(100):
        own = rng.integers(0, 2**28, int(rng.integers(5, 120)))
        sets += [(10 * i + j, sorted({int(x) for x in [*own[j * 3 :], *common[: rng.integers(20, 60)]]})) for j in range(2)]
    rows_ = spark.createDataFrame(sets, "record_id long, shingles array<long>").repartition(4)
    rows_ = rows_.union(rows_.where("record_id % 7 = 0")).cache()
    monkeypatch.setattr(overlap, "HOT", 20)
    monkeypatch.setattr(overlap, "CLASSES", (2, 4, 8))
    monkeypatch.setattr(overlap, "BLOCK", 30)
    monkeypatch.setattr(overlap, "meeting", lambda left, right, *a: met.append(left.join(right.select("s"), "s").count()) or whole(left, right, *a))
    got, want = signature_pairs(rows_)
    assert got == want and len(got) > 1000 and sum(met) < 100_000
