"""Physical plans that the methods rely on."""

import io
from contextlib import redirect_stdout

from pyspark.sql import functions as F

from firstdate.operators import explain, metadate, sampling
from firstdate.plans import QUERIES
from firstdate.sources import catalogue
from firstdate.sources.tables import scratch, table, write_partitioned

from .conftest import DATA


def plan(df) -> str:
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_scan_reads_two_columns(spark):
    p = plan(QUERIES["o01_scan_pruned"](spark, DATA))
    assert "ReadSchema: struct<o_orderkey:bigint,o_totalprice:double>" in p


def test_filter_reaches_the_scan(spark):
    p = plan(QUERIES["o02_scan_pushdown"](spark, DATA))
    assert "GreaterThanOrEqual(l_quantity,45.0)" in p and "EqualTo(l_returnflag,R)" in p


def test_catalogue_reads_no_text(spark):
    assert "text" not in plan(metadate.early_date(catalogue.editions(spark, DATA)))


def test_small_sides_are_broadcast(spark):
    p = plan(QUERIES["o17_broadcast"](spark, DATA))
    assert p.count("BroadcastHashJoin") >= 2 and "Cartesian" not in p


def test_group_limit_before_the_shuffle(spark):
    p = plan(QUERIES["o45_topk_group"](spark, DATA))
    assert "WindowGroupLimit" in p
    df = spark.range(100).select(F.col("id").alias("doc_id"), F.lit(1).alias("term_id"), F.lit(1.0).alias("contribution"))
    assert "WindowGroupLimit" in plan(explain.top_terms(df))


def test_uniform_sample_is_a_top_k(spark):
    assert "TakeOrderedAndProject" in plan(sampling.uniform(table(spark, DATA, "part"), "p_partkey", 5).drop("draw_rank"))


def test_partition_pruning(spark):
    path = scratch(spark)
    write_partitioned(spark.range(100).select((F.col("id") % 5).alias("n"), "id"), path, ["n"], ["id"])
    assert "PartitionFilters: [isnotnull(n" in plan(spark.read.parquet(path).where("n = 2"))


def test_no_cartesian_product(spark):
    for name in ("o23_range", "o25_interval", "o24_asof", "w05_metadata_dedup", "w19_completeness"):
        assert "Cartesian" not in plan(QUERIES[name](spark, DATA)), name


def test_bucketed_join_needs_no_exchange(spark):
    from firstdate.sources.tables import write_bucketed

    spark.sql("drop table if exists sig_a")
    spark.sql("drop table if exists sig_b")
    for t in ("sig_a", "sig_b"):
        write_bucketed(spark.range(1000).withColumn("v", F.col("id") * 2), t, 4, ["id"])
    joined = spark.table("sig_a").hint("merge").join(spark.table("sig_b"), "id")
    assert "Exchange" not in plan(joined) and joined.count() == 1000
    spark.sql("drop table sig_a")
    spark.sql("drop table sig_b")


def test_gold_label_source(spark, tmp_path):
    from firstdate.sources.gold import GoldLabels

    (tmp_path / "a.tsv").write_text("# gold\n1\t1813\n2\t1719\n")
    spark.dataSource.register(GoldLabels)
    rows = spark.read.format("goldlabels").option("paths", str(tmp_path / "a.tsv")).load().orderBy("work_id").collect()
    assert [(r["work_id"], r["gold"]) for r in rows] == [(1, "1813"), (2, "1719")]


def test_broken_lines_are_kept_apart(spark, tmp_path):
    from firstdate.sources.tables import GOLD_SCHEMA, read_delimited

    (tmp_path / "g.tsv").write_text("work_id\tgold\tnote\n1\t1813-01-28\tx\nfive\t1719-04-25\ty\n")
    rows = read_delimited(spark, str(tmp_path / "g.tsv"), GOLD_SCHEMA, mode="PERMISSIVE").cache()
    assert rows.count() == 2 and rows.where("_corrupt_record is not null").count() == 1


def test_no_row_functions_and_no_nested_loops(spark):
    """Vectors come from the library, passages from an equality of shingles."""
    from firstdate.operators import neardup, ridge

    docs = spark.createDataFrame([(1, ["a", "b"])], "doc_id long, tokens array<string>")
    assert "BatchEvalPython" not in plan(ridge.vectors(docs, ["a", "b"]))
    sets = spark.range(5).select(F.col("id").alias("record_id"), F.array("id").alias("shingles"))
    for p in (plan(neardup.contained(sets, sets)), plan(QUERIES["w16_exclusions"](spark, DATA)), plan(neardup.containment(sets))):
        assert "NestedLoop" not in p and "Cartesian" not in p
