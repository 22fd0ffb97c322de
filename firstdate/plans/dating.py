"""Workloads on catalogues: samples, gaps, single-record and duplicate-based dates, evidence, exclusions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import evidence, measures, metadate, neardup, sampling, textops, validate
from ..sources import catalogue as C
from ..sources.tables import stored, table
from .registry import query

MARKER = "1998-01-01"
CUTS = (365, 730, 1460)
SAMPLE = 300


def dated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metadate.early_date(metadate.rights_date(C.editions(spark, sf_dir)))


def gold(records: DataFrame) -> DataFrame:
    return records.groupBy("work_id").agg(F.min("early_date").alias("gold"))


def works(records: DataFrame) -> DataFrame:
    return records.groupBy("work_id").agg(F.min("early_date").alias("first_date"), F.min("form").alias("form"))


@query(f"with {C.EDITIONS} select date_trunc('quarter', date1)::date as bin_start, date1 > date '{MARKER}' as after_marker, count(*) as n from c1 where author = 'Brand#11' group by all")
def w01_author_dates(spark, sf_dir):
    rows = C.editions(spark, sf_dir).where("author = 'Brand#11'")
    return measures.author_dates(rows, "date1", F.lit(MARKER).cast("date"), F.trunc("date1", "quarter"))


_WORKS = f"with {C.EDITIONS}, w as (select work_id, min(early_date) as first_date, min(form) as form from dated group by work_id)"


def _drawn(extra: str, seed: str, name: str) -> str:
    return f"select work_id, first_date, form, '{name}' as sample, row_number() over (order by md5('{seed}' || work_id), work_id) as draw_rank from w {extra} qualify draw_rank <= {SAMPLE}"


@query(f"{_WORKS} {_drawn('', 'u', 'uniform')}")
def w02_uniform(spark, sf_dir):
    return sampling.uniform(works(dated(spark, sf_dir)), "work_id", SAMPLE)


@query(f"{_WORKS} {_drawn('where form = ' + chr(39) + 'ECONOMY' + chr(39), 'f', 'subset')}")
def w02_subset(spark, sf_dir):
    listed = table(spark, sf_dir, "part").where("p_type = 'ECONOMY'").select(F.col("p_partkey").alias("work_id"))
    return sampling.subset(works(dated(spark, sf_dir)), listed, "work_id", SAMPLE)


_HALF = "cast((year(first_date) * 2 + (month(first_date) - 1) // 6) as int)"
_STRATA = f"select work_id, first_date, form, {_HALF} as stratum, row_number() over (partition by {_HALF} order by md5('s' || work_id), work_id) as draw_rank, 'stratified' as sample from w qualify draw_rank <= 40"


@query(f"{_WORKS} {_STRATA}")
def w02_stratified(spark, sf_dir):
    half = (F.year("first_date") * 2 + F.floor((F.month("first_date") - 1) / 6)).cast("int")
    return sampling.by_stratum(works(dated(spark, sf_dir)), half, "work_id", 40)


def samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = stored(works(dated(spark, sf_dir)))
    half = (F.year("first_date") * 2 + F.floor((F.month("first_date") - 1) / 6)).cast("int")
    listed = table(spark, sf_dir, "part").where("p_type = 'ECONOMY'").select(F.col("p_partkey").alias("work_id"))
    parts = [sampling.uniform(w, "work_id", SAMPLE), sampling.subset(w, listed, "work_id", SAMPLE), sampling.by_stratum(w, half, "work_id", 40)]
    out = None
    for p in parts:
        p = p.select("work_id", "first_date", "sample")
        out = p if out is None else out.unionByName(p)
    return out


_SAMPLES = f"""{_WORKS}, samples as (
  select work_id, first_date, sample from ({_drawn('', 'u', 'uniform')}) union all
  select work_id, first_date, sample from ({_drawn('where form = ' + chr(39) + 'ECONOMY' + chr(39), 'f', 'subset')}) union all
  select work_id, first_date, sample from ({_STRATA}))"""


@query(f"{_SAMPLES}, s as (select *, row_number() over (partition by sample order by md5('h' || work_id), work_id) as k from samples) select sample, count(*) filter (k > 100) as n_train, count(*) filter (k <= 100) as n_test from s group by sample")
def w03_split_sizes(spark, sf_dir):
    return validate.sizes(validate.holdout(samples(spark, sf_dir), "work_id", 100))


_GAPS = f"""{_SAMPLES}, test_edition as (select work_id, rights_date from dated qualify row_number() over (partition by work_id order by record_id) = 1),
g as (select sample, work_id, abs(date_diff('day', gold, rights_date)) as d from samples join gold using (work_id) join test_edition using (work_id))"""


def _sample_gaps(spark, sf_dir) -> DataFrame:
    records = dated(spark, sf_dir)
    chosen = stored(samples(spark, sf_dir))
    # one record for each work, by partial aggregate rather than a window over all editions
    record = records.groupBy("work_id").agg(F.min_by("rights_date", "record_id").alias("rights_date"), F.min("early_date").alias("gold"))
    return chosen.join(record, "work_id").select("sample", "work_id", F.abs(F.datediff("rights_date", "gold")).alias("d"))


@query(f"{_GAPS} select sample, count(*) as n, round(avg(d), 6) as mean_abs, {', '.join(f'round(avg(case when d >= {c} then 1 else 0 end), 6) as share_{c}' for c in CUTS)} from g group by sample")
def w04_gap_table(spark, sf_dir):
    return measures.gap(_sample_gaps(spark, sf_dir), F.col("d"), ["sample"], CUTS)


_BOOT = """, numbered as (select {by} as grp, row_number() over (partition by {by} order by {key}) - 1 as i, {err} as e from {rows}),
sizes as (select grp, count(*) as n from numbered group by grp),
draws as (select grp, b, ('0x' || substr(md5(b || '|' || i), 1, 7))::bigint % n as i from numbered join sizes using (grp), range({B}) as r(b)),
means as (select grp, b, avg(e) as m from draws join numbered using (grp, i) group by grp, b),
limits as (select grp, round(quantile_cont(m, 0.025), 6) as lo, round(quantile_cont(m, 0.975), 6) as hi from means group by grp)
select grp as {by}, round(avg(e), 6) as mae, any_value(lo) as lo, any_value(hi) as hi, {B} as "B" from numbered join limits using (grp) group by grp"""


@query(_GAPS + _BOOT.format(by="sample", key="work_id", err="d", rows="g", B=1000))
def w04_gap_ci(spark, sf_dir):
    return measures.bootstrap_ci(_sample_gaps(spark, sf_dir), "d", ["sample"], "work_id")


# --- T3: five methods -----------------------------------------------------------------------------------


def library(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = C.planted_editions(spark, sf_dir).where("held")
    return rows.withColumn("rights_year", F.when(F.col("record_id") % 5 == 0, F.col("year") + 4).otherwise(F.col("year")))


def test_records(lib: DataFrame) -> DataFrame:
    return lib.groupBy("work_id").agg(F.min(F.struct(F.md5(F.col("record_id").cast("string")).alias("h"), F.col("record_id"))).alias("m")).select(F.col("m.record_id").alias("record_id"))


def _scored(lib: DataFrame, column: str) -> DataFrame:
    return lib.join(test_records(lib), "record_id", "left_semi").select("record_id", "work_id", "gold", F.col(column).alias("estimate"))


_SCORED = "select record_id, work_id, gold, {c} as estimate from {t} where record_id in (select record_id from test_records)"


@query(f"with {C.PLANTED_EDITIONS} {_SCORED.format(c='rights_year', t='lib')}")
def w05_rights(spark, sf_dir):
    return _scored(library(spark, sf_dir), "rights_year")


@query(f"with {C.PLANTED_EDITIONS} {_SCORED.format(c='year', t='lib')}")
def w05_early(spark, sf_dir):
    return _scored(library(spark, sf_dir), "year")


_META = ", meta as (select *, min(year) over (partition by left(title, 25), left(author, 25)) as dedup_year from lib)"


@query(f"with {C.PLANTED_EDITIONS}{_META} {_SCORED.format(c='dedup_year', t='meta')}")
def w05_metadata_dedup(spark, sf_dir):
    lib = library(spark, sf_dir)
    return _scored(metadate.dedup_date(lib, "year", name="dedup_year"), "dedup_year")


@query(f"""with {C.EDITIONS}, held as (select * from dated where holding_slot < 40), rep as (select * from held qualify row_number() over (partition by work_id order by record_id) = 1),
m as (select left(title, 25) as t, left(author, 25) as a, min(early_date) as d from held group by all),
x as (select rep.*, gold, d from rep join gold using (work_id) join m on left(title, 25) = t and left(author, 25) = a)
select method, count(*) as n, round(avg(abs(date_diff('day', gold, e))), 6) as mae from (select gold, 'rights' as method, rights_date as e from x union all select gold, 'early', early_date from x union all select gold, 'metadata', d from x) group by method""")
def w05_catalogue_mae(spark, sf_dir):
    """Rights, early and metadata dates of a library that holds 40 percent of all editions, in days."""
    records = dated(spark, sf_dir)
    held = sampling.holdings(records, 40)
    rep = held.groupBy("work_id").agg(F.min("record_id").alias("record_id")).select("record_id")
    met = metadate.dedup_date(held, "early_date", only=rep).join(gold(records), "work_id")
    e = F.explode(F.array(*[F.struct(F.lit(m).alias("method"), F.col(c).alias("date")) for m, c in (("rights", "rights_date"), ("early", "early_date"), ("metadata", "dedup_date"))]))
    rows = met.select("gold", e.alias("e")).select("e.method", F.abs(F.datediff("e.date", "gold")).alias("d"))
    return rows.groupBy("method").agg(F.count("*").alias("n"), F.round(F.avg("d"), 6).alias("mae"))


# trigrams by windows over unnested tokens: slices of a captured list would cost the square of its length
_TRIGRAMS = """tri as materialized (select distinct record_id, ('0x' || substr(md5(t || ' ' || u || ' ' || v), 1, 7))::bigint as h from (
    select record_id, t, lead(t, 1) over w as u, lead(t, 2) over w as v from (select record_id, unnest(tokens) as t, generate_subscripts(tokens, 1) as i from {t}) window w as (partition by record_id order by i)) where v is not null)"""
# equal texts are signed once; members and leaders are those of equal signatures
_SHINGLES = (
    """, txt as materialized (select record_id, md5(array_to_string(tokens, ' ')) as d, tokens from {t}),
uniq as materialized (select min(record_id) as record_id, any_value(tokens) as tokens from txt group by d), """
    + _TRIGRAMS.replace("{t}", "uniq")
    + """,
family as (select i, 1 + ('0x' || substr(md5('a' || i), 1, 7))::bigint as a, ('0x' || substr(md5('b' || i), 1, 7))::bigint as b from range({m}) r(i)),
sig0 as materialized (select record_id, i, min((a * h + b) % 2147483647) as v from tri, family group by record_id, i),
lead0 as materialized (select record_id, min(record_id) over (partition by g) as leader from (select record_id, md5(string_agg(v::varchar, ',' order by i)) as g from sig0 group by record_id)),
members as materialized (select txt.record_id, leader from txt join (select d, min(record_id) as u from txt group by d) using (d) join lead0 on lead0.record_id = u),
sig as materialized (select * from sig0 where record_id in (select leader from lead0)),
bucket as (select x.record_id, x.i // 2 as band, x.v as v1, y.v as v2 from sig x join sig y on x.record_id = y.record_id and y.i = x.i + 1 and x.i % 2 = 0),
cand as (select distinct l.record_id as a, r.record_id as b from bucket l join bucket r on l.band = r.band and l.v1 = r.v1 and l.v2 = r.v2 and l.record_id < r.record_id),
agreed as materialized (select c.a, c.b, count(*) as agree from cand c join sig x on x.record_id = c.a join sig y on y.record_id = c.b and x.i = y.i and x.v = y.v group by c.a, c.b),
pairs as (select * from agreed where agree >= {k})"""
)
#: Values of a signature and agreeing places of the method.
M, K = 500, 150


def pairs_of(lib: DataFrame, min_agree: int = K, only: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    return neardup.duplicates(textops.shingle_sets(lib), m=M, min_agree=min_agree, only=only)


_NEAR = """, gmin as (select leader, min(year) as m from members join lib using (record_id) group by leader),
sym as (select a as x, b as y, agree from pairs union all select b, a, agree from pairs)"""
_CONTENT = _NEAR + """, near as (select x as leader, min(m) as m from sym join gmin on y = leader group by x),
content as (select lib.*, least(year, coalesce(gmin.m, year), coalesce(near.m, year)) as content_year from lib left join members using (record_id) left join gmin using (leader) left join near using (leader))"""
_LIB = f"with {C.PLANTED_EDITIONS}" + _SHINGLES.replace("{t}", "lib").replace("{m}", str(M))


@query(f"{_LIB.replace('{k}', str(K))}{_CONTENT} {_SCORED.format(c='content_year', t='content')}")
def w05_content_dedup(spark, sf_dir):
    lib = library(spark, sf_dir)
    pairs, group = pairs_of(lib)
    return _scored(neardup.content_date(lib, pairs, "year", name="content_year", group=group), "content_year")


_COMBINED = _META + _CONTENT + ", combined as (select content.*, dedup_year, least(dedup_year, content_year) as combined_year from content join meta using (record_id))"


def combined(spark, sf_dir) -> DataFrame:
    lib = metadate.dedup_date(library(spark, sf_dir), "year", name="dedup_year")
    pairs, group = pairs_of(lib)
    lib = neardup.content_date(lib, pairs, "year", name="content_year", group=group)
    return neardup.combined_date(lib, "dedup_year", "content_year", "combined_year")


@query(f"{_LIB.replace('{k}', str(K))}{_COMBINED} {_SCORED.format(c='combined_year', t='combined')}")
def w05_combined(spark, sf_dir):
    return _scored(combined(spark, sf_dir), "combined_year")


@query(f"""{_LIB.replace('{k}', str(K)).replace('with base', 'with recursive base', 1)}, ends as (
    select min(record_id) over (partition by left(title, 25), left(author, 25)) as a, record_id as b from lib where title <> '' and author <> ''
    union select leader, record_id from members union select a, b from pairs), edge as materialized (select a, b from ends where a <> b union select b, a from ends where a <> b),
  reach(r, t) as (select record_id, record_id from lib union select reach.r, edge.b from reach join edge on edge.a = reach.t),
  graph as (select lib.record_id, lib.work_id, lib.gold, (select min(o.year) from reach join lib o on o.record_id = reach.t where reach.r = lib.record_id) as graph_year from lib where record_id in (select record_id from test_records))
  select record_id, work_id, gold, graph_year as estimate from graph""")
def w05_graph(spark, sf_dir):
    """The combined date by chains: metadata keys and near-duplicates as edges of one graph."""
    lib = library(spark, sf_dir)
    pairs, group = pairs_of(lib)
    keys = [F.left("title", F.lit(25)), F.left("author", F.lit(25))]
    return _scored(neardup.graph_date(lib, pairs, group, "year", keys, name="graph_year"), "graph_year")


#: Thresholds that are tried on training works.
GRID = [25, 50, 100, 150, 200, 250, 350, 450]
_METHODS = [("rights", "rights_year"), ("early", "year"), ("metadata", "dedup_year"), ("content", "content_year"), ("combined", "combined_year")]
#: Works of the uniform sample and of the sub-collection, works of each decade, and test works of each sample.
WORKS, PER_DECADE, TEST = 300, 20, 100
_BEST = f""", ks as (select unnest({GRID}) as k), best as materialized (select x as leader, k, min(m) as m from sym join gmin on y = leader join ks on agree >= k group by x, k),
at_k as (select lib.*, ks.k, least(year, coalesce(gmin.m, year), coalesce(best.m, year)) as content_year from lib cross join ks left join members using (record_id) left join gmin using (leader) left join best on best.leader = members.leader and best.k = ks.k)"""
_THREE = f""", works as (select work_id, any_value(gold) as gold, any_value(form) as form from lib group by work_id),
drawn as (
  (select work_id, 'uniform' as sample from works order by md5('u' || work_id), work_id limit {WORKS}) union all
  (select work_id, 'subset' from works where form = 'en' order by md5('f' || work_id), work_id limit {WORKS}) union all
  (select work_id, 'stratified' from works qualify row_number() over (partition by gold // 10 order by md5('s' || work_id), work_id) <= {PER_DECADE})),
split as materialized (select sample, work_id, row_number() over (partition by sample order by md5('h' || work_id), work_id) <= {TEST} as test from drawn),
grid as (select sample, k, work_id % 5 as fold, round(avg(abs(content_year - gold)), 6) as mae from split join at_k using (work_id) where not test group by all),
chosen as (select sample, k from (select sample, k, avg(mae) as m from grid group by sample, k) qualify row_number() over (partition by sample order by m, k desc) = 1),
tested as materialized (select sample, k, record_id, work_id, gold, rights_year, year, dedup_year, content_year, least(dedup_year, content_year) as combined_year
  from split join chosen using (sample) join at_k using (work_id, k) join (select record_id, dedup_year from meta) using (record_id) where test and record_id in (select record_id from test_records)),
errs as materialized (""" + " union all ".join(f"select sample, '{m}' as method, work_id, abs({c} - gold) as e from tested" for m, c in _METHODS) + """),
numbered as (select sample, method, e, row_number() over (partition by sample, method order by work_id) - 1 as i, count(*) over (partition by sample, method) as n from errs),
draws as (select sample, method, b, ('0x' || substr(md5(b || '|' || i), 1, 7))::bigint % n as i from numbered, range(1000) as r(b)),
means as (select sample, method, b, avg(e) as m from draws join numbered using (sample, method, i) group by all),
limits as (select sample, method, round(quantile_cont(m, 0.025), 6) as lo, round(quantile_cont(m, 0.975), 6) as hi from means group by all),
t as (select sample, method, count(*) as n, round(avg(e), 6) as mae from errs group by all)
select t.sample, t.method, t.n, t.mae, lo, hi, round((r.mae - t.mae) / r.mae, 6) as reduction, cast(k as int) as threshold
from t join limits using (sample, method) join (select sample, mae from t where method = 'rights') r on r.sample = t.sample join chosen on chosen.sample = t.sample"""


def three_samples(lib: DataFrame) -> DataFrame:
    """sample, work_id and split of a uniform, a sub-collection's and a decade-stratified sample of works."""
    works = stored(lib.groupBy("work_id").agg(F.min("gold").alias("gold"), F.min("form").alias("form")))
    listed = works.where("form = 'en'").select("work_id")
    parts = [sampling.uniform(works, "work_id", WORKS), sampling.subset(works, listed, "work_id", WORKS), sampling.by_decade(works, "gold", "work_id", PER_DECADE)]
    out = parts[0].select("work_id", "sample")
    for part in parts[1:]:
        out = out.unionByName(part.select("work_id", "sample"))
    return validate.holdout(out, "work_id", TEST)


@query(_LIB.replace("{k}", str(GRID[0])) + _META + _NEAR + _BEST + _THREE)
def w05_mae_table(spark, sf_dir):
    """Five methods on three samples: the threshold is chosen on each sample's training works in five folds, errors with intervals on its test works."""
    lib = stored(metadate.dedup_date(library(spark, sf_dir), "year", name="dedup_year"))
    chosen = stored(three_samples(lib))
    records = chosen.join(lib, "work_id")
    # only dates of the samples' records are asked for, of which there are as many whatever the library's size
    pairs, group = pairs_of(lib, GRID[0], only=records)
    at_k = stored(neardup.dates_by_threshold(records, lib, pairs, "year", GRID, group=group).withColumnRenamed("content", "content_year"))
    grid = at_k.where("split = 'train'").groupBy("sample", "k", (F.col("work_id") % 5).alias("fold")).agg(F.round(F.avg(F.abs(F.col("content_year") - F.col("gold"))), 6).alias("mae"))
    best = grid.groupBy("sample", "k").agg(F.avg("mae").alias("m")).groupBy("sample").agg(F.min(F.struct("m", (-F.col("k")).alias("k"))).alias("b")).select("sample", (-F.col("b.k")).alias("k"))
    tested = at_k.where("split = 'test'").join(best, ["sample", "k"]).join(test_records(lib), "record_id", "left_semi").withColumn("combined_year", F.least("dedup_year", "content_year"))
    e = F.explode(F.array(*[F.struct(F.lit(m).alias("method"), F.abs(F.col(c) - F.col("gold")).alias("e")) for m, c in _METHODS]))
    rows = stored(tested.select("sample", "work_id", e.alias("e")).select("sample", "work_id", "e.method", "e.e"))
    table_ = measures.bootstrap_ci(rows, "e", ["sample", "method"], "work_id").drop("B").join(rows.groupBy("sample", "method").agg(F.count("*").alias("n")), ["sample", "method"])
    out = table_.join(measures.reduction(table_, "rights", ["sample"]).select("sample", "method", "reduction"), ["sample", "method"])
    return out.join(F.broadcast(best), "sample").select("sample", "method", "n", "mae", "lo", "hi", "reduction", F.col("k").cast("int").alias("threshold"))


@query(f"{_LIB.replace('{k}', str(K))}{_COMBINED} select abs(dedup_year - gold) <= 5 as a_good, abs(content_year - gold) <= 5 as b_good, count(*) as n from combined where record_id in (select record_id from test_records) group by all")
def w26_error_overlap(spark, sf_dir):
    """Whether metadata and content dates fail on the same records."""
    rows = combined(spark, sf_dir)
    rows = rows.join(test_records(rows), "record_id", "left_semi")
    return measures.error_overlap(rows.select(*[F.abs(F.col(c) - F.col("gold")).alias(c) for c in ("dedup_year", "content_year")]), "dedup_year", "content_year", 5)


@query(_LIB.replace("{k}", str(GRID[0])) + _NEAR + _BEST + " select cast(k as int) as k, cast(work_id % 5 as int) as fold, count(*) as n, round(avg(abs(content_year - gold)), 6) as mae from at_k where work_id % 2 = 1 group by all")
def w06_threshold_grid(spark, sf_dir):
    """Error of the content date on training works, by threshold and fold, from one table of pairs."""
    lib = library(spark, sf_dir)
    pairs, group = pairs_of(lib, GRID[0])
    rows = lib.withColumn("train_gold", F.when(F.col("work_id") % 2 == 1, F.col("gold"))).withColumn("fold", (F.col("work_id") % 5).cast("int"))
    return neardup.threshold_grid(rows, pairs, "year", "train_gold", GRID, fold="fold", group=group)


# --- evidence, attribution, completeness, ablations ------------------------------------------------------

_EVIDENCE = ", ev as (select work_id, source, year(early_date)::int as year, day(early_date) = 1 as approximate from dated)"


def claims(spark, sf_dir) -> DataFrame:
    return dated(spark, sf_dir).select("work_id", "source", F.year("early_date").alias("year"), (F.dayofmonth("early_date") == 1).alias("approximate"))


@query(f"""with {C.EDITIONS}{_EVIDENCE}, c as (select work_id, year, count(*) as support, min(source) as source from ev group by all),
b as (select work_id, min({{'y': year, 's': source}}) filter (support >= 2) as b, max(year) filter (support >= 2) as latest from c group by work_id),
n as (select work_id, count(distinct source) as n_sources from ev group by work_id)
select work_id, b.y as first_year, b.s as source, n_sources, b.y < latest as moved_earlier from b join n using (work_id) where b is not null""")
def w17_resolve(spark, sf_dir):
    return evidence.resolve(claims(spark, sf_dir), min_support=2)


@query(f"with {C.EDITIONS}{_EVIDENCE} select source, count(*) as claims, count(distinct work_id) as works, round(avg(approximate::int), 6) as approximate_share from ev group by rollup (source)")
def w17_coverage(spark, sf_dir):
    return evidence.coverage(claims(spark, sf_dir))


@query(f"with {C.EDITIONS}{_EVIDENCE} select source, count(*) as claims, round(avg((year % 5 = 0)::int), 6) as share_0_5, round(avg((year % 5 = 0)::int) - 0.2, 6) as excess from ev group by source")
def w17_heaping(spark, sf_dir):
    return evidence.heaping(claims(spark, sf_dir))


@query(f"with {C.EDITIONS} select work_id, expression_id, min(early_date) as first_date from dated group by all")
def w18_translation(spark, sf_dir):
    return evidence.attribute(dated(spark, sf_dir).withColumn("date", F.col("early_date")), "translation")


@query(f"with {C.SERIALS}, p as (select work_id, needed, part, min(date) as d from c5 where part <= needed group by all) select work_id, min(d) as first_part, max(d) as first_date from p group by work_id, needed having count(*) = needed")
def w18_serial(spark, sf_dir):
    return evidence.attribute(C.serials(spark, sf_dir), "serial")


@query(f"with {C.EDITIONS} select work_id, min(early_date) as first_date from dated where is_core group by work_id")
def w18_core(spark, sf_dir):
    return evidence.attribute(dated(spark, sf_dir).withColumn("date", F.col("early_date")), "core")


_HELD = [5, 10, 40, 100]


@query(f"""with {C.EDITIONS}, p as (select unnest({_HELD}) as held), h as (select * from dated, p where holding_slot < held),
rep as (select * from h qualify row_number() over (partition by held, work_id order by record_id) = 1),
m as (select held, left(title, 25) as t, left(author, 25) as a, min(early_date) as d from h group by all)
select cast(rep.held as int) as held, count(*) as works, round(avg(abs(date_diff('day', gold, d))), 6) as mae_days, round(avg((d < gold)::int), 6) as false_merges
from rep join gold using (work_id) join m on m.held = rep.held and left(title, 25) = t and left(author, 25) = a group by rep.held""")
def w19_completeness(spark, sf_dir):
    """Metadata dates when the library holds 5 to 100 percent of all editions; all shares in one pass."""
    records = dated(spark, sf_dir)
    rows = records.withColumn("held", F.explode(F.filter(F.array(*[F.lit(h) for h in _HELD]), lambda h: F.col("holding_slot") < h)))
    key = [F.left("title", F.lit(25)).alias("t"), F.left("author", F.lit(25)).alias("a")]
    least = rows.groupBy("held", *key).agg(F.min("early_date").alias("d"))
    rep = rows.groupBy("held", "work_id").agg(F.min_by(F.struct("title", "author"), "record_id").alias("r")).select("held", "work_id", F.left("r.title", F.lit(25)).alias("t"), F.left("r.author", F.lit(25)).alias("a"))
    met = rep.join(least, ["held", "t", "a"]).join(gold(records), "work_id")
    return met.groupBy("held").agg(F.count("*").alias("works"), F.round(F.avg(F.abs(F.datediff("d", "gold"))), 6).alias("mae_days"), F.round(F.avg((F.col("d") < F.col("gold")).cast("int")), 6).alias("false_merges"))


_PREFIXES = [2, 5, 10, 15, 25, 40]


@query(f"with {C.PLANTED_EDITIONS}, p as (select unnest({_PREFIXES}) as p), m as (select *, min(year) over (partition by p, left(title, p), left(author, p)) as d, count(*) over (partition by p, left(title, p), left(author, p)) as s from lib, p) select cast(p as int) as prefix, count(*) as n, max(s) as largest_group, round(avg(abs(d - gold)), 6) as mae from m where record_id in (select record_id from test_records) group by p")
def w20_prefix_sweep(spark, sf_dir):
    """Error of the metadata date by the number of leading characters; one expand, one aggregate."""
    lib = library(spark, sf_dir)
    rows = lib.select("record_id", "work_id", "gold", "year", "title", "author", F.explode(F.array(*[F.lit(p) for p in _PREFIXES])).alias("prefix")).withColumn("t", F.left("title", F.col("prefix"))).withColumn("a", F.left("author", F.col("prefix")))
    least = rows.groupBy("prefix", "t", "a").agg(F.min("year").alias("d"), F.count("*").alias("s"))
    met = rows.join(test_records(lib), "record_id", "left_semi").join(least, ["prefix", "t", "a"])
    return met.groupBy("prefix").agg(F.count("*").alias("n"), F.max("s").alias("largest_group"), F.round(F.avg(F.abs(F.col("d") - F.col("gold"))), 6).alias("mae"))


@query(f"with {C.EDITIONS} select n, count(*) as groups from (select lower(trim(title)) as t, lower(trim(author)) as a, count(*) as n from c1 group by all) group by n")
def w20_normalised_groups(spark, sf_dir):
    """Sizes of the groups under normalised whole keys."""
    t, a = metadate.work_key(prefix=None, normalise="lower")
    return C.editions(spark, sf_dir).select(t, a).groupBy("key_title", "key_author").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("groups"))


# --- near-duplicates of documents -----------------------------------------------------------------------

_DOC_TOKENS = r"docs as (select doc_id as record_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}]+') as tokens from documents)"


def document_shingles(spark, sf_dir) -> DataFrame:
    return textops.shingle_sets(textops.tokens(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("record_id"), "text")))


# sets and their leaders, the smallest document of each set
_SETS = f"""with {_DOC_TOKENS}, {_TRIGRAMS.format(t='docs')}, digest as materialized (select record_id, md5(string_agg(h::varchar, ',' order by h)) as d, count(*) as n from tri group by record_id),
sets as materialized (select record_id, n, min(record_id) over (partition by d) as leader from digest)"""
_EXACT = f"""{_SETS}, one as (select record_id, n, h from tri join sets using (record_id) where record_id = leader),
exact as (select l.record_id as a, r.record_id as b, count(*) as inter, round(count(*) / (any_value(l.n) + any_value(r.n) - count(*)), 6) as jaccard, round(count(*) / least(any_value(l.n), any_value(r.n)), 6) as containment
  from one l join one r on l.h = r.h and l.record_id < r.record_id group by l.record_id, r.record_id)"""


def _leading(sh: DataFrame, values: str = "shingles") -> DataFrame:
    """One document of each shingle set, the smallest; empty sets lead nothing."""
    own = sh.where(F.size("shingles") > 0)
    return neardup.first_of(own, stored(neardup.members(own, values=values)))


@query(f"{_SETS} select record_id, leader from sets")
def w21_exact_members(spark, sf_dir):
    """Documents of equal sets, by the smallest of them; pairs are between leaders."""
    return neardup.members(document_shingles(spark, sf_dir).where(F.size("shingles") > 0), values="shingles")


@query(f"{_EXACT} select * from exact where jaccard >= 0.3")
def w21_exact_pairs(spark, sf_dir):
    return neardup.exact_jaccard(_leading(stored(document_shingles(spark, sf_dir))))


_MINHASH = f"with {_DOC_TOKENS}" + _SHINGLES.replace("{t}", "docs").replace("{m}", "500").replace("{k}", "150")


@query(f"{_MINHASH} select a, b, cast(agree as int) as agree, round(agree / 500, 6) as est_jaccard from pairs")
def w21_minhash_pairs(spark, sf_dir):
    """Near-duplicate documents by 500 minima, 250 buckets of two and 150 agreeing places; pairs of leaders."""
    return neardup.duplicates(document_shingles(spark, sf_dir))[0].select("a", "b", "agree", F.round("est_jaccard", 6).alias("est_jaccard"))


@query(f"{_MINHASH} select record_id, leader from members")
def w21_minhash_members(spark, sf_dir):
    """The group of equal signature of every document, by its smallest member."""
    return neardup.members(neardup.minhash(document_shingles(spark, sf_dir)))


@query(f"""{_MINHASH}, sizes as (select record_id, count(*) as n from tri group by record_id), one as (select record_id, n, h from tri join sizes using (record_id) where record_id in (select leader from members)),
exact as (select l.record_id as a, r.record_id as b from one l join one r on l.h = r.h and l.record_id < r.record_id group by l.record_id, r.record_id having round(count(*) / (any_value(l.n) + any_value(r.n) - count(*)), 6) >= 0.3),
met as (select p.a is not null as f, e.a is not null as t from pairs p full join exact e on p.a = e.a and p.b = e.b), c as (select count(*) filter (f and t) as tp, count(*) filter (f and not t) as fp, count(*) filter (t and not f) as fn from met)
select tp, fp, fn, round(tp / nullif(tp + fp, 0), 6) as precision, round(tp / nullif(tp + fn, 0), 6) as recall from c""")
def w21_pair_quality(spark, sf_dir):
    """Precision and recall of the MinHash pairs against exact similarity of 0.3 or more, between leaders of equal signatures."""
    sh = stored(document_shingles(spark, sf_dir))
    pairs, group = neardup.duplicates(sh)
    lead = sh.join(group.where("record_id = leader").select("record_id"), "record_id", "left_semi")
    return measures.pair_errors(pairs, neardup.exact_jaccard(lead))


@query(f"{_EXACT} select * from exact where containment >= 0.8")
def w21_containment(spark, sf_dir):
    return neardup.containment(_leading(stored(document_shingles(spark, sf_dir))))


@query(f"""{_EXACT}, bench as (select item_id as record_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{{L}}]+') as tokens from benchmark), {_TRIGRAMS.format(t='bench').replace('tri as', 'btri as', 1)},
bsize as (select record_id, count(*) as n from btri group by record_id),
passage as (select tri.record_id as whole, btri.record_id as part, count(*) / any_value(bsize.n) as c from btri join tri using (h) join bsize on bsize.record_id = btri.record_id group by all),
inside as (select whole, part, 'passage' as kind from passage where round(c, 6) >= 0.8),
held as (select case when x.n >= y.n then a else b end as whole, case when x.n >= y.n then b else a end as part, 'document' as kind from exact join sets x on x.record_id = a join sets y on y.record_id = b where containment >= 0.8 and jaccard < 0.5),
contained as (select whole, part::varchar as part, kind from inside union all select whole, part::varchar, kind from held),
r as (select doc_id, unnest(list_filter([case when lang is distinct from 'en' then 'non_english' end,
  case when length(regexp_replace(text, '[^\\p{{L}}]', '', 'g')) < 0.6 * length(text) or len(regexp_extract_all(text, '[\\p{{L}}]+')) < 3 then 'non_text' end, case when source is null or source = '' then 'no_author' end], lambda x: x is not null)) as reason from documents
union all select whole, 'compilation' from contained group by whole having count(*) filter (kind = 'passage') >= 1 or count(*) filter (kind = 'document') >= 2
union all select distinct part::bigint, 'abridgment' from contained where kind = 'document')
select doc_id, reason from r""")
def w16_exclusions(spark, sf_dir):
    """Reasons to leave documents out; passages and documents are found inside others by their rarest shingles.  Of equal documents the smallest stands for all."""
    docs = table(spark, sf_dir, "documents")
    sh = stored(document_shingles(spark, sf_dir))
    bench = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("record_id"), "text")
    passages = textops.shingles(textops.tokens(bench)).select("record_id", "shingles").where(F.size("shingles") > 0)
    inside = neardup.contained(passages, sh).select("whole", F.col("part").cast("string").alias("part"), F.lit("passage").alias("kind"))
    lead = stored(_leading(sh))
    sizes = lead.select("record_id", F.size("shingles").alias("n"))
    pairs = neardup.containment(lead).where("jaccard < 0.5").join(sizes.toDF("a", "na"), "a").join(sizes.toDF("b", "nb"), "b")
    held = pairs.select(F.when(F.col("na") >= F.col("nb"), F.col("a")).otherwise(F.col("b")).alias("whole"), F.when(F.col("na") >= F.col("nb"), F.col("b")).otherwise(F.col("a")).cast("string").alias("part"), F.lit("document").alias("kind"))
    out = evidence.exclusions(docs.withColumn("author", F.col("source")), contained=inside.unionByName(held))
    return out.select(F.col("doc_id").cast("long").alias("doc_id"), "reason")


@query(f"with {C.EDITIONS} select record_id, rights_date, early_date, abs(date_diff('day', early_date, rights_date)) as gap from dated order by gap desc, record_id limit 100")
def w15_disagreements(spark, sf_dir):
    from ..operators import explain

    return explain.disagreements(dated(spark, sf_dir).select("record_id", "rights_date", "early_date"), "rights_date", "early_date", "record_id", 100)


@query(f"with {C.WEB_BOOKS}, n as (select *, len(pages) as n, greatest(1, ceil(0.1 * len(pages)))::int as h, ceil(0.06 * len(pages))::int as t from c4) select page_id, title, author, lang, cast(n as int) as n_pages, cast(greatest(0, n - h - t) as int) as n_kept, greatest(0, n - h - t) = 0 as is_empty, coalesce(array_to_string(case when n - h - t > 0 then pages[h + 1 : n - t] else [] end, '|'), '') as core from n")
def w23_core_text(spark, sf_dir):
    """Web pages without their first and last blocks."""
    rows = textops.core_text(C.web_books(spark, sf_dir), min_head=1)
    return rows.withColumn("core", F.array_join("pages", "|")).drop("pages")
