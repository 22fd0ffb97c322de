"""Workloads on text models: series over time, Naive Bayes, ridge, folds, explanation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators import bayes, explain, measures, ngrams, ridge, sampling, textops, validate
from ..sources import catalogue as C
from ..sources.tables import discard, stored, table, year_spine
from .registry import query

ALPHA, KERNEL, LAMBDA = 0.01, 11, 10.0


def corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return textops.tokens(C.dated_documents(spark, sf_dir))


_BASE = f"with {C.DATED_DOCUMENTS}, years as (select cast(unnest(range(1700, 1923)) as int) as year)"
#: Core tokens: pages of ten tokens without the first tenth and the last 6 percent of them.
_CORE = """, core as materialized (select * exclude (tokens, n, h, t), case when n - h - t > 0 then tokens[h * 10 + 1 : (n - t) * 10] else [] end as tokens
  from (select *, greatest(0, ceil(0.1::double * n))::int as h, ceil(0.06::double * n)::int as t from (select *, ceil(len(tokens) / 10)::int as n from toks)))"""
_COUNTS = _CORE + """, bag as (select doc_id, term, count(*) as tf from (select doc_id, unnest(tokens) as term from core) group by all),
voc as (select term, sum(tf) as total from bag join core using (doc_id) where not is_test group by term order by total desc, term limit 100000),
cells as (select term, epoch_year as year, sum(tf) as cnt from bag join core using (doc_id) join voc using (term) where not is_test group by all)"""

# --- series ---------------------------------------------------------------------------------------------


@query(_BASE + """, tbl as (select term, epoch_year as year, count(*) as cnt from (select epoch_year, unnest(tokens) as term from toks) group by all),
t as (select year, sum(cnt) as total from tbl group by year),
s as (select 'the' as term, year, coalesce(cnt, 0) as cnt, cast(coalesce(total, 0) as bigint) as total, case when total > 0 then coalesce(cnt, 0) / total else 0 end as rel from years left join t using (year) left join (select * from tbl where term = 'the') using (year))
select term, year, cnt, total, round(rel, 9) as rel_freq, round(avg(rel) over (order by year rows between 25 preceding and 24 following), 9) as smoothed from s""")
def w07_series_text(spark, sf_dir):
    """Yearly share of one word, raw and over 50 years."""
    tbl = ngrams.build(corpus(spark, sf_dir), n_max=1)
    out = ngrams.moving_average(ngrams.series(tbl, ["the"], year_spine(spark)), 50)
    return out.select("term", "year", "cnt", "total", F.round("rel_freq", 9).alias("rel_freq"), F.round("smoothed", 9).alias("smoothed"))


@query("""with d as (select event_type as term, ts::date as day, count(*) as cnt from events group by all), t as (select day, sum(cnt) as total from d group by day),
g as (select term, day, coalesce(cnt, 0) as cnt, cast(total as bigint) as total, coalesce(cnt, 0) / total as f from (select * from (select distinct event_type as term from events) cross join t) left join d using (term, day))
select term, day, cnt, total, round(avg(f) over (partition by term order by day rows between 2 preceding and 2 following), 9) as smoothed from g""")
def w07_series_events(spark, sf_dir):
    """Daily share of each kind of event over five days."""
    rows = table(spark, sf_dir, "events").groupBy(F.col("event_type").alias("term"), F.col("ts").cast("date").alias("day")).agg(F.count("*").alias("cnt"))
    rows = stored(rows)
    totals = rows.groupBy("day").agg(F.sum("cnt").alias("total"))
    grid = totals.crossJoin(F.broadcast(rows.select("term").distinct())).join(rows, ["term", "day"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))
    at = W.partitionBy("term").orderBy("day").rowsBetween(-2, 2)
    return grid.select("term", "day", "cnt", "total", F.round(F.avg(F.col("cnt") / F.col("total")).over(at), 9).alias("smoothed"))


@query(_BASE + """, one as (select epoch_year as year, unnest(tokens) as g from toks), two as (select epoch_year as year, unnest(list_transform(range(1, len(tokens)), lambda i: tokens[i] || ' ' || tokens[i + 1])) as g from toks),
a as (select year, count(*) filter (g = 'that') / count(*) as f from one group by year), b as (select year, count(*) filter (g = 'of the') / count(*) as f from two group by year)
select year, round(coalesce(a.f, 0), 9) as freq_1, round(coalesce(b.f, 0), 9) as freq_2, round(case when b.f > 0 then coalesce(a.f, 0) / b.f end, 6) as ratio from years left join a using (year) left join b using (year)""")
def w14_compare_terms(spark, sf_dir):
    """One word against a phrase of two, each by the total of its order."""
    tbl = ngrams.build(corpus(spark, sf_dir), n_max=2)
    return ngrams.compare(tbl, "that", "of the", year_spine(spark)).select("year", F.round("freq_1", 9).alias("freq_1"), F.round("freq_2", 9).alias("freq_2"), F.round("ratio", 6).alias("ratio"))


_GRAMS = " union all ".join(f"select {n} as n, epoch_year as year, unnest(list_transform(range(1, len(tokens) - {n} + 2), lambda i: array_to_string(tokens[i : i + {n - 1}], ' '))) as g from toks where not is_test" for n in range(1, 6))


@query(f"{_BASE}, gs as ({_GRAMS}), c as (select n, g, year, count(*) as cnt from gs group by all) select cast(n as int) as n, year, count(*) as ngrams, cast(sum(cnt) as bigint) as cnt, max(cnt) as largest from c group by n, year")
def w14_yearly_ngrams(spark, sf_dir):
    """Size of the yearly n-gram table by order and year."""
    return ngrams.sizes(corpus(spark, sf_dir).where("not is_test"))


@query(_BASE + ", one as (select min(epoch_year) as year, any_value(regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}]+')) as tokens from c2 group by md5(coalesce(text, ''))), c as (select year, unnest(tokens) as g from one), t as (select year, g, count(*) as cnt from c group by all) select 1 as n, year, count(*) as ngrams, cast(sum(cnt) as bigint) as cnt from t group by year")
def w14_deduped_counts(spark, sf_dir):
    """Yearly unigram counts when equal texts count once, in their earliest year."""
    docs = corpus(spark, sf_dir).withColumn("g", F.md5(F.coalesce("text", F.lit(""))))
    return ngrams.build(docs, n_max=1, dedupe="g").groupBy("n", "year").agg(F.count("*").alias("ngrams"), F.sum("cnt").alias("cnt"))


# --- T4: models -----------------------------------------------------------------------------------------


def core_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dated documents with the tokens of their core pages, written once."""
    rows = textops.core_tokens(corpus(spark, sf_dir), min_head=0)
    return stored(rows.select("doc_id", "author", "lang", "epoch_year", "rival_year", "is_test", "tokens"))


class Setting:
    """Training and test parts with bags, vocabulary and counts, written once for all models of a query."""

    def __init__(self, spark: SparkSession, sf_dir: str, size: int = 100_000):
        self.spark, self.docs = spark, core_corpus(spark, sf_dir)
        self.train, self.test = self.docs.where("not is_test"), self.docs.where("is_test")
        cells = stored(textops.bag(self.train, ["epoch_year"]))
        self.vocabulary = stored(textops.vocabulary(cells, size))
        self.counts = stored(cells.join(self.vocabulary, "term", "left_semi").select("term", F.col("epoch_year").alias("year"), F.col("tf").alias("cnt")))
        discard(cells)
        self.years = year_spine(spark)
        self.size = self.vocabulary.count()

    def bayes(self, *kernels: int) -> DataFrame:
        """doc_id, kernel and predicted_year of the test documents with a core, all kernels in one pass."""
        docs = self.test.where(F.size("tokens") > 0)
        return bayes.predict_dense(docs, self.counts, self.years, self.vocabulary, bayes.prior(self.train, self.years), list(kernels), ALPHA)

    def sparse(self, kernel: int, years: DataFrame | None = None, **more) -> DataFrame:
        """The same by a join of bags and cells, block by block of the documents."""
        years = years or self.years
        blocks = -(-self.test.count() // bayes.BLOCK)
        bags = textops.row_bags(self.test, "doc_id")
        return bayes.predict_merged(bags, self.counts, years, self.vocabulary, bayes.prior(self.train, years), ALPHA, kernel, blocks=blocks, **more).select("doc_id", "predicted_year")

    def terms(self) -> list[str]:
        return [r["term"] for r in self.vocabulary.orderBy("term_id").select("term").toLocalIterator()]

    def vectors(self) -> DataFrame:
        """All documents with label and features, written once."""
        return stored(ridge.vectors(self.docs, self.terms()).select("doc_id", "author", "lang", "epoch_year", "rival_year", "is_test", F.col("epoch_year").cast("double").alias("label"), "features"))

    def ridge(self, lam: float = LAMBDA) -> DataFrame:
        rows = self.vectors()
        return ridge.fit_vectors(rows.where("not is_test"), lam).transform(rows.where("is_test")).select("doc_id", F.col("prediction").alias("predicted"))


@query(_BASE + " select doc_id, round((select avg(epoch_year) from c2 where not is_test), 6) as predicted from c2 where is_test")
def w08_baseline(spark, sf_dir):
    docs = C.dated_documents(spark, sf_dir)
    return ridge.mean_baseline(docs.where("not is_test"), docs.where("is_test"), "epoch_year").select("doc_id", F.round("predicted", 6).alias("predicted"))


def _nb(kernel: int, lo: int = 1700, hi: int = 1922, extend: bool = False, background: bool = False) -> str:
    """Predicted years in SQL: extend lets windows reach beyond the label range lo..hi, background gives each word mass by its share of all counts."""
    low, high = kernel // 2, kernel - 1 - kernel // 2
    reach = f"(select year from years where year between {lo} and {hi} union select year from cells)" if extend else f"(select year from years where year between {lo} and {hi})"
    mass = f"({ALPHA} * (select count(*) from voc) * mass.f / (select sum(f) from mass))" if background else f"{ALPHA}"
    return f"""{_COUNTS}, mass as (select term, sum(cnt) as f from cells group by term),
n as (select y.year, coalesce(sum(cnt), 0) as n from {reach} y left join cells on cells.year = y.year group by y.year),
d as (select year, n + {ALPHA} * (select count(*) from voc) as d from n),
g as (select y.year, avg(1 / d) as g, count(*) as k from years y join d on d.year between y.year - {low} and y.year + {high} where y.year between {lo} and {hi} group by y.year),
e as (select cells.term, g.year, sum(cnt / d) / any_value(g.k) as e, any_value(g) as g, any_value(mass.f) as f from cells join mass using (term) join d on cells.year = d.year join g on cells.year between g.year - {low} and g.year + {high} group by cells.term, g.year),
p as (select year, ln((count(doc_id) + 1) / (select count(*) + {hi - lo + 1} from core where not is_test and epoch_year between {lo} and {hi})) as p from years left join (select doc_id, epoch_year from core where not is_test) on epoch_year = year where year between {lo} and {hi} group by year),
known as (select doc_id, term, tf from bag join voc using (term) join core using (doc_id) where is_test),
size as (select core.doc_id, coalesce(sum(tf), 0) as len from core left join known using (doc_id) where is_test and core.doc_id in (select doc_id from bag) group by core.doc_id),
s as (select doc_id, year, sum(tf * ln(1 + e / ({mass.replace('mass.f', 'e.f')} * g))) as s from known join e using (term) group by all),
t as (select doc_id, g.year, round(p + len * ln({ALPHA} * g) + coalesce(s, 0), 6) as score from size cross join g join p using (year) left join s using (doc_id, year)),
nb{kernel} as (select doc_id, year as predicted_year from t qualify row_number() over (partition by doc_id order by score desc, year) = 1)"""


@query(f"{_BASE}{_nb(1)} select * from nb1")
def w08_nb(spark, sf_dir):
    return Setting(spark, sf_dir).bayes(1).select("doc_id", "predicted_year")


@query(f"{_BASE}{_nb(KERNEL)} select * from nb{KERNEL}")
def w08_conv_nb(spark, sf_dir):
    """Seen cells broadcast, no shuffle of text."""
    return Setting(spark, sf_dir).bayes(KERNEL).select("doc_id", "predicted_year")


@query(f"{_BASE}{_nb(KERNEL)} select * from nb{KERNEL}")
def w08_conv_nb_joins(spark, sf_dir):
    """The same predictions by a join, hot terms salted by their documents."""
    return Setting(spark, sf_dir).sparse(KERNEL)


#: A label range that the counts reach beyond on both sides.
INNER = (1750, 1900)


@query(f"{_BASE}{_nb(KERNEL, *INNER, extend=True)} select * from nb{KERNEL}")
def w08_conv_nb_extend(spark, sf_dir):
    """Windows at the ends of the label range use the counts of years beyond it."""
    return Setting(spark, sf_dir).sparse(KERNEL, year_spine(spark, *INNER), edge="extend")


@query(f"{_BASE}{_nb(KERNEL, background=True)} select * from nb{KERNEL}")
def w08_nb_background(spark, sf_dir):
    """Unseen words have mass by their share of all counts."""
    return Setting(spark, sf_dir).sparse(KERNEL, smoothing="background")


@query()
def w08_ridge(spark, sf_dir):
    return Setting(spark, sf_dir).ridge().select("doc_id", F.round("predicted", 3).alias("predicted"))


#: Kernels and penalties that are tried on training documents, in two author-disjoint folds.
GRID_K = [1, 5, 11, 21]
GRID_LAMBDA = [1.0, 10.0, 100.0]
TEST, PER_DECADE = 100, 25
_FOLD = "cast(('0x' || substr(md5(author), 1, 7))::bigint % 2 as int)"


def fold_column():
    return F.pmod(F.conv(F.substring(F.md5("author"), 1, 7), 16, 10).cast("long"), F.lit(2)).cast("int")


class Trial:
    """Training sets by sample with their folds, and what is learned from them.

    ``train`` has sample, doc_id, author, epoch_year, fold and tokens, ``test`` the same but fold.  Counts by
    sample, fold, term and year are made once: a fold's model takes the other folds' counts, the final one all.
    """

    def __init__(self, train: DataFrame, test: DataFrame | None = None):
        self.spark, self.train, self.test = train.sparkSession, stored(train), test and stored(test)
        counts = self.train.select("sample", "fold", F.col("epoch_year").alias("year"), F.explode("tokens").alias("term")).groupBy("sample", "fold", "term", "year").agg(F.count("*").alias("cnt"))
        self.counts, self.years = stored(counts), year_spine(self.spark)

    def of(self, sample: str):
        """(vocabulary, counts within it) of one training set."""
        own = self.counts.where(F.col("sample") == sample)
        vocabulary = stored(textops.vocabulary(own.select("term", F.col("cnt").alias("tf"))))
        return vocabulary, stored(own.join(vocabulary, "term", "left_semi"))

    def kernel_errors(self, sample: str) -> DataFrame:
        """k, fold, n and mae of models of the other fold."""
        vocabulary, counts = self.of(sample)
        train, out = self.train.where(F.col("sample") == sample), None
        for fold in (0, 1):
            own, held = train.where(F.col("fold") != fold), train.where((F.col("fold") == fold) & (F.size("tokens") > 0))
            cells = counts.where(F.col("fold") != fold).groupBy("term", "year").agg(F.sum("cnt").alias("cnt"))
            p = bayes.predict_dense(held, cells, self.years, vocabulary, bayes.prior(own, self.years), GRID_K, ALPHA)
            e = p.join(held.select("doc_id", "epoch_year"), "doc_id").groupBy(F.col("kernel").alias("k")).agg(F.count("*").alias("n"), F.round(F.avg(F.abs(F.col("predicted_year") - F.col("epoch_year"))), 6).alias("mae")).withColumn("fold", F.lit(fold))
            out = e if out is None else out.unionByName(e)
        return stored(out)

    def bayes(self, sample: str, kernels: list[int]) -> DataFrame:
        vocabulary, counts = self.of(sample)
        cells = counts.groupBy("term", "year").agg(F.sum("cnt").alias("cnt"))
        train, test = (d.where(F.col("sample") == sample) for d in (self.train, self.test))
        return bayes.predict_dense(test, cells, self.years, vocabulary, bayes.prior(train, self.years), kernels, ALPHA).join(test.select("doc_id", "epoch_year"), "doc_id")

    def vectors(self, sample: str) -> tuple[DataFrame, DataFrame | None]:
        terms = [r["term"] for r in self.of(sample)[0].orderBy("term_id").select("term").toLocalIterator()]
        make = lambda d: d and stored(ridge.vectors(d.where(F.col("sample") == sample), terms).withColumn("label", F.col("epoch_year").cast("double")).drop("tokens"))
        return make(self.train), make(self.test)

    def lambda_errors(self, rows: DataFrame) -> DataFrame:
        """lam, fold, n and mae of models of the other fold."""
        out = None
        for fold in (0, 1):
            own, held = rows.where(F.col("fold") != fold), rows.where(F.col("fold") == fold)
            for lam in GRID_LAMBDA:
                p = ridge.fit_vectors(own, lam, 100, 1e-8).transform(held)
                e = p.agg(F.count("*").alias("n"), F.round(F.avg(F.abs(F.col("prediction") - F.col("label"))), 4).alias("mae")).select(F.lit(lam).alias("lam"), F.lit(fold).alias("fold"), "n", "mae")
                out = e if out is None else out.unionByName(e)
        return stored(out)


def one_set(spark, sf_dir) -> Trial:
    """All documents of training authors as one set."""
    train = core_corpus(spark, sf_dir).where("not is_test").withColumn("sample", F.lit("all")).withColumn("fold", fold_column())
    return Trial(train.select("sample", "doc_id", "author", "epoch_year", "fold", "tokens"))


def three_sets(spark, sf_dir) -> Trial:
    """A uniform, a one-language and a decade-stratified set; test documents of each, and training ones whose authors wrote none of these."""
    docs = core_corpus(spark, sf_dir).where(F.size("tokens") > 0)
    cols = ["sample", "doc_id", "author", "epoch_year", "is_test", "tokens"]
    parts = [docs.withColumn("sample", F.lit("uniform")), docs.where("lang = 'en'").withColumn("sample", F.lit("subset")), sampling.by_decade(docs, "epoch_year", "doc_id", PER_DECADE, lo=1700)]
    train = test = None
    for part in parts:
        part = part.select(*cols)
        drawn = sampling.uniform(part.where("is_test").drop("sample"), "doc_id", TEST, "h").drop("draw_rank", "sample").withColumn("sample", F.lit(None).cast("string"))
        held = drawn.drop("sample").join(part.select("doc_id", "sample"), "doc_id").select(*cols)
        rest = validate.exclude_authors(part, held).select(*cols)
        train, test = (rest, held) if train is None else (train.unionByName(rest), test.unionByName(held))
    return Trial(train.withColumn("fold", fold_column()).drop("is_test"), test.drop("is_test"))


#: Models of each training set: f = 0 and 1 leave a fold out and predict it, f = 2 takes all and predicts the test documents.
_TRIAL = f"""counted as materialized (select sample, fold, term, year, count(*) as cnt from (select sample, fold, epoch_year as year, unnest(tokens) as term from trn) group by all),
voc as materialized (select sample, term from (select sample, term, sum(cnt) as total from counted group by all) qualify row_number() over (partition by sample order by total desc, term) <= 100000),
vsize as (select sample, count(*) as size from voc group by sample),
fs as (select unnest([0, 1, 2]) as f), ks as (select unnest({GRID_K}) as k),
mc as materialized (select sample, f, term, year, sum(cnt) as cnt from counted join voc using (sample, term) join fs on fold <> f group by all),
md as (select sample, f, y.year, coalesce(n, 0) + {ALPHA} * size as d from vsize cross join fs cross join years y left join (select sample, f, year, sum(cnt) as n from mc group by all) using (sample, f, year)),
mg as materialized (select sample, f, k, y.year, avg(1 / d) as g, count(*) as m from md join ks on true join years y on md.year between y.year - k // 2 and y.year + k - 1 - k // 2 group by all),
me as materialized (select mc.sample, mc.f, mg.k, term, mg.year, sum(cnt / d) / any_value(m) as e, any_value(g) as g from mc join md using (sample, f, year) join mg on mg.sample = mc.sample and mg.f = mc.f and mc.year between mg.year - k // 2 and mg.year + k - 1 - k // 2 group by all),
prior as (select sample, f, y.year, ln((coalesce(c, 0) + 1) / (total + 223)) as p from (select distinct sample, f, count(*) over (partition by sample, f) as total from trn join fs on fold <> f) cross join years y left join (select sample, f, epoch_year as year, count(*) as c from trn join fs on fold <> f group by all) using (sample, f, year)),
ev as materialized (select sample, fold as f, doc_id, epoch_year, tokens from trn where len(tokens) > 0 union all select sample, 2, doc_id, epoch_year, tokens from tst),
known as materialized (select sample, f, doc_id, term, count(*) as tf from (select sample, f, doc_id, unnest(tokens) as term from ev) join voc using (sample, term) group by all),
lens as (select ev.sample, ev.f, ev.doc_id, coalesce(sum(tf), 0) as len from ev left join known using (sample, f, doc_id) group by all),
s as (select sample, f, k, doc_id, year, sum(tf * ln(1 + e / ({ALPHA} * g))) as s from known join me using (sample, f, term) group by all),
sc as (select sample, f, mg.k, doc_id, year, round(p + len * ln({ALPHA} * g) + coalesce(s, 0), 6) as score from lens join mg using (sample, f) join prior using (sample, f, year) left join s using (sample, f, k, doc_id, year)),
pred as materialized (select sample, f, k, doc_id, arg_max(year, (score, -year)) as y from sc group by all),
grid as (select sample, k, f as fold, count(*) as n, round(avg(abs(y - epoch_year)), 6) as mae from pred join ev using (sample, f, doc_id) where f < 2 group by all)"""
_ONE_SET = f", trn as materialized (select 'all' as sample, doc_id, epoch_year, {_FOLD} as fold, tokens from core where not is_test), tst as (select 'all' as sample, doc_id, epoch_year, tokens from core where false), "
_THREE_SETS = f""", full_core as (select core.*, lang from core join documents using (doc_id) where len(tokens) > 0),
smp as materialized (select 'uniform' as sample, * from full_core union all select 'subset', * from full_core where lang = 'en'
  union all select 'stratified', * from full_core where epoch_year between 1700 and 1922 qualify row_number() over (partition by epoch_year // 10 order by md5('s' || doc_id), doc_id) <= {PER_DECADE}),
tst as materialized (select sample, doc_id, author, epoch_year, tokens from smp where is_test qualify row_number() over (partition by sample order by md5('h' || doc_id), doc_id) <= {TEST}),
trn as materialized (select sample, doc_id, epoch_year, {_FOLD} as fold, tokens from smp where (sample, left(author, 25)) not in (select sample, left(author, 25) from tst)), """


@query(f"{_BASE}{_CORE}{_ONE_SET}{_TRIAL} select cast(k as int) as k, cast(fold as int) as fold, n, mae from grid")
def w09_kernel_grid(spark, sf_dir):
    """Training error by width of the kernel, in two author-disjoint folds."""
    return one_set(spark, sf_dir).kernel_errors("all").select("k", "fold", "n", "mae")


@query()
def w10_lambda_grid(spark, sf_dir):
    """Training error by penalty, in two author-disjoint folds."""
    t = one_set(spark, sf_dir)
    return t.lambda_errors(t.vectors("all")[0])


SAMPLES = ["uniform", "subset", "stratified"]


@query(f"""{_BASE}{_CORE}{_THREE_SETS}{_TRIAL}, kept as (select sample, k from (select sample, k, avg(mae) as m from grid group by all) qualify row_number() over (partition by sample order by m, k) = 1),
errs as materialized (select sample, 'mean' as method, 0 as k, doc_id, abs((select avg(epoch_year) from trn where trn.sample = tst.sample) - epoch_year) as e from tst
  union all select sample, 'nb', 1, doc_id, abs(y - epoch_year) from pred join tst using (sample, doc_id) where f = 2 and k = 1
  union all select sample, 'conv_nb', k, doc_id, abs(y - epoch_year) from pred join kept using (sample, k) join tst using (sample, doc_id) where f = 2),
numbered as (select sample, method, e, row_number() over (partition by sample, method order by doc_id) - 1 as i, count(*) over (partition by sample, method) as n from errs),
draws as (select sample, method, b, ('0x' || substr(md5(b || '|' || i), 1, 7))::bigint % n as i from numbered, range(1000) as r(b)),
means as (select sample, method, b, avg(e) as m from draws join numbered using (sample, method, i) group by all),
limits as (select sample, method, round(quantile_cont(m, 0.025), 6) as lo, round(quantile_cont(m, 0.975), 6) as hi from means group by all),
sized as (select sample, count(*) as n_train from trn group by sample)
select sample, method, cast(any_value(k) as double) as parameter, any_value(n_train) as n_train, count(*) as n, round(avg(e), 6) as mae, any_value(lo) as lo, any_value(hi) as hi from errs join limits using (sample, method) join sized using (sample) group by all""")
def w08_table(spark, sf_dir):
    """Mean, Naive Bayes and averaged Naive Bayes by training set; the kernel is chosen on training documents, intervals are of the test documents."""
    t, found = three_sets(spark, sf_dir), None
    for sample in SAMPLES:
        k = int(validate.tune(t.kernel_errors(sample), "k"))
        rows = stored(t.bayes(sample, sorted({1, k})))
        mean = t.train.where(F.col("sample") == sample).agg(F.avg("epoch_year").alias("predicted"))
        base = t.test.where(F.col("sample") == sample).crossJoin(F.broadcast(mean)).select("doc_id", "epoch_year", "predicted", F.lit("mean").alias("method"), F.lit(0.0).alias("parameter"))
        for name, kernel in (("nb", 1), ("conv_nb", k)):
            base = base.unionByName(rows.where(F.col("kernel") == kernel).select("doc_id", "epoch_year", F.col("predicted_year").cast("double").alias("predicted"), F.lit(name).alias("method"), F.lit(float(kernel)).alias("parameter")))
        base = base.withColumn("sample", F.lit(sample))
        found = base if found is None else found.unionByName(base)
    return _with_intervals(t, found)


def _with_intervals(t: Trial, found: DataFrame) -> DataFrame:
    rows = stored(found.withColumn("err", F.abs(F.col("predicted") - F.col("epoch_year"))))
    sizes = rows.groupBy("sample", "method", "parameter").agg(F.count("*").alias("n")).join(t.train.groupBy("sample").agg(F.count("*").alias("n_train")), "sample")
    return measures.bootstrap_ci(rows, "err", ["sample", "method"], "doc_id").drop("B").join(sizes, ["sample", "method"]).select("sample", "method", "parameter", "n_train", "n", "mae", "lo", "hi")


@query()
def w08_table_ridge(spark, sf_dir):
    """Ridge by training set; the penalty is chosen on training documents."""
    t, found = three_sets(spark, sf_dir), None
    for sample in SAMPLES:
        train, test = t.vectors(sample)
        lam = float(validate.tune(t.lambda_errors(train), "lam"))
        p = ridge.fit_vectors(train, lam).transform(test).select("doc_id", "epoch_year", F.round("prediction", 3).alias("predicted"), F.lit("ridge").alias("method"), F.lit(lam).alias("parameter"), F.lit(sample).alias("sample"))
        found = p if found is None else found.unionByName(p)
    return _with_intervals(t, found)


@query("with t as (select doc_id, source as author, substr(md5('u' || doc_id), 1, 1) in ('0', '1') as is_test from documents), a as (select distinct left(author, 25) as a from t where is_test and author in ('src1', 'src2', 'src3')) select count(*) as before, count(*) filter (left(author, 25) not in (select a from a)) as after from t where not is_test")
def w11_exclude_authors(spark, sf_dir):
    """Size of a training set before and after the test authors leave it."""
    docs = table(spark, sf_dir, "documents").select("doc_id", F.col("source").alias("author"), F.substring(F.md5(F.concat(F.lit("u"), F.col("doc_id").cast("string"))), 1, 1).isin("0", "1").alias("t"))
    train, test = docs.where("not t"), docs.where("t and author in ('src1', 'src2', 'src3')")
    return train.agg(F.count("*").alias("before")).crossJoin(validate.exclude_authors(train, test).agg(F.count("*").alias("after")))


# --- analysis -------------------------------------------------------------------------------------------


@query(_BASE + " select doc_id, author, cast(('0x' || substr(md5(left(author, 25)), 1, 7))::bigint % 10 as int) as fold from c2")
def w12_folds(spark, sf_dir):
    return validate.author_folds(C.dated_documents(spark, sf_dir)).select("doc_id", "author", "fold")


def listed_books(spark, sf_dir, docs: DataFrame) -> DataFrame:
    """Books of an external list, that of labels of good quality, in English and set after 1700."""
    listed = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return sampling.select_listed(docs, listed, "doc_id")


@query()
def w12_closer(spark, sf_dir):
    """Author-disjoint predictions of listed English books, in ten folds, against composition and narrated year."""
    rows = stored(validate.author_folds(Setting(spark, sf_dir).vectors(), balance="greedy"))
    p = validate.cross_predict(rows, 10, lambda train, test: ridge.fit_vectors(train, LAMBDA, 100, 1e-8).transform(test).select("doc_id", F.col("prediction").alias("predicted")))
    met = explain.closer_to(listed_books(spark, sf_dir, rows).join(p.drop("fold"), "doc_id"), "predicted", "epoch_year", "rival_year")
    return met.groupBy("nearer").agg(F.count("*").alias("n"), F.round(F.avg("gap_composition"), 3).alias("mean_gap_composition"), F.round(F.avg("gap_narrative"), 3).alias("mean_gap_narrative"))


@query()
def w13_fitted(spark, sf_dir):
    """Fewest words whose removal carries the fitted ridge's prediction of a listed book to its rival year, with the words, strongest first."""
    s = Setting(spark, sf_dir)
    rows = s.vectors()
    model = ridge.fit_vectors(rows.where("not is_test"), LAMBDA)
    beta, _ = ridge.coefficients(spark, model)
    books = stored(listed_books(spark, sf_dir, model.transform(rows)).select("doc_id", F.col("prediction").alias("predicted"), F.col("rival_year").cast("double").alias("target")))
    words = s.docs.join(books.select("doc_id"), "doc_id").select("doc_id", F.explode(F.array_distinct("tokens")).alias("term")).join(s.vocabulary.select("term", "term_id"), "term")
    con = stored(explain.contributions(words.select("doc_id", "term_id"), beta))
    out = explain.counterfactual(con, books)
    named = out.select("doc_id", F.explode("removed").alias("r")).select("doc_id", "r.k", "r.term_id").join(s.vocabulary.select("term_id", "term"), "term_id").groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "term"))), lambda x: x["term"]).alias("words"))
    return out.drop("removed").join(named, "doc_id", "left").join(books, "doc_id").withColumn("words", F.coalesce("words", F.array().cast("array<string>")))


#: Coefficients for explanation workloads: integers made from md5 of the term, in quarters of a year.
_BETA = "(('0x' || substr(md5(term), 1, 7))::bigint % 41 - 20) / 4.0"


def _planted_beta(s_bags: DataFrame) -> tuple[DataFrame, DataFrame]:
    terms = s_bags.select("term").distinct().withColumn("term_id", textops.small_hash(F.col("term")).cast("int"))
    terms = terms.groupBy("term_id").agg(F.min("term").alias("term"))
    return terms, terms.select("term_id", ((textops.small_hash(F.col("term")) % 41 - 20) / 4.0).alias("beta"))


_EXPLAIN = _BASE + f""", bag as (select distinct doc_id, unnest(tokens) as term from toks), ids as (select cast(('0x' || substr(md5(term), 1, 7))::bigint as int) as term_id, min(term) as term from bag group by 1),
con as (select doc_id, term_id, 1.0::double as x, {_BETA} as beta from bag join ids using (term)),
pred as (select c2.doc_id, 1800.0 + coalesce(sum(beta), 0) as predicted, any_value(rival_year)::double as target from c2 left join con using (doc_id) group by c2.doc_id),
u as (select con.doc_id, term_id, case when target < predicted then beta else -beta end as s, abs(predicted - target) as need from con join pred using (doc_id)),
r as (select *, row_number() over w as k, sum(s) over (partition by doc_id order by s desc, term_id rows unbounded preceding) as run from u where s > 0 window w as (partition by doc_id order by s desc, term_id)),
used as (select doc_id, count(*) as k, max(run) as shift from r where run - s < need group by doc_id),
nf as (select doc_id, count(*) as n_features from con group by doc_id)"""


def _explained(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    docs = stored(corpus(spark, sf_dir).select("doc_id", "rival_year", "tokens"))
    bags = docs.select("doc_id", F.explode(F.array_distinct("tokens")).alias("term"))
    terms, beta = _planted_beta(bags)
    con = stored(explain.contributions(bags.join(terms, "term").select("doc_id", "term_id"), beta))
    pred = docs.join(con.groupBy("doc_id").agg(F.sum("contribution").alias("s")), "doc_id", "left").select("doc_id", (F.lit(1800.0) + F.coalesce("s", F.lit(0.0))).alias("predicted"), F.col("rival_year").cast("double").alias("target"))
    return con, pred


@query(_EXPLAIN + """ select pred.doc_id, case when coalesce(shift, 0) >= abs(predicted - target) then case when predicted = target then 0 else coalesce(k, 0) end end as n_removed, coalesce(n_features, 0) as n_features,
  round(case when coalesce(shift, 0) >= abs(predicted - target) then case when predicted = target then 0 else coalesce(k, 0) end / n_features end, 6) as share,
  case when predicted = target then predicted when target < predicted then predicted - coalesce(shift, 0) else predicted + coalesce(shift, 0) end as new_prediction, coalesce(shift, 0) >= abs(predicted - target) as reached
  from pred left join used using (doc_id) left join nf using (doc_id)""")
def w13_counterfactual(spark, sf_dir):
    """Fewest words whose removal carries each prediction to the rival year."""
    con, pred = _explained(spark, sf_dir)
    return explain.counterfactual(con, pred).drop("removed").withColumn("share", F.round("share", 6))


@query(_EXPLAIN + " select doc_id, term_id, x, beta, beta as contribution, row_number() over (partition by doc_id order by abs(beta) desc, term_id) as rank from con qualify rank <= 10")
def w13_top_terms(spark, sf_dir):
    con, _ = _explained(spark, sf_dir)
    return explain.top_terms(con)


@query(f"""with t as (select doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{{L}}]+') as tokens from documents join labels using (doc_id)), bag as (select distinct doc_id, unnest(tokens) as term from t),
ids as (select cast(('0x' || substr(md5(term), 1, 7))::bigint as int) as term_id, min(term) as term from bag group by 1), con as (select doc_id, term_id, {_BETA} as beta from bag join ids using (term)),
pred as (select doc_id, coalesce(sum(beta), 0) + 0.125 as score from t left join con using (doc_id) group by doc_id),
r as (select con.doc_id, case when score > 0 then beta else -beta end as s, abs(score) as need, sum(case when score > 0 then beta else -beta end) over (partition by con.doc_id order by case when score > 0 then beta else -beta end desc, term_id rows unbounded preceding) as run from con join pred using (doc_id) where case when score > 0 then beta else -beta end > 0),
used as (select doc_id, count(*) as k, max(run) as shift from r where run - s < need group by doc_id)
select pred.doc_id, case when coalesce(shift, 0) >= abs(score) then coalesce(k, 0) end as n_removed, coalesce(shift, 0) >= abs(score) as reached from pred left join used using (doc_id)""")
def w22_flip_label(spark, sf_dir):
    """Fewest words whose removal carries a linear score of labelled documents to its boundary."""
    docs = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id")
    rows = stored(textops.tokens(docs).select("doc_id", "tokens"))
    bags = rows.select("doc_id", F.explode(F.array_distinct("tokens")).alias("term"))
    terms, beta = _planted_beta(bags)
    con = stored(explain.contributions(bags.join(terms, "term").select("doc_id", "term_id"), beta))
    score = rows.select("doc_id").join(con.groupBy("doc_id").agg(F.sum("contribution").alias("s")), "doc_id", "left").select("doc_id", (F.coalesce("s", F.lit(0.0)) + 0.125).alias("score"))
    return explain.flip_label(con, score).select("doc_id", "n_removed", "reached")


@query(f"{_BASE}{_nb(1)} select cast(floor(abs(predicted_year - epoch_year) / 10) * 10 as int) as distance_from, count(*) as n from nb1 join core using (doc_id) group by 1")
def w16_confusion(spark, sf_dir):
    """How far wrong years of Naive Bayes, to which years are labels without order, lie."""
    s = Setting(spark, sf_dir)
    return measures.confusion_by_distance(s.bayes(1).join(s.test.select("doc_id", "epoch_year"), "doc_id"), "predicted_year", "epoch_year")


@query(f"{_BASE}{_nb(KERNEL)} select abs(predicted_year - core.epoch_year) <= 25 as a_good, abs(rival_year - core.epoch_year) <= 25 as b_good, count(*) as n from nb{KERNEL} join core using (doc_id) join c2 using (doc_id) group by all")
def w26_text_and_record(spark, sf_dir):
    """Whether dates from the text and from the record fail on the same documents."""
    s = Setting(spark, sf_dir)
    met = s.bayes(KERNEL).join(s.test, "doc_id").select(F.abs(F.col("predicted_year") - F.col("epoch_year")).alias("text"), F.abs(F.col("rival_year") - F.col("epoch_year")).alias("record"))
    return measures.error_overlap(met, "text", "record", 25)


@query(_BASE + " select author, epoch_year, cast(sum(len(list_filter(tokens, lambda w: w = 'the'))) as bigint) as cnt, cast(sum(len(tokens)) as bigint) as total from toks group by cube (author, epoch_year)")
def w25_cohort_usage(spark, sf_dir):
    """Use of a word by author and year of composition."""
    return explain.cohort_usage(corpus(spark, sf_dir), "the", "author", "epoch_year")


@query()
def w24_dense_ridge(spark, sf_dir):
    """Ridge on given vectors: error of predicting their label."""
    rows = table(spark, sf_dir, "embeddings")
    beta, free = ridge.dense_fit(rows, "embedding", "label", 1.0)
    weights = F.array(*[F.lit(float(b)) for b in beta])
    p = F.aggregate(F.zip_with("embedding", weights, lambda a, b: a.cast("double") * b), F.lit(float(free)), lambda acc, x: acc + x)
    return rows.select("vec_id", "label", F.round(p, 6).alias("predicted"))
