"""Mixing sources to target weights over a domain-language-source tree, in DataFrame functions only.

The token budget goes down the tree by integer weights.  Among siblings it is filled like water: nobody gets
more than its subtree can give (its tokens times the epochs allowed), and what one cannot use goes to its
siblings in proportion to their weights, to the level above only what all of them cannot use.  A leaf's budget
is read as whole seeded epochs and, in one more epoch, the longest prefix of its documents in seeded order whose
tokens fit.  What a leaf's prefix leaves over, since its next document does not fit, goes on to the next leaf: to the
sources of the same language, then to the next language of the domain.  So every domain that has documents left ends
within one document of its budget.

The prefix needs no sort of a whole leaf: the order's keys are cut into buckets of about BUCKET_DOCS documents, bucket
sums give the few buckets where the budget can end, and only these are sorted, each by itself.  The result is one key
for each leaf, so documents are chosen by a comparison in their row.

Defined results: null or empty text has no tokens and is taken along within its place of the order; a null
domain, language or source is a node of its own named `none`; rows of equal key and tokens (repeated rows) stand or fall
together; no documents give no rows; a budget beyond what the tree can give yields all epochs.  The tree, one row for each
leaf, is handled as metadata: the leaves of a domain pass one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.tables import stored

BUCKET_DOCS = 4096
LEVELS = ["domain", "lang", "source"]
#: Bits of the order's keys, from md5.
KEY_BITS = 60


def count_words(text: Column) -> Column:
    """Words `[^\x20\x09-\x0D]+` of a text; only the first and the last part of a split can be empty."""

    def real(parts: Column) -> Column:
        last = F.size(parts) - 1
        return (last + 1 - (F.get(parts, F.lit(0)) == "").cast("int") - ((last > 0) & (F.get(parts, last) == "")).cast("int")).cast("long")

    return F.get(F.transform(F.array(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+")), real), F.lit(0))


def _weight(name: str, weights: dict[str, int], default: int) -> Column:
    w = F.lit(default)
    for k, v in weights.items():
        w = F.when(F.col(name) == k, v).otherwise(w)
    return w.cast("decimal(38,0)")


def budgets(leaves: DataFrame, budget: Column | int, weights: dict[str, dict[str, int]], default: int, epochs: int) -> DataFrame:
    """domain, lang, source, tokens, n_docs and quota of every leaf; ``leaves`` has the first five."""
    node = leaves.withColumn("capacity", (F.col("tokens") * epochs).cast("decimal(38,0)"))
    share = node.select(*LEVELS, "tokens", "n_docs", "capacity").crossJoin(F.broadcast(node.agg(F.sum("tokens").alias("all_tokens")))).withColumn("given", F.expr(budget) if isinstance(budget, str) else F.lit(budget)).withColumn("given", F.col("given").cast("decimal(38,0)")).drop("all_tokens")
    for depth, level in enumerate(LEVELS):
        above, here = LEVELS[:depth], LEVELS[: depth + 1]
        sub = share.groupBy(*here, "given").agg(F.sum("capacity").cast("decimal(38,0)").alias("cap")).withColumn("w", _weight(level, weights.get(level, {}), default))
        up = W.partitionBy(*above, "given").orderBy((F.col("cap").cast("double") / F.col("w").cast("double")), level)
        sub = sub.withColumn("before", F.coalesce(F.sum("cap").over(up.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).cast("decimal(38,0)"))
        sub = sub.withColumn("rest", F.sum("w").over(up.rowsBetween(0, W.unboundedFollowing)).cast("decimal(38,0)"))
        sub = sub.withColumn("full", F.expr("cap * rest <= w * (given - before)"))
        group = W.partitionBy(*above, "given")
        sub = sub.withColumn("used", F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(group), F.lit(0)).cast("decimal(38,0)"))
        sub = sub.withColumn("open", F.coalesce(F.sum(F.when(~F.col("full"), F.col("w"))).over(group), F.lit(1)).cast("decimal(38,0)"))
        sub = sub.withColumn("next", F.when(F.col("full"), F.col("cap")).otherwise(F.expr("cast((given - used) * w div open as decimal(38,0))")))
        share = share.join(sub.select(*here, "next"), here).drop("given").withColumnRenamed("next", "given")
    return share.select(*LEVELS, "tokens", "n_docs", F.col("given").cast("long").alias("quota"))


def _order_key(seed: int, epoch: Column, key: Column) -> Column:
    text = F.concat_ws("|", F.lit(str(seed)), epoch.cast("string"), F.coalesce(key.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(text), 1, KEY_BITS // 4), 16, 10).cast("long")


def _allowed(plan: DataFrame, border: DataFrame) -> DataFrame:
    """plan with ``allow``, the tokens of each leaf's prefix; what one leaf leaves over goes on to the next of its domain.

    ``border`` has the running token sums that can be chosen: the last one within the leaf's own budget, and those beyond
    it by no more than the longest text.  A leaf leaves less than its next text, so no more than that is ever carried on.
    """
    steps = border.groupBy(*LEVELS).agg(F.array_sort(F.collect_set("upto")).alias("steps"))
    leaf = plan.join(steps, LEVELS, "left").withColumn("steps", F.when(F.col("open"), F.coalesce("steps", F.array().cast("array<bigint>"))).otherwise(F.array().cast("array<bigint>")))
    row = F.struct(*[F.col(c) for c in LEVELS[1:]], "left", "steps")

    def step(acc: Column, x: Column) -> Column:
        have = x["left"] + acc["carry"]
        got = F.coalesce(F.array_max(F.filter(x["steps"], lambda s: s <= have)), F.lit(0).cast("long"))
        done = F.struct(*[x[c].alias(c) for c in LEVELS[1:]], got.alias("allow"))
        return F.struct((have - got).alias("carry"), F.concat(acc["done"], F.array(done)).alias("done"))

    start = F.struct(F.lit(0).cast("long").alias("carry"), F.array().cast(f"array<struct<{LEVELS[1]}:string,{LEVELS[2]}:string,allow:bigint>>").alias("done"))
    walk = leaf.groupBy(LEVELS[0]).agg(F.array_sort(F.collect_list(row)).alias("rows")).select(LEVELS[0], F.inline(F.aggregate("rows", start, step, lambda a: a["done"])))
    return plan.join(walk, LEVELS)


def mix(docs: DataFrame, domain: Column, weights: dict[str, dict[str, int]], budget: str | int = "all_tokens div 2", default: int = 1, epochs: int = 2, seed: int = 17, key: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source", carry: bool = False) -> DataFrame:
    """key, domain, lang, source, n_tokens, epoch and order_key of every chosen document, once for each epoch.

    ``budget`` is a number of tokens, or SQL over all_tokens.  Sorted by epoch and order_key the rows of a leaf
    are its stream; order_key is given for the last, partial epoch's order and for whole epochs alike.  With ``carry`` the
    rows are the documents with all their columns, and mix_domain, mix_tokens, mix_epoch and mix_order after them.
    """
    own = [F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")] if carry else []
    lean = docs.select(*own, F.col(key).alias("k"), F.coalesce(domain.cast("string"), F.lit("none")).alias("domain"), F.coalesce(F.col(lang).cast("string"), F.lit("none")).alias("lang"), F.coalesce(F.col(source).cast("string"), F.lit("none")).alias("source"), count_words(F.col(text)).alias("n"))
    slim = stored(lean.select("k", *LEVELS, "n"), "lengths")
    leaves = slim.groupBy(*LEVELS).agg(F.sum("n").alias("tokens"), F.count("*").alias("n_docs"), F.max("n").alias("longest"))
    plan = budgets(leaves, budget, weights, default, epochs).join(leaves.select(*LEVELS, "longest"), LEVELS)
    plan = plan.withColumn("whole", F.when(F.col("tokens") > 0, F.expr("least(quota div tokens, %d)" % epochs)).otherwise(0).cast("int"))
    plan = plan.withColumn("open", F.col("whole") < epochs).withColumn("left", F.when(F.col("open"), F.col("quota") - F.col("whole") * F.col("tokens")).otherwise(F.lit(0)).cast("long"))
    bits = F.greatest(F.lit(0), F.ceil(F.log2(F.col("n_docs") / BUCKET_DOCS))).cast("int")
    plan = plan.withColumn("reach", F.col("left") + F.max("longest").over(W.partitionBy("domain")))
    plan = stored(plan.withColumn("bits", bits).select(*LEVELS, "tokens", "whole", "open", "left", "reach", F.expr("shiftleft(1L, bits)").alias("buckets")), "plan")
    keyed = lambda rows, plan: rows.join(plan, LEVELS).withColumn("u", _order_key(seed, F.col("whole"), F.col("k"))).withColumn("b", F.expr(f"u div ({1 << KEY_BITS} div buckets)"))
    # buckets in which a chosen prefix can end: the running sum passes the budget there, or stays within reach of it
    sums = keyed(slim, plan.where("open").select(*LEVELS, "whole", "left", "reach", "buckets")).groupBy(*LEVELS, "left", "reach", "b").agg(F.sum("n").alias("n"))
    sums = sums.withColumn("before", F.sum("n").over(W.partitionBy(*LEVELS).orderBy("b")) - F.col("n"))
    edge = stored(sums.where("before + n >= left and before <= reach").select(*LEVELS, "b", "before"), "edge")
    met = keyed(slim, plan.where("open").select(*LEVELS, "whole", "left", "reach", "buckets")).join(edge, [*LEVELS, "b"])
    # rows of equal key and tokens are peers: they have one sum
    at = W.partitionBy(*LEVELS, "b").orderBy("u", "n")
    met = stored(met.withColumn("upto", F.col("before") + F.sum("n").over(at)).where("upto <= reach").select(*LEVELS, "u", "n", "upto", "left"), "border")
    within = met.where("upto <= left").groupBy(*LEVELS).agg(F.max("upto").alias("upto"))
    first = edge.groupBy(*LEVELS).agg(F.min("before").alias("upto"))  # the sum before the border, where its first text does not fit
    border = met.where("upto > left").select(*LEVELS, "upto").unionByName(within).unionByName(first.join(plan, LEVELS).where("upto <= left").select(*LEVELS, "upto"))
    chosen = _allowed(plan, border)
    # the last chosen row of each leaf; all keys up to it are in
    last = chosen.select(*LEVELS, "allow").join(met, LEVELS).where("upto <= allow").groupBy(*LEVELS).agg(F.max(F.struct("u", "n")).alias("last"))
    start = edge.groupBy(*LEVELS).agg(F.min("b").alias("start"))
    cut = stored(chosen.join(last, LEVELS, "left").join(start, LEVELS, "left").select(*LEVELS, "whole", "open", "buckets", "start", "last"), "cut")
    rows = keyed(lean if carry else slim, cut)
    extra = F.expr("open and (start is null or b < start or coalesce(struct(u, n) <= last, false))")
    epochs_of = F.col("whole") + extra.cast("int")
    out = rows.withColumn("epochs", epochs_of).where("epochs > 0").withColumn("epoch", F.explode(F.sequence(F.lit(0), F.col("epochs") - 1)))
    place = _order_key(seed, F.col("epoch"), F.col("k"))
    if carry:
        return out.select("row.*", F.col("domain").alias("mix_domain"), F.col("n").alias("mix_tokens"), F.col("epoch").alias("mix_epoch"), place.alias("mix_order"))
    return out.select(F.col("k").alias(key), *LEVELS, F.col("n").alias("n_tokens"), "epoch", place.alias("order_key"))


#: Target of the registered query and of the pipeline's last stage.
WEIGHTS = {"domain": {"web": 40, "books": 30, "code": 20, "forum": 10}, "lang": {"en": 50, "de": 20, "fr": 20, "es": 10}}


def domain_of(source: Column) -> Column:
    """Domain of a source by the number at its end: web, books, code or forum."""
    number = F.expr("pmod(try_cast(nullif(regexp_extract(source, '([0-9]{1,9})$', 1), '') as int), 4)")
    return F.when(number == 0, "web").when(number == 1, "books").when(number == 2, "code").when(number == 3, "forum")


SQL = r"""
with recursive d as (
  select doc_id, coalesce(['web', 'books', 'code', 'forum'][try_cast(nullif(regexp_extract(source, '([0-9]{1,9})$', 1), '') as int) % 4 + 1], 'none') as domain,
    coalesce(lang, 'none') as lang, coalesce(source, 'none') as source,
    len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) as n
  from {docs}),
leaf as (select domain, lang, source, sum(n)::hugeint as tokens, 2 * sum(n)::hugeint as cap from d group by all),
l1 as (select domain, sum(cap) as cap, any_value(case domain when 'web' then 40 when 'books' then 30 when 'code' then 20 when 'forum' then 10 else 1 end)::hugeint as w,
    (select sum(tokens) // 2 from leaf) as given from leaf group by domain),
a1 as (select *, cap * sum(w) over (order by cap::double / w::double, domain rows between current row and unbounded following)
    <= w * (given - coalesce(sum(cap) over (order by cap::double / w::double, domain rows between unbounded preceding and 1 preceding), 0)) as is_full from l1),
b1 as (select domain, case when is_full then cap else (given - coalesce(sum(cap) filter (is_full) over (), 0)) * w // coalesce(sum(w) filter (not is_full) over (), 1) end::hugeint as given from a1),
l2 as (select domain, lang, sum(cap) as cap, any_value(case lang when 'en' then 50 when 'de' then 20 when 'fr' then 20 when 'es' then 10 else 1 end)::hugeint as w,
    any_value(given) as given from leaf join b1 using (domain) group by domain, lang),
a2 as (select *, cap * sum(w) over (partition by domain order by cap::double / w::double, lang rows between current row and unbounded following)
    <= w * (given - coalesce(sum(cap) over (partition by domain order by cap::double / w::double, lang rows between unbounded preceding and 1 preceding), 0)) as is_full from l2),
b2 as (select domain, lang, case when is_full then cap else (given - coalesce(sum(cap) filter (is_full) over (partition by domain), 0)) * w // coalesce(sum(w) filter (not is_full) over (partition by domain), 1) end::hugeint as given from a2),
l3 as (select domain, lang, source, tokens, cap, 1::hugeint as w, given from leaf join b2 using (domain, lang)),
a3 as (select *, cap * sum(w) over (partition by domain, lang order by cap::double / w::double, source rows between current row and unbounded following)
    <= w * (given - coalesce(sum(cap) over (partition by domain, lang order by cap::double / w::double, source rows between unbounded preceding and 1 preceding), 0)) as is_full from l3),
b3 as (select domain, lang, source, tokens, case when is_full then cap else (given - coalesce(sum(cap) filter (is_full) over (partition by domain, lang), 0)) * w // coalesce(sum(w) filter (not is_full) over (partition by domain, lang), 1) end::hugeint as quota from a3),
p as (select *, case when tokens > 0 then least(quota // tokens, 2) else 0 end as whole from b3),
q as (select *, case when whole < 2 then quota - whole * tokens else 0 end as rem from p),
u as (select d.*, whole, rem, ('0x' || substr(md5(concat_ws('|', '17', whole::int::varchar, coalesce(doc_id::varchar, ''))), 1, 15))::bigint as u from d join q using (domain, lang, source)),
c as materialized (select *, cast(sum(n) over (partition by domain, lang, source order by u, n) as bigint) as upto from u),
lf as materialized (select domain, lang, source, whole, rem::bigint as rem, row_number() over (partition by domain order by lang, source) as k from q),
cs as materialized (select distinct domain, lang, source, upto from c where whole < 2),
f(domain, k, lang, source, allow, carry) as (select distinct domain, 0::bigint, ''::varchar, ''::varchar, 0::bigint, 0::bigint from q
  union all select l.domain, l.k, l.lang, l.source, coalesce(max(cs.upto), 0)::bigint, (any_value(l.rem + f.carry) - coalesce(max(cs.upto), 0))::bigint
    from f join lf l on l.domain = f.domain and l.k = f.k + 1 left join cs on cs.domain = l.domain and cs.lang = l.lang and cs.source = l.source and cs.upto <= l.rem + f.carry
    group by l.domain, l.k, l.lang, l.source),
x as (select c.*, whole < 2 and upto <= allow as extra from c join f on f.domain = c.domain and f.lang = c.lang and f.source = c.source and f.k > 0),
y as (select *, unnest(range(0, (whole + extra::int)::bigint)) as epoch from x)
select doc_id, domain, lang, source, n::bigint as n_tokens, epoch::int as epoch,
  ('0x' || substr(md5(concat_ws('|', '17', epoch::varchar, coalesce(doc_id::varchar, ''))), 1, 15))::bigint as order_key from y
"""
