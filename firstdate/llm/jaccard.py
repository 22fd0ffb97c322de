"""N-gram Jaccard join by vertical partitioning.

The shingles of all documents have one global order: light before heavy, then by hash; heavy are those that
repeat often within the Arrow batches of the whole corpus.  Its first part, each document's prefix, gives candidate
pairs; the whole order is cut into fragments, overlaps are counted fragment by fragment and summed per pair.

Documents of equal shingle sets form one class, so copies cost one member.  Within the posting of a shingle
the members are compared with one pivot at first; after joining what is linked, only members of different
components are compared, until no posting has a pair of different components that was not compared.  So a
large group of near copies costs a number of comparisons in proportion to its size, and no link between
different components is lost.

Defined results: null, empty or blank text has an empty set and links with nothing; a null id keeps its row
and still links others; repeated rows are members of one class; fewer words than n make one shingle; no
documents give no rows.  Classes are named by 64-bit set digests, whose accidental equality is neglected
(about classes**2 / 2**65).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ship import Shared
from ..operators.neardup import components
from ..sources.tables import BATCH_BYTES, discard, stored, sweep
from . import kernel as K
from .members import members

#: Least repeats of a heavy shingle, and most shingles that are told apart from light ones; it bounds what is broadcast.
HEAVY = 8
HEAVY_MOST = 1 << 20
#: Fragments of the order, and the finer cells whose sizes bound the overlap of two sets.
FRAGMENTS = 8
CELLS = 256
#: Bytes of texts whose shingles are made at once.
SLAB = 1 << 18
#: Bits of the filter that spares most documents without candidates from sending their sets; the later join is exact.
FILTER_BITS = 1 << 24
#: Rounds in which pivots are compared, before all pairs of different components are.
PIVOT_ROUNDS = 1
#: Members of a posting that one task compares with the classes outside its largest component.
TILE = 512
#: Turns in which the prefixes, by shingle and then by class, are shuffled; the files of each go before the next.
TURNS = 3
#: Parts of the documents of a large component when they meet its smallest id.
SALTS = 16


def _lower(column):
    data, off = K.utf8(column)
    return K.LOWER[data], off


def _digests(h, before):
    c = np.concatenate((np.zeros(1, np.uint64), np.cumsum(K.mix(h ^ K.U64(0xA5A5A5A5A5A5A5A5)))))
    n = np.diff(before)
    return K.mix(c[before[1:]] - c[before[:-1]] + n.astype(np.uint64)).astype(np.int64)


class Order:
    """The global order: a level of 0 for light shingles, more for heavier ones."""

    def __init__(self, heavy: np.ndarray, level: np.ndarray):
        o = np.argsort(heavy)
        self.heavy, self.level = heavy[o], level[o].astype(np.uint8)
        self.maybe = np.zeros(1 << 22, bool)
        self.maybe[self._slot(heavy)] = True

    def _slot(self, h: np.ndarray) -> np.ndarray:
        return (h >> K.U64(17)).astype(np.int64) & ((1 << 22) - 1)

    def of(self, h: np.ndarray) -> np.ndarray:
        out = np.zeros(len(h), np.uint8)
        look = np.flatnonzero(self.maybe[self._slot(h)])
        if len(look):
            at = np.minimum(np.searchsorted(self.heavy, h[look]), len(self.heavy) - 1)
            out[look] = np.where(self.heavy[at] == h[look], self.level[at], 0)
        return out


def _order(docs: DataFrame, text: str, n: int) -> Order:
    """Order by the repeats of each shingle inside Arrow batches, summed over all of them.

    Only shingles that repeat in some batch are shuffled, so the job moves little; what repeats in no batch is
    light.  Levels are powers of two; if more than HEAVY_MOST shingles are heavy, the lower levels count as light.
    """

    def run(batches):
        for batch in batches:
            data, off = _lower(batch.column(0))
            found = [K.distinct_grams(data[off[i] : off[j]], off[i : j + 1] - off[i], K.VISIBLE, n)[0] for i, j in K.slabs(off, SLAB)]
            if not found:
                continue
            h, m = np.unique(np.concatenate(found), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h[m > 1].view(np.int64)), pa.array(m[m > 1].astype(np.int64))], ["tok", "m"])

    sums = docs.select(text).mapInArrow(K.tidy(run), "tok long, m long").groupBy("tok").agg(F.sum("m").alias("m")).where(F.col("m") >= HEAVY)
    sums = stored(sums.select("tok", F.floor(F.log2("m")).cast("int").alias("level")), "heavy")
    least, total = 99, 0
    for row in sums.groupBy("level").count().orderBy(F.desc("level")).collect():
        total += row["count"]
        if total > HEAVY_MOST:
            break
        least = row["level"]
    table = sums.where(F.col("level") >= least).toArrow()
    return Order(table.column(0).to_numpy().view(np.uint64), table.column(1).to_numpy())


def _prefixes(docs: DataFrame, key: str, text: str, n: int, percent: int, order: Shared) -> DataFrame:
    """doc, cls (null without shingles), n, the prefix of each document, the place of its last shingle in the order, and the sizes of its cells."""

    def run(batches):
        level_of = order.value
        for batch in batches:
            data, off = _lower(batch.column(1))
            ids, sizes, heads, head_sizes, lasts, cells = [], [], [], [], [], []
            for i, j in K.slabs(off, SLAB):
                h, before, _ = K.distinct_grams(data[off[i] : off[j]], off[i : j + 1] - off[i], K.VISIBLE, n)
                m = np.diff(before)
                ids.append(_digests(h, before))
                sizes.append(m)
                doc = K.owner(before)
                cells.append(np.minimum(np.bincount(doc * CELLS + ((h >> K.U64(40)).astype(np.int64) & (CELLS - 1)), minlength=len(m) * CELLS), 127).astype(np.int8))
                place = (level_of.of(h).astype(np.uint64) << K.U64(58)) | (h >> K.U64(6))
                o = K.by_doc(place, doc)
                h, place = h[o], place[o]
                take = np.where(m > 0, m + (-percent * m) // 100 + 1, 0)
                lasts.append(place[np.minimum(np.maximum(before[:-1] + take - 1, 0), max(len(h) - 1, 0))] if len(h) else np.zeros(len(m), np.uint64))
                rank = np.arange(len(h)) - before[doc]
                heads.append(h[rank < take[doc]])
                head_sizes.append(take)
            if not ids:
                continue
            size = np.concatenate(sizes)
            run_ = np.concatenate(([0], np.cumsum(np.concatenate(head_sizes))))
            cls = pa.array(np.concatenate(ids), mask=size == 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), cls, pa.array(size.astype(np.int64)), K.lists(np.concatenate(heads).view(np.int64), run_), pa.array(np.concatenate(lasts).view(np.int64)), K.lists(np.concatenate(cells), np.arange(0, len(size) * CELLS + 1, CELLS), pa.int8())], ["doc", "cls", "n", "prefix", "last", "cells"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(key, text).mapInArrow(K.tidy(run), f"doc {kind}, cls long, n long, prefix array<long>, last long, cells array<tinyint>")


def _sets(docs: DataFrame, text: str, n: int, order: Shared, wanted: Shared) -> DataFrame:
    """cls, n and the shingles by fragment, of the classes that pass the filter; one row for each class and task."""

    def run(batches):
        seen: set[int] = set()
        level_of, known = order.value, wanted.value
        for batch in batches:
            data, off = _lower(batch.column(0))
            for i, j in K.slabs(off, SLAB):
                h, before, _ = K.distinct_grams(data[off[i] : off[j]], off[i : j + 1] - off[i], K.VISIBLE, n)
                cls, m = _digests(h, before), np.diff(before)
                pick = np.flatnonzero((m > 0) & known.of(cls))
                pick = np.array([p for p in pick if not (int(cls[p]) in seen or seen.add(int(cls[p])))], np.int64)
                if len(seen) > 1_000_000:
                    seen.clear()
                if not len(pick):
                    continue
                at = np.concatenate([np.arange(before[p], before[p + 1]) for p in pick])
                own = np.repeat(np.arange(len(pick)), m[pick])
                x = h[at]
                level = level_of.of(x)
                # light shingles: by hash into all fragments but the last, which has the heavy ones
                frag = np.where(level > 0, FRAGMENTS - 1, (x >> K.U64(32)).astype(np.int64) % (FRAGMENTS - 1))
                slot = own * FRAGMENTS + frag
                o = np.argsort(slot, kind="stable")
                per = np.bincount(slot, minlength=len(pick) * FRAGMENTS)
                inner = K.lists(x[o].view(np.int64), np.concatenate(([0], np.cumsum(per))))
                parts = pa.ListArray.from_arrays(pa.array(np.arange(0, len(pick) * FRAGMENTS + 1, FRAGMENTS, dtype=np.int32)), inner)
                yield pa.RecordBatch.from_arrays([pa.array(cls[pick]), pa.array(m[pick].astype(np.int64)), parts], ["cls", "n", "parts"])

    return docs.select(text).mapInArrow(K.tidy(run), "cls long, n long, parts array<array<long>>").dropDuplicates(["cls"])


def _posts(base: DataFrame, percent: int, turn: int = 0) -> DataFrame:
    """tok, cls, n and place of every shingle of a turn that stands in the prefixes of two classes or more; copies are one member.

    Rows sorted by shingle and class stream through with one row of memory.  A posting of just two classes
    whose sizes or places cannot belong to a link is left out at once.
    """
    rows = base.where("cls is not null").select(F.posexplode("prefix").alias("pos", "tok"), "cls", F.col("n").cast("int").alias("n")).select("tok", "cls", "n", "pos")
    rows = rows.where(F.pmod("tok", F.lit(TURNS)) == turn)

    def run(batches):
        pending, sent = None, False
        for batch in batches:
            if not batch.num_rows:
                continue
            full = batch if pending is None else pa.concat_batches([pending, batch])
            tok, cls = (full.column(i).to_numpy() for i in (0, 1))
            fresh = np.ones(len(tok), bool)
            fresh[1:] = (tok[1:] != tok[:-1]) | (cls[1:] != cls[:-1])
            full = full.filter(pa.array(fresh))
            tok = tok[fresh]
            several = np.zeros(len(tok), bool)
            several[1:] |= tok[1:] == tok[:-1]
            several[:-1] |= tok[1:] == tok[:-1]
            out = several.copy()
            out[0] &= not sent
            head = np.flatnonzero(np.concatenate(([True], tok[1:] != tok[:-1])))
            size = np.diff(np.append(head, len(tok)))
            two = head[1:-1][size[1:-1] == 2]  # postings that end in this batch and began in it
            n, pos = (full.column(i).to_numpy().astype(np.int64) for i in (2, 3))
            small, large = np.minimum(n[two], n[two + 1]), np.maximum(n[two], n[two + 1])
            room = np.minimum(n[two] - pos[two], n[two + 1] - pos[two + 1])
            lost = two[(100 * small < percent * large) | ((100 + percent) * room < percent * (small + large))]
            out[lost] = out[lost + 1] = False
            if out.any():
                yield full.filter(pa.array(out))
            sent = bool(several[-1]) or (sent and len(tok) == 1)
            pending = full.slice(len(tok) - 1)

    return rows.repartition("tok").sortWithinPartitions("tok", "cls").mapInArrow(K.tidy(run), "tok long, cls long, n int, pos int")


def promising(pairs: DataFrame, heads: DataFrame, percent: int) -> DataFrame:
    """Pairs whose overlap can still reach the bound, by the shingles that their prefixes share and the sizes of their cells.

    Of the two prefixes take the one that ends first in the global order: what of it is not in the other
    prefix is not in the other document.  And what one set has more of in a cell is not in the other set.
    ``pairs`` has a, b; ``heads`` has cls, n, prefix, last, cells.
    """
    cut = lambda c: heads.select(F.col("cls").alias(c), F.col("n").alias(f"n_{c}"), F.col("prefix").alias(f"p_{c}"), F.col("last").alias(f"l_{c}"), F.col("cells").alias(f"c_{c}"))
    apart = F.aggregate(F.zip_with("c_a", "c_b", lambda x, y: F.abs(x.cast("int") - y.cast("int"))), F.lit(0), lambda t, d: t + d)
    met = pairs.join(cut("a"), "a").join(cut("b"), "b").select("a", "b", "n_a", "n_b", F.size(F.array_intersect("p_a", "p_b")).alias("shared"), F.when(F.col("l_a") <= F.col("l_b"), F.col("n_a") - F.size("p_a")).otherwise(F.col("n_b") - F.size("p_b")).alias("rest"), apart.alias("apart"))
    return met.where(f"{100 + percent} * (rest + shared) >= {percent} * (n_a + n_b) and {100 + percent} * apart <= {100 - percent} * (n_a + n_b)").select("a", "b")


def overlaps(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """a, b, n_a, n_b and the shared shingles of each pair, counted by fragment and summed."""
    cut = lambda c, x: sets.select(F.col("cls").alias(c), F.col("n").alias(f"n_{c}"), F.posexplode("parts").alias("frag", x)).where(F.size(x) > 0)
    left = pairs.join(cut("a", "x"), "a")
    part = left.join(cut("b", "y"), ["b", "frag"]).select("a", "b", "n_a", "n_b", F.size(F.array_intersect("x", "y")).cast("long").alias("shared"))
    return part.groupBy("a", "b", "n_a", "n_b").agg(F.sum("shared").alias("shared"))


def links(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 4, percent: int = 85) -> tuple[DataFrame, DataFrame]:
    """(members, comps): doc, cls and n of each document; node and comp of each class that has a link."""
    order = Shared(docs.sparkSession, _order(docs, text, n))
    whole = stored(_prefixes(docs, key, text, n, percent, order), "prefixes", BATCH_BYTES)
    posts = None
    for turn in range(TURNS):
        part = stored(_posts(whole, percent, turn), "postings")
        posts = part if posts is None else posts.unionByName(part)
        sweep(docs.sparkSession, now=True)
    # the fewer shingles of its own a class has, the likelier it is the origin of copies; it is a pivot first
    met = stored(posts.groupBy("cls").agg((F.first("n") - F.count("*")).alias("own")), "met")
    posts = posts.join(met, "cls")
    heads = None
    for turn in range(TURNS):
        own = whole.where(F.pmod("cls", F.lit(TURNS)) == turn).select("cls", "n", "prefix", "last", "cells")
        part = stored(own.join(met.select("cls"), "cls").dropDuplicates(["cls"]), "heads")
        heads = part if heads is None else heads.unionByName(part)
        sweep(docs.sparkSession, now=True)
    base = stored(whole.select("doc", "cls", "n"), "marks")
    discard(whole)
    sweep(docs.sparkSession, now=True)
    # sizes that can reach the bound, and a shared shingle early enough to be the first shared one
    close = f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b) and {100 + percent} * least(n_a - i, n_b - j) >= {percent} * (n_a + n_b)"
    found = done = comps = None
    for turn in range(PIVOT_ROUNDS + 1):
        if comps is None:
            held = posts.withColumn("comp", F.col("cls"))
        else:
            held = posts.join(comps.withColumnRenamed("node", "cls"), "cls", "left").withColumn("comp", F.coalesce("comp", "cls"))
        if turn < PIVOT_ROUNDS:
            pivot = held.groupBy("tok").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min(F.struct((F.col("own") if turn == 0 else F.xxhash64("comp", F.lit(turn))).alias("u"), F.col("own"), F.col("cls"), F.col("n"), F.col("pos"), F.col("comp"))).alias("p")).where("lo <> hi")
            pairs = held.join(pivot.select("tok", "p"), "tok").where("comp <> p.comp").select(F.least("cls", "p.cls").alias("a"), F.greatest("cls", "p.cls").alias("b"), F.col("n").alias("n_a"), F.col("p.n").alias("n_b"), F.col("pos").alias("i"), F.col("p.pos").alias("j"))
        else:
            # all pairs of different components in a posting; its largest component is never paired with itself
            # a posting is cut into tiles, so that none is compared by one task
            sizes = held.groupBy("tok", "comp").agg(F.count("*").alias("m")).groupBy("tok").agg(F.max_by("comp", F.struct("m", "comp")).alias("major"), F.count("*").alias("k"), F.ceil(F.sum("m") / TILE).cast("int").alias("tiles")).where("k > 1")
            mixed = stored(held.join(sizes.select("tok", "major", "tiles"), "tok"), "mixed")
            side = lambda c, i, tile: mixed.select("tok", "major", F.col("comp").alias(f"c_{c}"), F.col("cls").alias(c), F.col("n").alias(f"n_{c}"), F.col("pos").alias(i), tile.alias("tile"))
            few = side("a", "i", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).where("c_a <> major")
            pairs = few.join(side("b", "j", F.pmod(F.xxhash64("cls"), F.col("tiles")).cast("int")).drop("major"), ["tok", "tile"]).where("c_a <> c_b and (c_b = major or a < b)").where(close)
            pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "n_a", "n_b", "i", "j")
        pairs = pairs.where(close).select("a", "b").distinct()
        if done is not None:
            pairs = pairs.join(done, ["a", "b"], "left_anti")
        pairs = stored(pairs, "pairs")
        done = pairs if done is None else done.unionByName(pairs)
        likely = stored(promising(pairs, heads, percent), "likely")
        sweep(docs.sparkSession, now=True)
        sets = _sets(docs, text, n, order, members(likely.select(F.explode(F.array("a", "b"))), FILTER_BITS))
        sets = stored(sets, "sets", BATCH_BYTES)
        sweep(docs.sparkSession, now=True)  # the shuffle of the sets would stay while they are shuffled again
        new = stored(overlaps(likely, sets).where(f"100 * shared >= {percent} * (n_a + n_b - shared)").select("a", "b"), "links")
        discard(likely, sets)
        sweep(docs.sparkSession, now=True)
        found = new if found is None else found.unionByName(new)
        comps = components(found)
    return base.select("doc", "cls", "n"), comps


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 4, percent: int = 85) -> DataFrame:
    """key, n_shingles and component_id of every row."""
    base, comps = links(docs, key, text, n, percent)
    group = base.join(comps.withColumnRenamed("node", "cls"), "cls", "left").select("doc", "n", F.coalesce("comp", "cls").alias("comp"))
    # only components of several documents have another smallest id; the documents of one meet it in parts
    first = group.where("comp is not null").groupBy("comp").agg(F.min("doc").alias("component_id"), F.count("*").alias("m")).where("m > 1")
    first = first.select("comp", "component_id", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    met = group.withColumn("salt", F.pmod(F.xxhash64("doc"), F.lit(SALTS)).cast("int")).join(first, ["comp", "salt"], "left")
    return met.select(F.col("doc").alias(key), F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc").alias("component_id"))


def representatives(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs``, with all their columns: one of each component, of smallest key, and all without shingles.

    Rows of a component that share the smallest key are told apart by a digest of the whole row; of rows that
    agree in every column one stays.  Only keys, digests and components are compared; the texts are joined to
    the chosen digests once.
    """
    names = docs.columns
    # columns by place, so that no name of the rows' own can clash
    rows = docs.select(F.xxhash64(*[F.col(f"`{c}`") for c in names]).alias("h"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)])
    at = f"c{names.index(key)}"
    base, comps = links(rows.select(F.struct(F.col(at).alias("k"), F.col("h")).alias("mark"), F.col(f"c{names.index(text)}").alias("text")), "mark", "text", n, percent)
    group = base.where("cls is not null").join(comps.withColumnRenamed("node", "cls"), "cls", "left").select("doc", F.coalesce("comp", "cls").alias("comp"))
    # null keys come last
    chosen = group.groupBy("comp").agg(F.min(F.struct(F.col("doc.k").isNull().alias("z"), F.col("doc.k").alias("k"), F.col("doc.h").alias("h"))).alias("m")).select(F.col("m.h").alias("h"))
    empty = base.where("cls is null").select(F.col("doc.h").alias("h")).distinct()
    return rows.dropDuplicates(["h"]).join(chosen.unionByName(empty).distinct(), "h", "left_semi").select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(names)])


SQL = r"""
with recursive w as materialized (
  select row_number() over () as r, doc_id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws
  from documents),
s as materialized (
  select r, doc_id, list_sort(list_distinct(case when len(ws) >= 4 then list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i+3], ' '))
    when len(ws) > 0 then [array_to_string(ws, ' ')] else [] end)) as sh
  from w),
u as materialized (select r, len(sh) as n, unnest(sh) as x from s),
p as materialized (
  select a.r as a, b.r as b from u a join u b on a.x = b.x and a.r < b.r
  group by a.r, b.r, a.n, b.n having 100 * count(*) >= 85 * (a.n + b.n - count(*))),
e as materialized (select a, b from p union all select b, a from p),
reach(r, t) as (select r, r from w union select reach.r, e.b from reach join e on e.a = reach.t)
select s.doc_id, cast(len(any_value(s.sh)) as bigint) as n_shingles, min(t.doc_id) as component_id
from s join reach on reach.r = s.r join s t on t.r = reach.t group by s.r, s.doc_id
"""
