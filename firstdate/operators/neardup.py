"""Near-duplicates by content: MinHash signatures, banding, verification, and dates borrowed from duplicates.

Records of equal signature or equal set are one group, named by its smallest record; pairs are between groups, with a
table of members beside them, so a famous work of a million equal editions costs a million rows and no pairs.

Defined results: records without a shingle (null, empty or too short texts) are in no group and have no pair; a null base
date lends nothing; a null key is a record of its own; repeated rows are members of one group; empty tables
give empty results; other columns pass through, whose names must not begin with an underscore.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import overlap

#: Prime modulus of the hash family h -> (a h + b) mod PRIME.
PRIME = 2**31 - 1


def family(m: int) -> tuple[list[int], list[int]]:
    """Coefficients from md5, so that any engine can make them: a in 1..2^28, b in 0..2^28-1."""
    part = lambda s: int(hashlib.md5(s.encode()).hexdigest()[:7], 16)
    return [1 + part(f"a{i}") for i in range(m)], [part(f"b{i}") for i in range(m)]


def minhash(df: DataFrame, key: str = "record_id", shingles: str = "shingles", m: int = 500) -> DataFrame:
    """key and sig of every row with a shingle; Arrow batches, NumPy in bounded chunks, no shuffle."""
    scaled = _scaled(m)
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            lists = batch.column(1)
            off = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False).astype(np.int64)
            sigs, near, at = np.empty((batch.num_rows, m), np.int32), [], {}

            def flush(sigs=sigs, near=near, at=at):
                for known, sig in zip(at, _signatures(near, *scaled), strict=True):
                    sigs[at[known]] = sig
                near.clear()
                at.clear()

            for r in range(batch.num_rows):
                own = values[off[r] : off[r + 1]]
                known = own.tobytes()  # editions of equal or like sets come one after the other
                if known not in at:
                    own = np.unique(own % PRIME)
                    if near and (len(near) == NEAR or 2 * len(np.intersect1d(own, near[0], assume_unique=True)) < max(len(own), len(near[0]))):
                        flush()
                    near.append(own)
                    at[known] = []
                at[known].append(r)
            flush()
            flat = pa.array(sigs.ravel())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(0, m * batch.num_rows + 1, m, dtype=np.int32)), flat)], [key, "sig"])

    return df.select(key, shingles).where(F.size(shingles) > 0).mapInArrow(run, f"{key} {kind}, sig array<int>")


#: Like sets in a row whose common shingles are hashed once.
NEAR = 8
#: Shingles whose products with all coefficients are held at a time.
_CHUNK = 64


def _scaled(m: int) -> tuple[np.ndarray, np.ndarray]:
    """Coefficients as fractions of PRIME in 64 bits: a h + b wraps round as the modulus does, and half a step keeps rounding away from the ends."""
    a, b = family(m)
    part = lambda x: ((x << 64) + PRIME) // (2 * PRIME) % (1 << 64)
    return np.array([part(2 * x) for x in a], np.uint64), np.array([part(2 * x + 1) for x in b], np.uint64)


def _minima(own: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least scaled (a h + b) mod PRIME over the shingles h, below PRIME, for each a, b."""
    least = np.full(len(a), 0xFFFFFFFFFFFFFFFF, np.uint64)
    own = own.astype(np.uint64)
    room = np.empty((min(_CHUNK, len(own)), len(a)), np.uint64)
    for i in range(0, len(own), _CHUNK):
        part = own[i : i + _CHUNK]
        x = room[: len(part)]
        np.multiply(part[:, None], a, out=x)
        x += b  # the error is below a quarter of a step
        np.minimum(least, x.min(axis=0), out=least)
    return least


def _signatures(near: list[np.ndarray], a: np.ndarray, b: np.ndarray) -> list[np.ndarray]:
    """Signatures of sorted sets; shingles that the same of them have are hashed once."""
    whole = near[0] if len(near) == 1 else np.unique(np.concatenate(near)) if near else np.empty(0, np.int64)
    held = np.zeros(len(whole), np.int64)
    for k, own in enumerate(near):
        held[np.searchsorted(whole, own)] |= 1 << k
    codes = np.unique(held)
    parts = [(c, _minima(whole[held == c], a, b)) for c in codes.tolist()]
    least = [np.minimum.reduce([x for c, x in parts if c >> k & 1]) for k in range(len(near))]
    return [np.floor(x * (PRIME / 2.0**64)).astype(np.int32) for x in least]


def minhash_native(df: DataFrame, key: str = "record_id", shingles: str = "shingles", m: int = 500) -> DataFrame:
    """The same in built-in functions; the check of the Arrow form."""
    a, b = family(m)
    pairs = F.array(*[F.struct(F.lit(x).cast("long").alias("a"), F.lit(y).cast("long").alias("b")) for x, y in zip(a, b, strict=True)])
    return df.where(F.size(shingles) > 0).select(key, F.transform(pairs, lambda p: F.array_min(F.transform(shingles, lambda h: (p["a"] * h + p["b"]) % PRIME))).alias("sig"))


def bands(sigs: DataFrame, key: str = "record_id", n: int = 250, rows: int = 2) -> DataFrame:
    """band, bucket key and record; each bucket is named by ``rows`` consecutive minima."""
    cut = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda b: F.xxhash64(*[F.element_at("sig", (rows * b + k + 1).cast("int")) for k in range(rows)]) if rows != 2 else (F.element_at("sig", (2 * b + 1).cast("int")) * (2**31) + F.element_at("sig", (2 * b + 2).cast("int"))))
    return sigs.select(key, F.posexplode(cut).alias("band", "bucket"))


def digest(values: Column) -> Column:
    """128 bits of a list of numbers; two hashes, as text of the numbers costs more than the signatures."""
    return F.struct(F.xxhash64(values), F.xxhash64(F.lit(1), values))


def members(sets: DataFrame, key: str = "record_id", values: str = "sig") -> DataFrame:
    """key and leader, the smallest record of equal values; only keys and digests are shuffled."""
    own = sets.select(key, digest(F.col(values)).alias("_d"))
    return own.join(own.groupBy("_d").agg(F.min(key).alias("leader")), "_d").select(key, "leader")


#: Members of a bucket that one task pairs with all others of the bucket.
TILE = 1024


def candidates(band_rows: DataFrame, key: str = "record_id", tile: int = TILE) -> DataFrame:
    """Distinct pairs a < b that share a bucket; a bucket of more than ``tile`` records is paired in parts."""
    hot = band_rows.groupBy("band", "bucket").agg(F.ceil(F.count("*") / tile).cast("int").alias("tiles")).where("tiles > 1")
    rows = band_rows.join(hot, ["band", "bucket"], "left").withColumn("tiles", F.coalesce("tiles", F.lit(1)))
    left = rows.select("band", "bucket", F.col(key).alias("a"), F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("tile"))
    right = rows.select("band", "bucket", F.col(key).alias("b"), F.pmod(F.xxhash64(key), F.col("tiles")).cast("int").alias("tile"))
    return left.join(right, ["band", "bucket", "tile"]).where("a < b").select("a", "b").distinct()


def verify(pairs: DataFrame, sigs: DataFrame, key: str = "record_id", min_agree: int = 150) -> DataFrame:
    """Pairs whose signatures agree in ``min_agree`` places or more, with the estimated similarity."""
    met = pairs.join(sigs.select(F.col(key).alias("a"), F.col("sig").alias("sa")), "a").join(sigs.select(F.col(key).alias("b"), F.col("sig").alias("sb")), "b")
    agree = F.size(F.filter(F.zip_with("sa", "sb", lambda x, y: x == y), lambda z: z))
    return met.select("a", "b", agree.cast("int").alias("agree"), (agree / F.size("sa")).alias("est_jaccard")).where(F.col("agree") >= min_agree)


def argmins(m: int = 500):
    """Items and weights of a signature: the shingle that gives each minimum, as a h + b has one h for each remainder, and in how many places."""
    a, b = family(m)
    back, b = np.array([pow(x, -1, PRIME) for x in a], np.int64), np.array(b, np.int64)

    def items(sig: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        x = (sig.astype(np.int64) - b) % PRIME
        # products of 31 bits each fit 62
        return np.unique(x * back % PRIME, return_counts=True)

    return items


def buckets(rows: int):
    """Items of a signature that are its buckets of ``rows`` consecutive minima, each named by a number; equal numbers of others are told apart by the comparison."""

    def items(sig: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = len(sig) // rows
        out = np.arange(n, dtype=np.uint64)
        for k in range(rows):
            out = (out ^ sig[k : n * rows : rows].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            out ^= out >> np.uint64(29)
        own = np.unique(out.view(np.int64))
        return own, np.ones(len(own), np.int64)

    return items


def agreeing(rows: int, min_agree: int):
    """Places in which two signatures agree, of pairs that share a bucket of ``rows`` consecutive minima and reach ``min_agree``."""

    def compare(left: list[np.ndarray], right: list[np.ndarray], x: np.ndarray, y: np.ndarray):
        at, agree = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        if len(x):
            one = np.asarray(left)
            two = one if right is left else np.asarray(right)
            whole = one.shape[1] // rows * rows
        for i in range(0, len(x), _PAIRS):
            same = one[x[i : i + _PAIRS]] == two[y[i : i + _PAIRS]]
            n = _counted(same)
            near = np.flatnonzero(n >= min_agree)
            near = near[same[near, :whole].reshape(len(near), whole // rows, rows).all(axis=2).any(axis=1)]
            at.append(i + near)
            agree.append(n[near])
        return np.concatenate(at), [np.concatenate(agree)]

    return compare


def _counted(same: np.ndarray) -> np.ndarray:
    """True places of each row, counted in bits."""
    bits = np.packbits(same, axis=1)
    words = np.zeros((len(bits), -(-bits.shape[1] // 8) * 8), np.uint8)
    words[:, : bits.shape[1]] = bits
    return np.bitwise_count(words.view(np.uint64)).sum(axis=1, dtype=np.int64)


#: Pairs of signatures that are compared at a time.
_PAIRS = 256


def near_signatures(sigs: DataFrame, key: str = "record_id", m: int = 500, min_agree: int = 150, rows: int = 2, new: DataFrame | None = None) -> DataFrame:
    """Pairs a < b of stored signatures that share a bucket and agree in ``min_agree`` places, with est_jaccard; of ``new`` keys against all, if given.

    Places agree if and only if the same shingle is least there, so such pairs share some of the rarest shingles of their
    minima; the buckets are checked with the places, and no row is made for a bucket.
    """
    from ..sources.tables import discard, stored

    if new is None and 4 * min_agree >= m:
        return _by_likes(sigs, key, m, min_agree, rows)
    # low thresholds leave next to nothing out of a signature; then pairs must meet in a bucket
    items, least = (argmins(m), min_agree) if 4 * min_agree >= m else (buckets(rows), 1)
    table = overlap.rarity(sigs, "sig", items)
    head = stored(overlap.postings(sigs, key, "sig", items, table, lambda n: least))
    reach = str(least - overlap.KEPT * least)
    if new is None:
        pairs = overlap.meeting(head, head, "x < y", reach).toDF("a", "b")
    else:
        left = head.join(new.select(F.col(key).alias("k")), "k", "left_semi")
        pairs = overlap.meeting(left, head, "x <> y", reach).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    pairs = stored(pairs)
    discard(head)
    table.destroy()
    met = overlap.compared(pairs, sigs, key, "sig", agreeing(rows, min_agree), "agree int")
    discard(pairs)
    return met.withColumn("est_jaccard", F.col("agree") / F.lit(m))


#: Signatures that a task looks through for like ones, the places by which it finds them, and the most that become one set.
WINDOW, _LOOKS, LIKE = 2048, 8, 16


def _alike(sigs: np.ndarray) -> np.ndarray:
    """For each signature the place of one that it agrees with in half of the places, or its own; found by equal minima, wherever they stand."""
    n, m = sigs.shape
    every = np.arange(n)
    to, named = every.copy(), np.zeros(n, bool)
    for j in np.unique(np.linspace(0, m - 1, _LOOKS).astype(int)):
        order = np.argsort(sigs[:, j], kind="stable")
        new = np.append(True, sigs[order[1:], j] != sigs[order[:-1], j])
        first = np.empty(n, np.int64)
        first[order] = order[np.flatnonzero(new)[np.cumsum(new) - 1]]
        at = np.flatnonzero((to == every) & ~named & (first != every) & (to[first] == first))
        at = at[_counted(sigs[at] == sigs[first[at]]) * 2 >= m]
        to[at] = first[at]
        named[first[at]] = True
    return to


def likes(sigs: DataFrame, key: str, m: int, min_agree: int, rows: int) -> DataFrame:
    """Sets k of like signatures that a task meets: their members, the items that any of them has, each with its largest weight, and the pairs x, y of members with agree."""
    kind = sigs.schema[key].dataType.simpleString()
    items, compare = argmins(m), agreeing(rows, min_agree)

    def lists(parts: list[np.ndarray], type_: pa.DataType) -> pa.ListArray:
        return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, parts)]).astype(np.int32)), pa.array(np.concatenate([np.empty(0, np.int64), *parts]), type_))

    def run(batches):
        named = TaskContext.get().partitionId() << 33
        for whole in batches:
            for begin in range(0, whole.num_rows, WINDOW):
                batch = whole.slice(begin, WINDOW)
                own = np.array(list(overlap._rows(batch.column(1))), np.int32).reshape(-1, m)
                to = _alike(own)
                order = np.argsort(to, kind="stable")
                rank = np.arange(len(to)) - np.searchsorted(to[order], to[order])
                cut = np.flatnonzero(rank % LIKE == 0)
                sets = np.split(order, cut[1:])
                x, y = (np.concatenate([np.empty(0, np.int64), *[s[np.triu_indices(len(s), 1)[side]] for s in sets if len(s) > 1]]) for side in (0, 1))
                at, (agree,) = compare(own, own, x, y)
                place, of = np.empty(len(to), np.int64), np.empty(len(to), np.int64)
                place[order], of[order] = rank % LIKE, np.cumsum(rank % LIKE == 0) - 1
                met = np.searchsorted(of[x[at]], np.arange(1, len(sets)))
                found, weights = [], []
                for s in sets:
                    item, weight = (np.concatenate(c) for c in zip(*[items(own[i]) for i in s], strict=True))
                    by = np.lexsort((-weight, item))
                    by = by[np.append(True, item[by[1:]] != item[by[:-1]])]
                    found.append(item[by])
                    weights.append(weight[by])
                members = pa.ListArray.from_arrays(pa.array(np.append(cut, len(order)).astype(np.int32)), batch.column(0).take(pa.array(order)))
                pairs = [lists(np.split(v, met), pa.int32()) for v in (place[x[at]], place[y[at]], agree)]
                yield pa.RecordBatch.from_arrays([pa.array(named + np.arange(len(sets))), members, lists(found, pa.int32()), lists(weights, pa.int32()), *pairs], ["k", "members", "s", "w", "x", "y", "agree"])
                named += len(sets)

    return sigs.select(key, "sig").where(F.col(key).isNotNull()).mapInArrow(run, f"k long, members array<{kind}>, s array<int>, w array<int>, x array<int>, y array<int>, agree array<int>")


def _by_likes(sigs: DataFrame, key: str, m: int, min_agree: int, rows: int) -> DataFrame:
    """near_signatures() through sets of like signatures: what one set alone has is looked up nowhere, its own pairs are compared where it is made.

    Two members agree in no more places than the weight that their sets share.  Sets that look up a frequent item meet each other by blocks, all others by a join of their items.
    """
    from ..sources.tables import discard, made, release, stored

    like = stored(likes(sigs, key, m, min_agree, rows))
    table = overlap.rarity(like, "s", overlap.set_items)
    head = stored(overlap.like_postings(like, table, min_agree))
    table.destroy()
    named = stored(like.select("k", "members", "x", "y", "agree"), "likes")
    discard(like)
    reach = min_agree - overlap.KEPT * min_agree
    few = head.where("not hot").select("k", "s", "w", "n")
    pairs = stored(overlap.meeting(few, few, "x < y and not (nx and ny)", str(reach)).toDF("a", "b"))
    hot = stored(head.where("n").select("k", "s", "w"))
    discard(head)
    compare, told = overlap.between_members(m, agreeing(rows, min_agree)), "i int, j int, agree int"
    own = named.select("k", F.posexplode("members").alias("i", key))

    def values(some: DataFrame) -> DataFrame:
        met = sigs.select(key, "sig").join(overlap.at_hand(stored(own.join(overlap.at_hand(some), "k", "left_semi"), "members")), key)
        each = met.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("i", "sig"))).alias("e"))
        once = F.filter("e", lambda e, n: (n == 0) | (e["i"] != F.get(F.col("e"), n - 1)["i"]))  # a repeated row is one member
        return each.select("k", F.flatten(once["sig"]).alias("v"))

    def only(df: DataFrame, what: str) -> DataFrame:
        since = made()
        out = stored(df(), what)
        release(sigs.sparkSession, since)  # what it was made from
        return out

    light = only(lambda: overlap.compared(pairs, values(pairs.select(F.col("a").alias("k")).union(pairs.select("b")).distinct()), "k", "v", compare, told), "light")
    discard(pairs)
    heavy = only(lambda: overlap.by_blocks(values(hot.select("k").distinct()), hot, reach, compare, told), "heavy")
    discard(hot)
    whole = named.select("k", "members")
    at = lambda place: F.element_at("members", F.col(place) + 1)
    across = light.unionByName(heavy).join(whole.withColumnRenamed("k", "a"), "a").select("b", "j", "agree", at("i").alias("p")).join(whole.withColumnRenamed("k", "b"), "b").select("p", at("j").alias("q"), "agree")
    inside = named.select("members", F.explode(F.arrays_zip("x", "y", "agree")).alias("e")).select(*[F.element_at("members", F.col(f"e.{c}") + 1).alias(n) for c, n in (("x", "p"), ("y", "q"))], "e.agree")
    met = across.unionByName(inside).where("p <> q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), "agree")
    return met.dropDuplicates(["a", "b"]).withColumn("est_jaccard", F.col("agree") / F.lit(m))


#: Wanted signatures that every task gets whole, with their buckets (4 kB each); more of them meet the others in joins.
WANTED = 8192


def _codes(sigs: np.ndarray, rows: int) -> np.ndarray:
    """buckets() of each row, by band."""
    n = sigs.shape[1] // rows
    out = np.tile(np.arange(n, dtype=np.uint64), (len(sigs), 1))
    for k in range(rows):
        out = (out ^ sigs[:, k : n * rows : rows].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out


def near_wanted(sigs: DataFrame, wanted: DataFrame, key: str = "record_id", m: int = 500, min_agree: int = 150, rows: int = 2) -> DataFrame:
    """The pairs of near_signatures that have a key of ``wanted``: those signatures and their buckets go to every task,
    where all others stream past them, so that no candidate is stored or moved."""
    few = wanted.select(key).where(F.col(key).isNotNull()).distinct()
    if few.count() > WANTED:
        return near_signatures(sigs, key, m, min_agree, rows, new=few)
    kind = sigs.schema[key].dataType.simpleString()
    own = sigs.select(key, "sig").join(F.broadcast(few), key, "left_semi").toArrow().combine_chunks()
    keys = own.column(0).to_numpy()
    table = np.array([*own.column(1).to_pylist()], np.int32).reshape(len(keys), m)
    codes = _codes(table, rows)
    order = np.argsort(codes, axis=None)
    # bucket codes in order, and the place of the signature that has each
    index = sigs.sparkSession.sparkContext.broadcast((keys, table, codes.ravel()[order], (order // max(codes.shape[1], 1)).astype(np.int32)))
    compare = agreeing(rows, min_agree)

    def run(batches):
        keys, table, codes, at = index.value
        known = set(keys.tolist())
        for batch in batches:
            left, right, agree = [], [], []
            names = batch.column(0).to_pylist()
            for i, sig in enumerate(overlap._rows(batch.column(1))):
                if names[i] is None or not len(keys):
                    continue
                sig = sig.astype(np.int32).reshape(1, -1)
                own = _codes(sig, rows)[0]
                lo = np.searchsorted(codes, own)
                n = np.searchsorted(codes, own, "right") - lo
                met = np.zeros(len(keys), bool)
                met[at[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]] = True
                if names[i] in known:  # a pair of two wanted keys comes from its larger one
                    met &= keys < names[i]
                y = np.flatnonzero(met)
                found, (places,) = compare([sig[0]], table, np.zeros(len(y), np.int64), y)
                left.append(np.full(len(found), i))
                right.append(y[found])
                agree.append(places)
            if left:
                x, y = batch.column(0).take(pa.array(np.concatenate(left))), pa.array(keys, batch.column(0).type).take(pa.array(np.concatenate(right)))
                yield pa.RecordBatch.from_arrays([x, y, pa.array(np.concatenate(agree), pa.int32())], ["x", "y", "agree"])

    found = sigs.select(key, "sig").mapInArrow(run, f"x {kind}, y {kind}, agree int")
    return found.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "agree", (F.col("agree") / F.lit(m)).alias("est_jaccard"))


def duplicates(df: DataFrame, key: str = "record_id", shingles: str = "shingles", m: int = 500, min_agree: int = 150, rows: int = 2, only: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(verified pairs of leaders, members): only signatures are stored, those of leaders are compared.

    With ``only``, a table of keys, the pairs are those of their leaders with all others.
    """
    from ..sources.tables import discard, stored

    sigs = stored(minhash(df, key, shingles, m))
    group = stored(members(sigs, key))
    leaders = first_of(sigs, group, key)
    if only is None:
        pairs = near_signatures(leaders, key, m, min_agree, rows)
    else:
        wanted = group.join(only.select(key).distinct(), key, "left_semi").select(F.col("leader").alias(key))
        pairs = near_wanted(leaders, wanted, key, m, min_agree, rows)
    pairs = stored(pairs)
    discard(sigs)
    return pairs, group


def first_of(sets: DataFrame, group: DataFrame, key: str = "record_id") -> DataFrame:
    """One row of each leader."""
    others = group.where(F.col(key) != F.col("leader")).select(key)
    return sets.join(overlap.at_hand(others), key, "left_anti")


def _shared(left: list[np.ndarray], right: list[np.ndarray], x: np.ndarray, y: np.ndarray):
    found = np.array([(len(np.intersect1d(left[i], right[j], assume_unique=True)), len(left[i]), len(right[j])) for i, j in zip(x.tolist(), y.tolist(), strict=True)], np.int64)
    return np.arange(len(x)), list(found.reshape(-1, 3).T)


def exact_jaccard(df: DataFrame, key: str = "record_id", shingles: str = "shingles", at_least: float = 0.3) -> DataFrame:
    """All pairs a < b of the given similarity or more: a, b, inter, jaccard, containment.

    Two such sets share some of their rarest shingles, so frequent ones give few candidates; each candidate pair's whole
    sets are compared.  Give one record of each group of equal sets, as members() names them.
    """
    from ..sources.tables import discard, stored

    table = overlap.rarity(df, shingles, overlap.set_items)
    t = at_least - 1e-6
    head = stored(overlap.postings(df, key, shingles, overlap.set_items, table, lambda n: t * n))
    sizes = f"x < y and least(nx, ny) >= {t} * greatest(nx, ny) - 1e-6"
    pairs = stored(overlap.meeting(head, head, sizes, f"{t / (1 + t)} * (nx + ny) - {overlap.KEPT * t} * greatest(nx, ny)").toDF("a", "b"))
    discard(head)
    table.destroy()
    return _compared(pairs, df, key, shingles).where(F.col("jaccard") >= at_least)


def _compared(pairs: DataFrame, df: DataFrame, key: str, shingles: str) -> DataFrame:
    """What stored candidate pairs share; their table is deleted."""
    from ..sources.tables import discard

    met = overlap.compared(pairs, df, key, shingles, _shared, "inter int, na int, nb int")
    discard(pairs)
    inter = F.col("inter").cast("long")
    return met.select("a", "b", inter.alias("inter"), F.round(inter / (F.col("na") + F.col("nb") - inter), 6).alias("jaccard"), F.round(inter / F.least("na", "nb"), 6).alias("containment"))


def contained(parts: DataFrame, wholes: DataFrame, key: str = "record_id", shingles: str = "shingles", min_c: float = 0.8) -> DataFrame:
    """part, whole, inter and containment of the parts of which ``min_c`` or more lies in a whole.

    Only shingles of a whole that some part has are moved, and their pairs are counted, not compared again.
    """
    one = wholes.select(F.col(key).alias("b"), F.explode(shingles).alias("s"))
    own = parts.select(F.col(key).alias("a"), F.explode(shingles).alias("s"))
    met = own.join(one.join(own.select("s").distinct(), "s", "left_semi"), "s").groupBy("a", "b").agg(F.count("*").alias("inter"))
    sizes = parts.select(F.col(key).alias("a"), F.size(shingles).alias("n"))
    return met.join(sizes, "a").select(F.col("a").alias("part"), F.col("b").alias("whole"), "inter", F.round(F.col("inter") / F.col("n"), 6).alias("containment")).where(F.col("containment") >= min_c)


def containment(df: DataFrame, key: str = "record_id", shingles: str = "shingles", min_c: float = 0.8) -> DataFrame:
    """Pairs a < b in which most of the smaller set is in the larger; give one record of each group of equal sets.

    Of the smaller set the rarest shingles are looked up among all of the larger.
    """
    from ..sources.tables import stored

    t = min_c - 1e-6
    table = overlap.rarity(df, shingles, overlap.set_items)
    # each is read once, so neither is stored
    every = overlap.postings(df, key, shingles, overlap.set_items, table, lambda n: 0)
    head = overlap.postings(df, key, shingles, overlap.set_items, table, lambda n: t * n)
    met = overlap.meeting(head, every, "x <> y and nx <= ny", f"{t - overlap.KEPT * t} * nx")
    pairs = stored(met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
    table.destroy()
    return _compared(pairs, df, key, shingles).where(F.col("containment") >= min_c)


def _both(pairs: DataFrame, *more: str) -> DataFrame:
    return pairs.select(F.col("a").alias("_x"), F.col("b").alias("_y"), *more).unionByName(pairs.select(F.col("b").alias("_x"), F.col("a").alias("_y"), *more))


def _groups(df: DataFrame, group: DataFrame, base: str, key: str) -> DataFrame:
    """leader, earliest base date and size of each group; counted before the shuffle."""
    return df.select(key, F.col(base).alias("_d")).join(group, key).groupBy("leader").agg(F.min("_d").alias("_m"), F.count("*").alias("_n"))


def content_date(df: DataFrame, pairs: DataFrame, base: str, key: str = "record_id", mode: str = "neighbours", name: str = "content_date", group: DataFrame | None = None) -> DataFrame:
    """Earliest base date of a record and its near-duplicates; mode: direct neighbours, or whole components.

    ``pairs`` are between leaders of ``group`` (key, leader); without it every record is a leader.
    """
    if group is None:
        group = df.select(key, F.col(key).alias("leader")).where(F.col(key).isNotNull())
    size = _groups(df, group, base, key)
    if mode == "components":
        node = components(pairs).select(F.col("node").alias("leader"), "comp")
        wide = size.join(node, "leader", "left").withColumn("_c", F.coalesce("comp", "leader"))
        near = wide.groupBy("_c").agg(F.min("_m").alias("_m"), F.sum("_n").alias("_n")).join(wide.select("_c", "leader"), "_c").select("leader", "_m", "_n")
    else:
        linked = _both(pairs).join(size.select(F.col("leader").alias("_y"), F.col("_m").alias("_d"), F.col("_n").alias("_k")), "_y").groupBy(F.col("_x").alias("leader")).agg(F.min("_d").alias("_d"), F.sum("_k").alias("_k"))
        near = size.join(linked, "leader", "left").select("leader", F.least("_m", "_d").alias("_m"), (F.col("_n") + F.coalesce("_k", F.lit(0))).alias("_n"))
    met = df.join(group.select(F.col(key).alias("_key"), "leader").join(near, "leader").select("_key", "_m", "_n"), F.col(key) == F.col("_key"), "left")
    return met.withColumn(name, F.least(base, "_m")).withColumn("n_duplicates", F.coalesce(F.col("_n") - 1, F.lit(0))).drop("_key", "_m", "_n")


def components(pairs: DataFrame) -> DataFrame:
    """node and comp, its component's smallest node; each round is written before the next."""
    from ..sources.tables import discard, stored

    both = stored(pairs.select("a", "b").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    last = labels = stored(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("comp")))
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("comp").alias("c"))
        step = labels.join(near, "node").select("node", F.col("comp").alias("old"), F.least("comp", "c").alias("comp"))
        jump = step.join(labels.select(F.col("node").alias("comp"), F.col("comp").alias("c")), "comp", "left")
        now = stored(jump.select("node", "old", F.least("comp", F.coalesce("c", "comp")).alias("comp")))
        discard(last)
        last, labels = now, now.select("node", "comp")
        if now.where("old <> comp").isEmpty():
            discard(both)
            return labels


def combined_date(df: DataFrame, dedup: str = "dedup_date", content: str = "content_date", name: str = "combined_date") -> DataFrame:
    return df.withColumn(name, F.least(dedup, content))


def graph_date(df: DataFrame, pairs: DataFrame, group: DataFrame, base: str, keys: list[Column], key: str = "record_id", name: str = "graph_date") -> DataFrame:
    """Earliest base date of all records that chains of metadata keys and near-duplicates connect.

    Records point to the first record of their key and to the leader of their group; these edges, one or two a
    record, and the verified pairs make the graph.  Records without a whole key have no edge of that kind.
    """
    named = df.select(key, *[c.alias(f"_k{i}") for i, c in enumerate(keys)])
    names = [f"_k{i}" for i in range(len(keys))]
    whole = named.where(" and ".join(f"coalesce({c} <> '', false)" for c in names))
    by_key = whole.join(whole.groupBy(*names).agg(F.min(key).alias("a")), names).select("a", F.col(key).alias("b"))
    edges = by_key.unionByName(group.select(F.col("leader").alias("a"), F.col(key).alias("b"))).unionByName(pairs.select("a", "b")).where("a <> b")
    return content_date(df, edges, base, key, "components", name).drop("n_duplicates")


def threshold_grid(df: DataFrame, pairs: DataFrame, base: str, gold: str, grid: list[int], key: str = "record_id", fold: str | None = None, group: DataFrame | None = None) -> DataFrame:
    """Mean error of the content date for each threshold, all from one table of verified pairs with ``agree``."""
    full = dates_by_threshold(df.where(F.col(gold).isNotNull()), df, pairs, base, grid, key, group).withColumn("_e", F.abs(F.col("content") - F.col(gold)))
    return full.groupBy("k", *([fold] if fold else [])).agg(F.count("*").alias("n"), F.round(F.avg("_e"), 6).alias("mae"))


def dates_by_threshold(wanted: DataFrame, df: DataFrame, pairs: DataFrame, base: str, grid: list[int], key: str = "record_id", group: DataFrame | None = None) -> DataFrame:
    """Rows of ``wanted`` for each threshold k, with ``content``, their content date among ``df`` at that threshold."""
    spark = df.sparkSession
    if group is None:
        group = df.select(key, F.col(key).alias("leader"))
    size = _groups(df, group, base, key).select("leader", "_m")
    ks = F.broadcast(spark.range(1).select(F.explode(F.array(*[F.lit(k) for k in grid])).alias("k")))
    near = _both(pairs, "agree").join(size.select(F.col("leader").alias("_y"), F.col("_m").alias("_d")), "_y").join(ks, F.col("agree") >= F.col("k")).groupBy(F.col("_x").alias("leader"), "k").agg(F.min("_d").alias("_d"))
    led = wanted.join(group.select(F.col(key).alias("_key"), "leader"), F.col(key) == F.col("_key"), "left").drop("_key").join(size, "leader", "left")
    return led.crossJoin(ks).join(near, ["leader", "k"], "left").withColumn("content", F.least(base, "_m", "_d")).drop("_m", "_d", "leader")


def best_threshold(grid: DataFrame) -> int:
    """Smallest error; ties to the larger threshold."""
    return grid.groupBy("k").agg(F.avg("mae").alias("m")).orderBy("m", F.desc("k")).first()["k"]
