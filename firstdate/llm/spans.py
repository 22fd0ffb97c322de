"""Suffix-array dedup of byte spans: longest previous factors of ``length`` bytes or more.

The windows of ``length`` bytes of all documents are dealt to groups by content: each window belongs to the
smallest hash among its ``seed``-byte strings, and consecutive windows with the same smallest string travel as
one piece.  Equal windows always meet in one group.  Pieces whose whole content stands twice are settled by
their digest, first within each Arrow batch, so that a hot group is pre-aggregated before the shuffle, then by group
and digest together, so that no group lands in one task; the distinct pieces of a group that differ are fetched from
the texts and put into one suffix array per bounded run of groups.  There the previous and next smaller positions in
suffix order give each window's longest previous factor, and the windows where it is ``length`` or more go.

A group of more distinct pieces than HOT would not fit one array; its windows are compared by digest in a
partial aggregate instead, with the same result.  Texts move only if a fixed-size filter says that they
have a piece to fetch or a span to lose.

keep="first" removes later copies and keeps the first in the order (id, digest, position); keep="none" removes
every copy.

Defined results: null text counts as empty; texts shorter than ``length`` stay whole; null ids come first in
the order; rows that agree in id and text count as copies of each other with keep="none" and as one document
with keep="first"; other columns pass through ``removed``, whatever their names.  Long texts are cut into
overlapping parts, so memory does not grow with them.  Documents are told apart by id and a 64-bit digest of the text.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import BATCH_BYTES, stored
from . import kernel as K
from .members import kept, members
from .suffix import longest_previous_factors, prefix_ranks

LENGTH = 200
SEED = 64
#: Distinct pieces of one group beyond which its windows are compared by an aggregate.
HOT = 4_000
#: Bytes of pieces in one suffix array.
ARRAY_BYTES = 1 << 19
#: Windows of a long text that are handled at once; work arrays have about 80 bytes for each.
PART = 1 << 20
#: Bytes of short texts that are handled at once.
SLAB = 1 << 18
_POS = np.uint64((1 << 30) - 1)


def pieces(data: np.ndarray, off: np.ndarray, length: int, seed: int):
    """(group, digest, document, first window, number of windows) of each piece of a slab; windows count from the document's start."""
    n = len(data)
    none = np.zeros(0, np.int64)
    if n < length:
        return none.view(np.uint64), none.view(np.uint64), none, none, none
    roll = K.Rolling(data)
    at = np.arange(n - seed + 1)
    h = roll.of(at, at + seed)
    key = (h & ~_POS) | (at.astype(np.uint64) & _POS)
    width, span = 1, length - seed + 1
    while width * 2 <= span:
        key = np.minimum(key[:-width], key[width:])
        width *= 2
    if width < span:
        key = np.minimum(key[: len(key) - (span - width)], key[span - width :])
    size = np.diff(off)
    per = np.maximum(size - length + 1, 0)
    start = np.arange(per.sum()) + np.repeat(off[:-1] - (np.cumsum(per) - per), per)
    doc = np.repeat(np.arange(len(size)), per)
    place = start + ((key[start] - start.astype(np.uint64)) & _POS).astype(np.int64)
    fresh = np.ones(len(start), bool)
    fresh[1:] = (place[1:] != place[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(fresh)
    count = np.diff(np.append(first, len(start)))
    lo = start[first]
    return h[place[first]], roll.of(lo, lo + count + length - 1), doc[first], lo - off[doc[first]], count


def _merged(doc, lo, n):
    """Runs of windows of one document that touch or overlap, joined; input sorted by document and place."""
    if not len(doc):
        return doc, lo, n
    end = lo + n
    fresh = np.ones(len(doc), bool)
    fresh[1:] = (doc[1:] != doc[:-1]) | (lo[1:] > end[:-1])
    b = np.flatnonzero(fresh)
    return doc[b], lo[b], np.append(end[b[1:] - 1], end[-1]) - lo[b]


def _pieces_of(keyed: DataFrame, kind: str, length: int, seed: int, first: bool) -> DataFrame:
    """Pieces (kind 0, one for each content and batch) and windows already known as copies (kind 1)."""

    def run(batches):
        for batch in batches:
            data, off = K.utf8(batch.column(2))
            parts = [[], [], [], [], []]
            for i, j in K.slabs(off, SLAB):
                # a text of more windows than PART comes in parts that share length - 1 bytes
                for a in range(int(off[i]), max(int(off[j]) - length + 1, int(off[i]) + 1), PART) if j == i + 1 else (int(off[i]),):
                    if j == i + 1:
                        cut = np.array([a, min(a + PART + length - 1, off[j])])
                    else:
                        cut = off[i : j + 1]
                    got = list(pieces(data[cut[0] : cut[-1]], cut - cut[0], length, seed))
                    got[2] = got[2] + i
                    got[3] = got[3] + (cut[0] - off[i] if j == i + 1 else 0)
                    for p, g in zip(parts, got, strict=True):
                        p.append(g)
            if not parts[0]:
                continue
            h, c, doc, lo, n = (np.concatenate(p) for p in parts)
            ids, keys = batch.column(0), batch.column(1).to_numpy(zero_copy_only=False)
            # earliest piece of each content first: by id (nulls first), key and place
            rank = np.empty(batch.num_rows, np.int64)
            by = pa.table({"i": ids, "k": batch.column(1)}).combine_chunks()
            import pyarrow.compute as pc

            rank[pc.sort_indices(by, sort_keys=[("i", "ascending"), ("k", "ascending")], null_placement="at_start").to_numpy()] = np.arange(batch.num_rows)
            place = (rank[doc].astype(np.uint64) << np.uint64(32)) | lo.astype(np.uint64)
            both = K.mix(h + K.mix(c))
            o = np.argsort(place)
            o = o[np.argsort(both[o], kind="stable")]
            s = both[o]
            new = np.ones(len(s), bool)
            new[1:] = s[1:] != s[:-1]
            twin = ~new
            if first:
                # rows of the same id and text are one document
                lead = np.maximum.accumulate(np.where(new, np.arange(len(s)), 0))
                twin &= (keys[doc[o]] != keys[doc[o[lead]]]) | (lo[o] != lo[o[lead]])
            else:
                twin[:-1] |= ~new[1:]
            flagged = np.sort(o[twin])
            d, a, m = _merged(doc[flagged], lo[flagged], n[flagged])
            send = o[new]
            for kind_, dd, aa, mm, hh, cc in ((0, doc[send], lo[send], n[send], h[send], c[send]), (1, d, a, m, None, None)):
                if len(dd):
                    blank = pa.nulls(len(dd), pa.int64())
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(dd), kind_, np.int8)), blank if hh is None else pa.array(hh.view(np.int64)), blank if cc is None else pa.array(cc.view(np.int64)), ids.take(pa.array(dd)), pa.array(keys[dd]), pa.array(aa.astype(np.int32)), pa.array(mm.astype(np.int32))],
                        ["kind", "h", "c", "id", "key", "lo", "n"],
                    )

    return keyed.mapInArrow(K.tidy(run), f"kind byte, h long, c long, id {kind}, key long, lo int, n int")


def _settle(sorted_pieces: DataFrame, kind: str, first: bool) -> DataFrame:
    """From pieces sorted by group, content and order: copies (kind 1), and the first piece of each content (kind 2).

    Streams with one row of memory, which shows whether the next batch goes on with its content.
    """

    def run(batches):
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            full = batch if last is None else pa.concat_batches([last, batch])
            skip = 0 if last is None else 1
            h, c = (full.column(i).to_numpy(zero_copy_only=False) for i in (1, 2))
            key, lo = (full.column(i).to_numpy(zero_copy_only=False) for i in (4, 5))
            same = np.zeros(len(h), bool)
            same[1:] = (h[1:] == h[:-1]) & (c[1:] == c[:-1])
            twin = same.copy()
            if first:
                twin[1:] &= (key[1:] != key[:-1]) | (lo[1:] != lo[:-1])
            else:
                twin[:-1] |= same[1:]
            lead = np.flatnonzero(~same[skip:]) + skip
            for k, chosen in ((1, full.filter(pa.array(twin))), (2, full.take(pa.array(lead)))):
                if chosen.num_rows:
                    yield chosen.set_column(0, "kind", pa.array(np.full(chosen.num_rows, k, np.int8)))
            last = full.slice(full.num_rows - 1)

    return sorted_pieces.mapInArrow(K.tidy(run), f"kind byte, h long, c long, id {kind}, key long, lo int, n int")


def _fetch(keyed: DataFrame, wanted: DataFrame, kind: str, length: int) -> DataFrame:
    """The bytes of the wanted pieces; each text that has some meets the list of its own pieces."""
    per = stored(wanted.groupBy("id", "key").agg(F.collect_list(F.struct("h", "lo", "n")).alias("cuts")), "cuts")

    def run(batches):
        for batch in batches:
            raw, off = K.utf8(batch.column(2))
            text = raw.tobytes()
            cuts = batch.column(3)
            bounds = cuts.offsets.to_numpy()
            flat = cuts.flatten()
            h, lo, n = (flat.field(i).to_numpy(zero_copy_only=False) for i in range(3))
            doc = np.repeat(np.arange(batch.num_rows), np.diff(bounds))
            a = off[doc] + lo
            frag = [text[x : x + y + length - 1] for x, y in zip(a.tolist(), n.tolist(), strict=True)]
            take = pa.array(doc)
            yield pa.RecordBatch.from_arrays([pa.array(h), batch.column(0).take(take), batch.column(1).take(take), pa.array(lo), pa.array(n), pa.array(frag, pa.binary())], ["h", "id", "key", "lo", "n", "frag"])

    own = kept(keyed, "key", members(per.select("key"))).dropDuplicates(["id", "key"])
    met = own.join(per.select(F.col("id").alias("_id"), F.col("key").alias("_key"), "cuts"), (F.col("key") == F.col("_key")) & F.col("id").eqNullSafe(F.col("_id")))
    return met.select("id", "key", "text", "cuts").mapInArrow(K.tidy(run), f"h long, id {kind}, key long, lo int, n int, frag binary")


def _array_matches(frags: DataFrame, kind: str, length: int, first: bool) -> DataFrame:
    """id, key, lo and n of windows with an earlier (or any other) match, by one suffix array for each run of whole groups."""

    def solve(table):
        raw = table.column(5).to_pylist()
        sizes = np.array([len(x) for x in raw])
        stop = np.cumsum(sizes)
        data = np.frombuffer(b"".join(raw), np.uint8)
        at, rank = prefix_ranks(data, np.repeat(stop, sizes), length)
        import pyarrow.compute as pc

        order = np.empty(len(raw), np.int64)
        order[pc.sort_indices(table.select(["id", "key", "lo"]), sort_keys=[("id", "ascending"), ("key", "ascending"), ("lo", "ascending")], null_placement="at_start").to_numpy()] = np.arange(len(raw))
        piece = np.searchsorted(stop, at, side="right")
        inner = at - (stop - sizes)[piece]
        earlier, other = longest_previous_factors(rank, (order[piece] << 24) + inner)
        hit = earlier if first else other
        piece, inner = piece[hit], inner[hit]
        o = np.lexsort((inner, piece))
        d, a, m = _merged(piece[o], inner[o], np.ones(len(o), np.int64))
        keys, lo = table.column(2).to_numpy(), table.column(3).to_numpy()
        ids = table.column(1).combine_chunks()
        return pa.RecordBatch.from_arrays([ids.take(pa.array(d)), pa.array(keys[d]), pa.array((lo[d] + a).astype(np.int32)), pa.array(m.astype(np.int32))], ["id", "key", "lo", "n"])

    def run(batches):
        held, size = [], 0
        for batch in batches:
            while batch.num_rows:
                if size < ARRAY_BYTES:
                    step = min(batch.num_rows, 500)
                    held.append(batch.slice(0, step))
                    size += held[-1].nbytes
                    batch = batch.slice(step)
                    continue
                # full: close the array at the end of the last group that is complete
                h = batch.column(0).to_numpy()
                tail = held[-1].column(0)[-1].as_py()
                rest = int(np.argmax(h != tail)) if (h != tail).any() else batch.num_rows
                if rest:
                    held.append(batch.slice(0, rest))
                batch = batch.slice(rest)
                if batch.num_rows:
                    yield solve(pa.Table.from_batches(held))
                    held, size = [], 0
        if held:
            yield solve(pa.Table.from_batches(held))

    return frags.repartition("h").sortWithinPartitions("h").mapInArrow(K.tidy(run), f"id {kind}, key long, lo int, n int")


def _digest_matches(frags: DataFrame, kind: str, length: int, first: bool) -> DataFrame:
    """The same for groups of very many distinct pieces, by digests of their windows in a partial aggregate."""

    def run(batches):
        for batch in batches:
            for sub in (batch.slice(i, 500) for i in range(0, batch.num_rows, 500)):
                raw, n = sub.column(5).to_pylist(), sub.column(4).to_numpy()
                begin = np.cumsum([0, *map(len, raw)])[:-1]
                roll = K.Rolling(np.frombuffer(b"".join(raw), np.uint8))
                own = np.repeat(np.arange(len(raw)), n)
                inner = np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)
                at = begin[own] + inner
                take = pa.array(own)
                yield pa.RecordBatch.from_arrays([sub.column(0).take(take), pa.array(roll.of(at, at + length).view(np.int64)), sub.column(1).take(take), sub.column(2).take(take), pa.array((sub.column(3).to_numpy()[own] + inner).astype(np.int32))], ["h", "w", "id", "key", "lo"])

    rows = stored(frags.mapInArrow(K.tidy(run), f"h long, w long, id {kind}, key long, lo int"), "windows")
    seen = rows.groupBy("h", "w").agg(F.count("*").alias("m"), F.min(F.struct("id", "key", "lo")).alias("f")).where("m > 1")
    hit = rows.join(seen, ["h", "w"])
    if first:
        hit = hit.where("not (key = f.key and lo = f.lo)")
    return hit.select("id", "key", "lo", F.lit(1).alias("n"))


def _keyed(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.col(key).alias("id"), F.xxhash64(key, text).alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"))


def copies(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, seed: int = SEED, keep: str = "first") -> DataFrame:
    """id, key (digest of id and text) and the list of window runs to remove."""
    kind, first = docs.schema[key].dataType.simpleString(), keep == "first"
    keyed = _keyed(docs, key, text)
    cut = stored(_pieces_of(keyed, kind, length, seed, first), "pieces", BATCH_BYTES)
    settled = stored(_settle(cut.where("kind = 0").repartition("h", "c").sortWithinPartitions("h", "c", "id", "key", "lo"), kind, first), "settled")
    found = cut.where("kind = 1").unionByName(settled.where("kind = 1")).select("id", "key", "lo", "n")
    # groups of several contents; their sizes are counted before the shuffle
    groups = stored(settled.where("kind = 2").groupBy("h").agg(F.count("*").alias("m")).where("m > 1"), "groups")
    several = kept(settled.where("kind = 2").select("h", "id", "key", "lo", "n"), "h", members(groups.select("h"))).join(groups, "h")
    found = found.unionByName(_array_matches(_fetch(keyed, several.where(F.col("m") <= HOT), kind, length), kind, length, first))
    hot = groups.where(F.col("m") > HOT)
    if not hot.isEmpty():
        found = found.unionByName(_digest_matches(_fetch(keyed, several.where(F.col("m") > HOT), kind, length), kind, length, first))
    return stored(found.groupBy("id", "key").agg(F.collect_list(F.struct("lo", "n")).alias("runs")), "runs", BATCH_BYTES)


def _kept(raw: np.ndarray, runs, length: int) -> tuple[np.ndarray, int]:
    """Mask of the bytes that stay, and the number of removed runs."""
    if runs is None or not len(runs):
        return np.ones(len(raw), bool), 0
    lo, n = runs.field(0).to_numpy(zero_copy_only=False).astype(np.int64), runs.field(1).to_numpy(zero_copy_only=False)
    gone = K.covered(lo, n + length - 1, len(raw))
    return ~gone, int((np.diff(np.concatenate(([False], gone)).astype(np.int8)) == 1).sum())


def _with_runs(rows: DataFrame, id_: str, runs: DataFrame):
    """(rows that surely lose nothing, the others with their runs or null); ``rows`` has a column key."""
    some = members(runs.select("key"))
    met = kept(rows, "key", some).join(runs.select(F.col("id").alias("_id"), F.col("key").alias("_key"), F.col("runs").alias("_runs")), (F.col("key") == F.col("_key")) & F.col(id_).eqNullSafe(F.col("_id")), "left")
    return kept(rows, "key", some, inside=False), met.select(*[F.col(c) for c in rows.columns], "_runs")


def report(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, keep: str = "none") -> DataFrame:
    """key, n_bytes, n_removed, n_spans and kept_sha256 of every row."""
    kind = docs.schema[key].dataType.simpleString()
    whole, cut = _with_runs(_keyed(docs, key, text), "id", copies(docs, key, text, length, keep=keep))

    def run(batches):
        for batch in batches:
            raw, off = K.utf8(batch.column(1))
            removed, spans, digest = [], [], []
            for i in range(batch.num_rows):
                own = raw[off[i] : off[i + 1]]
                mask, s = _kept(own, batch.column(2)[i].values if batch.column(2)[i].is_valid else None, length)
                left = own[mask] if s else own
                removed.append(len(own) - len(left))
                spans.append(s)
                digest.append(hashlib.sha256(left.tobytes()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(off)), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digest, pa.string())], [key, "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    zero = F.lit(0).cast("long")
    plain = whole.select(F.col("id").alias(key), F.octet_length("text").cast("long").alias("n_bytes"), zero.alias("n_removed"), zero.alias("n_spans"), F.sha2("text", 256).alias("kept_sha256"))
    return plain.unionByName(cut.select("id", "text", "_runs").mapInArrow(K.tidy(run), f"`{key}` {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string"))


def removed(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, keep: str = "first") -> DataFrame:
    """``docs`` with the copied spans cut out of the text; documents of which nothing is left go.

    A cut that would split a character takes the whole character with it.
    """
    names = docs.columns
    at, id_at = names.index(text), names.index(key)
    # columns by place, so that no name of the rows' own can clash
    rows = docs.select(F.xxhash64(key, text).alias("key"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)])
    whole, cut = _with_runs(rows, f"c{id_at}", copies(docs, key, text, length, keep=keep))

    def run(batches):
        for batch in batches:
            column, runs = batch.column(at), batch.column(len(names))
            new, stay = [], []
            raw, off = K.utf8(column)
            for i in range(batch.num_rows):
                own = raw[off[i] : off[i + 1]]
                mask, s = _kept(own, runs[i].values if runs[i].is_valid else None, length)
                new.append((own[mask].tobytes().decode("utf-8", "ignore")) if s else column[i].as_py())
                stay.append(not s or bool(new[-1].strip()))
            out = pa.RecordBatch.from_arrays([pa.array(new, pa.string()) if k == at else batch.column(k) for k in range(len(names))], names)
            yield out.filter(pa.array(stay, pa.bool_()))

    back = whole.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(names)])
    return back.union(cut.select(*[f"c{i}" for i in range(len(names))], "_runs").mapInArrow(K.tidy(run), docs.schema))


#: The report with keep="none"; windows are compared as strings of hexadecimal digits.
SQL = rf"""
with d as materialized (select row_number() over () as r, doc_id, hex(encode(coalesce(text, ''))) as x from documents),
w as materialized (select r, p, md5(substr(x, 2 * p + 1, {2 * LENGTH})) as m from (select r, x, unnest(range(0, len(x) // 2 - {LENGTH} + 1)) as p from d where len(x) >= {2 * LENGTH})),
twice as (select m from w group by m having count(*) > 1),
hit as (select r, p from w join twice using (m)),
edge as (select *, case when p <= lag(p) over (partition by r order by p) + {LENGTH} then 0 else 1 end as fresh from hit),
numbered as (select *, sum(fresh) over (partition by r order by p rows unbounded preceding) as k from edge),
span as materialized (select r, k, min(p) as a, max(p) + {LENGTH} as b from numbered group by r, k),
gap as (select r, k, coalesce(lag(b) over (partition by r order by k), 0) as a, a as b from span),
per as (select r, count(*) as n_spans, cast(sum(b - a) as bigint) as n_removed, max(b) as last from span group by r),
left_over as (select r, string_agg(substr(x, 2 * a + 1, 2 * (b - a)), '' order by a) as x from (
  select d.r, x, a, b from gap join d using (r) union all select d.r, x, last, len(x) // 2 from per join d using (r)) group by r)
select doc_id, cast(len(d.x) // 2 as bigint) as n_bytes, coalesce(n_removed, 0) as n_removed, coalesce(n_spans, 0) as n_spans, sha256(from_hex(coalesce(l.x, d.x))) as kept_sha256
from d left join per using (r) left join left_over l using (r)
"""
