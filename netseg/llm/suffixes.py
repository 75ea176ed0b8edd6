"""Exact substring dedup by a suffix sort.

A byte goes if a 100-byte string around it also starts earlier.  Hashes find
candidates; no byte goes before bytes have been compared.

1. Anchors.  Of each 100-byte string the smallest q-gram hash is its anchor, so
   equal strings have equal anchors.  Only anchors that repeat in the corpus stay.
2. Contexts.  All strings with an anchor at p lie in the bytes around p.  If a
   context with the same hash starts earlier, the two are a candidate copy.
   Neighbouring ones with one distance are joined to runs, the bytes of the
   earlier run are brought to the later one, and equal runs go as a whole.  A
   run that differs is a collision: all contexts with its anchors are sorted.
3. Suffix sort.  The first context of each kind is sorted with the other kinds
   of its anchor: the strings in them (but for those whose core of some 90 bytes
   no other context has) as suffixes.  Those with equal hashes are sorted as one,
   by eight bytes at a time, each time only those equal so far.  Then neighbours
   are compared by their bytes: an order that the bytes do not bear out is a
   collision, and its strings are grouped by their bytes.  All but the first in corpus order of equal strings go.

An anchor with very many kinds of context (a passage in a large part of the
corpus, between texts that differ) is not sorted in one task: its strings
become rows grouped by their bytes, which are combined before the shuffle.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import PrefixHash, Texts, mix, pieces, running_min, winnowed
from .storage import Scratch, small_batches

U64 = np.uint64
EDGE, SPAN, COLLISION, HOT_EDGE = range(4)


@dataclass(frozen=True)
class SubstringDedup:
    """Settings.  Fewer ``hash_bits`` force collisions, to test that they change no result."""

    length: int = 100
    q: int = 24
    core: int = 11
    bucket: int = 4000
    hot: int = 20000
    hash_bits: int = 64

    @property
    def width(self) -> int:
        """q-grams of one string."""
        return self.length - self.q + 1

    def hashed(self, data: np.ndarray) -> PrefixHash:
        return PrefixHash(data) if self.hash_bits == 64 else _ShortHash(data, self.hash_bits)


class _ShortHash(PrefixHash):
    def __init__(self, data: np.ndarray, bits: int):
        super().__init__(data)
        self.mask = U64((1 << bits) - 1)

    def raw(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return super().raw(a, b) & self.mask


def _anchors(texts: Texts, opts: SubstringDedup) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(h, at, owner): hash, place in the data and text of each anchor of texts of at least ``length`` bytes."""
    h = np.full(len(texts.data), np.iinfo(U64).max, dtype=U64)
    found = PrefixHash(texts.data).windows(opts.q)
    h[: len(found)] = found
    for back in range(1, opts.q):  # a q-gram does not leave its text
        at = texts.start[1:] - back
        h[at[(at >= texts.start[:-1])]] = np.iinfo(U64).max
    at = np.flatnonzero(winnowed(h, opts.width))
    owner = np.searchsorted(texts.start, at, side="right") - 1
    good = (texts.sizes[owner] >= opts.length) & (at + opts.q <= texts.start[owner + 1])
    return h[at[good]], at[good], owner[good]


def anchor_counts(rows: DataFrame, opts: SubstringDedup) -> DataFrame:
    """(h, n): how often each anchor is in some texts; several rows an anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                h, n = np.unique(_anchors(Texts.of(piece.column("text")), opts)[0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(h.astype(np.int64)), pa.array(n.astype(np.int32))], ["h", "n"])

    return rows.select("text").mapInArrow(run, "h long, n int")


def _around(texts: Texts, at: np.ndarray, owner: np.ndarray, opts: SubstringDedup) -> tuple[np.ndarray, np.ndarray]:
    """The borders of the context of each anchor: all bytes of its strings."""
    return np.maximum(at - (opts.length - opts.q), texts.start[owner]), np.minimum(at + opts.length, texts.start[owner + 1])


def contexts(rows: DataFrame, opts: SubstringDedup) -> DataFrame:
    """(h, c, d, x, place, prev): each anchor with the hash of its context; place holds its offset p and the bytes before and after.

    prev is the offset of the last anchor of this text before it with the same
    two hashes, or -1: a text that repeats itself is followed in steps of its period.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                texts = Texts.of(piece.column("text"))
                h, at, owner = _anchors(texts, opts)
                low, high = _around(texts, at, owner, opts)
                shape = (at - low) * 256 + (high - at)
                c = mix(opts.hashed(texts.data).raw(low, high) + shape.astype(U64) * (opts.hash_bits == 64))
                d, x = (piece.column(name).to_numpy()[owner] for name in ("d", "x"))
                p = at - texts.start[owner]
                by = np.lexsort([p, c, h, owner])
                again = np.flatnonzero((h[by[1:]] == h[by[:-1]]) & (c[by[1:]] == c[by[:-1]]) & (owner[by[1:]] == owner[by[:-1]]))
                prev = np.full(len(p), -1, dtype=np.int32)
                prev[by[again + 1]] = p[by[again]]
                columns = [pa.array(v) for v in (h.astype(np.int64), c.astype(np.int64), d, x, (p * 65536 + shape).astype(np.int64), prev)]
                yield pa.RecordBatch.from_arrays(columns, ["h", "c", "d", "x", "place", "prev"])

    return rows.mapInArrow(run, "h long, c long, d long, x long, place long, prev int")


def _words(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number, of which the first byte counts most; zeros follow the data."""
    out = np.zeros(len(data) + 16, dtype=U64)
    out[: len(data)] = data
    for width in (1, 2, 4):
        out[:-width] = (out[:-width] << U64(8 * width)) | out[width:]
    return out


def _word_at(words: np.ndarray, start: np.ndarray, offset: int, most: int) -> np.ndarray:
    """The word at ``offset`` of each suffix, without what lies beyond its first ``most`` bytes."""
    return words[start + offset] >> U64(8 * max(0, offset + 8 - most))


def suffix_order(data: np.ndarray, hashed: PrefixHash, start: np.ndarray, group: np.ndarray, most: int) -> np.ndarray:
    """A stable order of the suffixes by (group, first ``most`` bytes); ``group`` must be ascending.

    Suffixes with equal hashes stand for one.  The others are sorted by their
    first eight bytes, those that are still equal by the next eight, and so on.
    """
    if not len(start):
        return np.arange(0)
    words = _words(data)
    whole = hashed.raw(start, start + most)
    by = np.lexsort([whole, group])
    first = np.flatnonzero(np.append(True, (np.diff(group[by]) != 0) | (whole[by[1:]] != whole[by[:-1]])))
    sizes = np.diff(np.append(first, len(by)))
    at, block = start[by[first]], group[by[first]]
    order = np.arange(len(first))
    place, offset = order, 0
    while True:
        fresh = np.append(True, block[1:] != block[:-1])
        block = np.cumsum(fresh) - 1
        open_ = np.bincount(block)[block] > 1
        place, block = place[open_], block[open_]
        if offset >= most or not len(place):
            break
        word = _word_at(words, at[order[place]], offset, most)
        sub = np.lexsort([word, block])
        order[place] = order[place][sub]
        word = word[sub]
        block = np.cumsum(np.append(True, (block[1:] != block[:-1]) | (word[1:] != word[:-1])))
        offset += 8
    sizes, first = sizes[order], first[order]
    return by[np.repeat(first - (np.cumsum(sizes) - sizes), sizes) + np.arange(len(by))]


def _repeated_cores(hashed: PrefixHash, h: np.ndarray, at: np.ndarray, before: np.ndarray, after: np.ndarray, opts: SubstringDedup) -> np.ndarray:
    """(context, j): whether the bytes that all strings of offsets core * j .. core * (j + 1) - 1 share are also in another context of the anchor."""
    most = opts.length - opts.q
    many = most // opts.core + 1
    out = np.zeros((len(h), many), dtype=bool)
    for j in range(many):
        left, right = j * opts.core, opts.length - min((j + 1) * opts.core - 1, most)
        fits = np.flatnonzero((before >= left) & (after >= right))
        key = mix(hashed.of(at[fits] - left, at[fits] + right) ^ h[fits].astype(U64))
        _, which, times = np.unique(key, return_inverse=True, return_counts=True)
        out[fits, j] = times[which] > 1
    return out


def _strings(data: np.ndarray, low: np.ndarray, before: np.ndarray, after: np.ndarray, opts: SubstringDedup, cores: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(context, start in data) of each string whose smallest q-gram hash is that of the anchor of its context."""
    h = PrefixHash(data).windows(opts.q)
    if len(h) < opts.width:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    least = running_min(h, opts.width)
    steps = np.arange(opts.length - opts.q + 1)
    start = (low + before)[:, None] - steps
    own = (steps <= before[:, None]) & (opts.length - steps <= after[:, None])
    if cores is not None:
        own &= np.repeat(cores, opts.core, axis=1)[:, : len(steps)]
    start = np.where(own, start, 0)
    anchor = h[np.minimum(low + before, len(h) - 1)][:, None]
    own &= least[np.minimum(start, len(least) - 1)] == anchor
    context, step = np.nonzero(own)
    return context, (low + before)[context] - step


def _repeats(data: np.ndarray, s: np.ndarray, group: np.ndarray, length: int) -> np.ndarray:
    """Whether each of the sorted strings also comes before in its group, by their bytes.

    A group whose bytes are not in order was sorted by colliding hashes; its
    strings are then grouped by their bytes, in corpus order (``s`` rises with it).
    """
    same = np.zeros(len(s), dtype=bool)
    wrong = np.zeros(len(s), dtype=bool)
    together = np.flatnonzero(group[1:] == group[:-1])
    words = _words(data)
    equal, later = np.ones(len(together), dtype=bool), np.zeros(len(together), dtype=bool)
    for offset in range(0, length, 8):
        part = np.flatnonzero(equal)
        left, right = (_word_at(words, s[together[part] + i], offset, length) for i in (0, 1))
        equal[part], later[part] = left == right, left > right
    same[together + 1] = equal
    wrong[together + 1] = np.where(equal, s[together] > s[together + 1], later)
    for g in np.unique(group[wrong]):
        members = np.flatnonzero(group == g)
        members = members[np.argsort(s[members], kind="stable")]
        seen: set[bytes] = set()
        for i in members:
            own = data[s[i] : s[i] + length].tobytes()
            same[i] = own in seen
            seen.add(own)
    return same


def _sorted_bucket(opts: SubstringDedup):
    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        with np.errstate(over="ignore"):
            order = np.lexsort([table.column(c).to_numpy() for c in ("p", "x", "d")])
            table = table.take(pa.array(order)).combine_chunks()
            texts = Texts.of(table.column("bytes").chunk(0))
            h, d, x, p, before, after = (table.column(c).to_numpy() for c in ("h", "d", "x", "p", "before", "after"))
            hashed = opts.hashed(texts.data)
            before, after = before.astype(np.int64), after.astype(np.int64)
            cores = _repeated_cores(hashed, h, texts.start[:-1] + before, before, after, opts)
            context, start = _strings(texts.data, texts.start[:-1], before, after, opts, cores)
            gap = before[context] - (start - texts.start[context])
            by = np.lexsort([context, gap, h[context]])
            context, start, gap = context[by], start[by], gap[by]
            fresh = np.append(True, (np.diff(h[context]) != 0) | (np.diff(gap) != 0)) if len(context) else np.zeros(0, dtype=bool)
            group = np.cumsum(fresh)
            done = suffix_order(texts.data, hashed, start, group, opts.length)
            same = _repeats(texts.data, start[done], group[done], opts.length)
            s, owner = start[done][same], context[done][same]
            place = p[owner] - before[owner] + (s - texts.start[owner])
            by = np.lexsort([place, owner])
            owner, place = owner[by], place[by]
            opens = np.append(True, (np.diff(owner) != 0) | (np.diff(place) > 1)) if len(owner) else np.zeros(0, dtype=bool)
            first = np.flatnonzero(opens)
            last = np.append(first[1:], len(owner)) - 1 if len(first) else first
            owner, begin, end = owner[first], place[first], place[last]
        return pa.table({"d": pa.array(d[owner]), "x": pa.array(x[owner]), "s": pa.array(begin.astype(np.int32)), "e": pa.array(end.astype(np.int32))})

    return run


def _slices(data: np.ndarray, low: np.ndarray, high: np.ndarray) -> pa.Array:
    """data[low[i]:high[i]] for every i."""
    offsets = np.concatenate([[0], np.cumsum(high - low)]).astype(np.int64)
    flat = data[np.repeat(low - offsets[:-1], high - low) + np.arange(offsets[-1])]
    return pa.Array.from_buffers(pa.binary(), len(low), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(flat))])


def _string_rows(edges: DataFrame, opts: SubstringDedup) -> DataFrame:
    """(bytes, d, x, s): each string of the contexts as a row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "bytes", 1 << 18):
                texts = Texts.of(piece.column("bytes"))
                d, x, p, before, after = (piece.column(c).to_numpy() for c in ("d", "x", "p", "before", "after"))
                context, start = _strings(texts.data, texts.start[:-1], before.astype(np.int64), after.astype(np.int64), opts)
                place = p[context] - before[context] + (start - texts.start[context])
                yield pa.RecordBatch.from_arrays([_slices(texts.data, start, start + opts.length), pa.array(d[context]), pa.array(x[context]), pa.array(place.astype(np.int32))], ["bytes", "d", "x", "s"])

    return edges.select("bytes", "d", "x", "p", "before", "after").mapInArrow(run, "bytes binary, d long, x long, s int")


def _candidate_runs(found: DataFrame, firsts: DataFrame, opts: SubstringDedup) -> DataFrame:
    """(d, x, s, e, fd, fx, shift, at): bytes s .. e - 1 may equal those of (fd, fx) moved by shift; at holds the anchors in them."""
    earlier = firsts.select("h", "c", F.col("d").alias("fd"), F.col("x").alias("fx"), F.col("place").alias("f"))
    later = found.where("prev < 0").join(earlier, ["h", "c"]).where(F.struct("d", "x", "place") > F.struct("fd", "fx", "f")).select("d", "x", "place", "fd", "fx", F.shiftright("f", 16).alias("fp"))
    inside = found.where("prev >= 0").select("d", "x", "place", F.col("d").alias("fd"), F.col("x").alias("fx"), F.col("prev").cast("long").alias("fp"))
    later = later.unionByName(inside)
    p, before, after = F.shiftright("place", 16), F.shiftright("place", 8).bitwiseAND(F.lit(255)), F.col("place").bitwiseAND(F.lit(255))
    later = later.select("d", "x", "fd", "fx", p.cast("int").alias("p"), (p - before).cast("int").alias("s"), (p + after).cast("int").alias("e"), (F.col("fp") - p).cast("int").alias("shift"))
    pair = ["d", "x", "fd", "fx", "shift"]
    by = Window.partitionBy(*pair).orderBy("s")
    later = later.withColumn("fresh", (F.col("s") > F.coalesce(F.max("e").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(-1))).cast("int"))
    later = later.withColumn("run", F.sum("fresh").over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    runs = later.groupBy(*pair, "run").agg(F.min("s").alias("s"), F.max("e").alias("e"), F.collect_list("p").alias("at")).drop("run")
    return runs.where(F.col("e") - F.col("s") >= opts.length)


def _resolved(texts: DataFrame, opts: SubstringDedup) -> DataFrame:
    """What the bytes of rows (d, x, text, checks, places) say: runs that are equal, anchors of runs that are not, and the contexts asked for."""
    names = ["what", "h", "d", "x", "p", "before", "after", "bytes"]

    def batch(what, h, d, x, p, before, after, body) -> pa.RecordBatch:
        n = len(d)
        fill = lambda v, kind: pa.array(np.broadcast_to(np.asarray(v), n).astype(kind))
        return pa.RecordBatch.from_arrays([fill(what, np.int32), fill(h, np.int64), pa.array(d), pa.array(x), *[fill(v, np.int32) for v in (p, before, after)], body if body is not None else pa.nulls(n, pa.binary())], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                texts = Texts.of(piece.column("text"))
                d, x = piece.column("d").to_numpy(), piece.column("x").to_numpy()
                checks = piece.column("checks")
                owner = np.repeat(np.arange(len(texts)), checks.value_lengths().to_numpy())
                if len(owner):
                    flat = checks.flatten()
                    s, e = (np.asarray(flat.field(i)).astype(np.int64) for i in (0, 1))
                    other, at = Texts.of(flat.field(2)), flat.field(3)
                    good = other.sizes == e - s
                    for i in range(0, len(other.data), 1 << 20):  # bytes of the earlier runs, a piece at a time
                        byte = np.arange(i, min(i + (1 << 20), len(other.data)))
                        check = np.searchsorted(other.start, byte, side="right") - 1
                        mine = np.minimum(texts.start[owner[check]] + s[check] + byte - other.start[check], len(texts.data) - 1)
                        good[check[texts.data[mine] != other.data[byte]]] = False
                    o = owner[good]
                    yield batch(SPAN, 0, d[o], x[o], s[good], 0, e[good] - opts.length, None)
                    which = np.repeat(np.arange(len(owner)), at.value_lengths().to_numpy())
                    bad = ~good[which]
                    if bad.any():
                        o = owner[which[bad]]
                        p = np.asarray(at.flatten())[bad]
                        place = texts.start[o] + p
                        yield batch(COLLISION, PrefixHash(texts.data).of(place, place + opts.q).astype(np.int64), d[o], x[o], p, 0, 0, None)
                places = piece.column("places")
                owner = np.repeat(np.arange(len(texts)), places.value_lengths().to_numpy())
                if len(owner):
                    packed = np.asarray(places.flatten()).astype(np.int64)
                    p, hot = packed >> 17, packed & 1
                    at = texts.start[owner] + p
                    low, high = _around(texts, at, owner, opts)
                    h = PrefixHash(texts.data).of(at, at + opts.q).astype(np.int64)
                    for begin in range(0, len(owner), 20000):
                        part = slice(begin, begin + 20000)
                        o, a = owner[part], at[part]
                        yield batch(np.where(hot[part] > 0, HOT_EDGE, EDGE), h[part], d[o], x[o], p[part], a - low[part], high[part] - a, _slices(texts.data, low[part], high[part]))

    return texts.mapInArrow(run, "what int, h long, d long, x long, p int, before int, after int, bytes binary")


def _sorted_out(resolved: DataFrame, opts: SubstringDedup) -> DataFrame:
    """(d, x, s, e): the strings of the contexts that repeat, by the sort, and by rows for anchors with very many contexts."""
    calm = resolved.where(F.col("what") == EDGE).drop("what")
    buckets = max(8, calm.count() // opts.bucket)
    calm = calm.withColumn("bucket", F.pmod(F.xxhash64("h"), F.lit(buckets)))
    from_sort = calm.groupBy("bucket").applyInArrow(_sorted_bucket(opts), "d long, x long, s int, e int")
    strings = _string_rows(resolved.where(F.col("what") == HOT_EDGE), opts)
    firsts = strings.groupBy("bytes").agg(F.min(F.struct("d", "x", "s")).alias("first"), F.count(F.lit(1)).alias("times")).where("times > 1")
    from_rows = strings.join(firsts, "bytes").where(F.struct("d", "x", "s") > F.col("first")).select("d", "x", "s", F.col("s").alias("e"))
    return from_sort.unionByName(from_rows)


def repeated_starts(rows: DataFrame, opts: SubstringDedup, tables: Scratch) -> DataFrame:
    """(d, x, s, e): the 100-byte strings that start at s .. e of this text also start earlier."""
    often = tables.write(anchor_counts(rows, opts).groupBy("h").agg(F.sum("n").alias("times")).where("times > 1").select("h"), "often")
    found = tables.write(contexts(rows, opts).join(often, "h"), "contexts")
    firsts = tables.write(found.where("prev < 0").groupBy("h", "c").agg(F.min(F.struct("d", "x", "place")).alias("first")).select("h", "c", "first.*"), "firsts")
    tables.drop("often")

    def packed(edges: DataFrame, kinds: DataFrame) -> DataFrame:
        hot = (F.col("kinds") > opts.hot).cast("long")
        return edges.join(kinds, "h").select("d", "x", (F.col("place") * 2 + hot).alias("place"))

    several = firsts.groupBy("h").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1")
    runs = tables.write(_candidate_runs(found, firsts, opts), "runs")
    earlier = rows.select(F.col("d").alias("fd"), F.col("x").alias("fx"), F.col("text").cast("binary").alias("body"))
    taken = F.when(F.col("s") + F.col("shift") >= 0, F.substring("body", F.col("s") + F.col("shift") + 1, F.col("e") - F.col("s")))
    checks = tables.write(runs.join(earlier, ["fd", "fx"]).select("d", "x", F.struct("s", "e", taken.alias("bytes"), "at").alias("check"), F.lit(None).cast("long").alias("place")), "checks")
    tables.drop("runs")
    edges = packed(firsts, several).select("d", "x", F.lit(None).cast(checks.schema["check"].dataType).alias("check"), "place")
    asked = checks.unionByName(edges).groupBy("d", "x").agg(F.collect_list("check").alias("checks"), F.collect_list("place").alias("places"))
    with small_batches(rows.sparkSession):  # a row holds a text, and the bytes it is compared with
        resolved = tables.write(_resolved(rows.join(asked, ["d", "x"]).select("d", "x", "text", "checks", "places"), opts), "resolved")
    tables.drop("checks")
    out = resolved.where(F.col("what") == SPAN).select("d", "x", F.col("p").alias("s"), F.col("after").alias("e")).unionByName(_sorted_out(resolved, opts))
    unequal = resolved.where(F.col("what") == COLLISION).select("h").distinct()
    if not unequal.isEmpty():  # contexts with equal hashes and other bytes: sort all contexts of their anchors
        again = found.join(unequal, "h")
        kinds = again.groupBy("h").agg(F.count(F.lit(1)).alias("kinds"))
        asked = packed(again, kinds).groupBy("d", "x").agg(F.collect_list("place").alias("places")).withColumn("checks", F.array().cast(T.ArrayType(checks.schema["check"].dataType)))
        out = out.unionByName(_sorted_out(tables.write(_resolved(rows.join(asked, ["d", "x"]).select("d", "x", "text", "checks", "places"), opts), "resolved-again"), opts))
    starts = tables.write(out, "starts")
    tables.drop("contexts", "firsts", "resolved", "resolved-again")
    return starts


def deduplicated(docs: DataFrame, opts: SubstringDedup = SubstringDedup(), with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, as bytes) for every row of ``docs``.

    A null text is empty; texts of under 100 bytes are kept.  Texts are ordered
    by doc_id (null last), those with one doc_id by a hash of the text; rows
    that repeat both are one text and get the same result.
    """
    base = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    twice = not base.groupBy("doc_id").count().where("count > 1").isEmpty()
    x = F.xxhash64("text") if twice else F.lit(0).cast("long")
    rows = base.withColumn("d", F.coalesce(F.col("doc_id").cast("long"), F.lit(2**63 - 1))).withColumn("x", x)
    texts = rows.select("d", "x", "text").where(F.octet_length("text") >= opts.length)
    tables = Scratch(docs.sparkSession, "substring-dedup")
    starts = repeated_starts(texts.dropDuplicates(["d", "x"]) if twice else texts, opts, tables)
    merged = starts.groupBy("d", "x").agg(F.collect_list(F.struct("s", "e")).alias("starts"))
    whole = rows.join(merged, ["d", "x"], "left").select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "starts")
    fields = [T.StructField("doc_id", base.schema["doc_id"].dataType), *[T.StructField(n, T.LongType()) for n in ("n_bytes", "n_removed", "n_spans")], T.StructField("kept_sha256", T.StringType())]
    fields += [T.StructField("kept", T.BinaryType())] * with_text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in pieces(batches, "text", 16 << 20):
            texts = Texts.of(piece.column("text"))
            spans = piece.column("starts")
            flat = spans.flatten()
            s, e = (np.asarray(flat.field(i)).astype(np.int64) for i in (0, 1))
            owner = np.repeat(np.arange(len(texts)), np.nan_to_num(spans.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64))
            change = np.zeros(len(texts.data) + 1, dtype=np.int32)
            change += np.bincount(s + texts.start[owner], minlength=len(change)).astype(np.int32)
            change -= np.bincount(e + opts.length + texts.start[owner], minlength=len(change)).astype(np.int32)
            gone = np.cumsum(change[:-1]) > 0
            sums = np.concatenate([[0], np.cumsum(gone)])
            opening = gone.copy()
            opening[1:] &= ~gone[:-1]
            inner = texts.start[:-1][texts.sizes > 0]
            opening[inner] = gone[inner]
            opened = np.concatenate([[0], np.cumsum(opening)])
            n_removed, n_spans = (np.diff(v[texts.start]) for v in (sums, opened))
            kept = [texts.data[a:b][~gone[a:b]].tobytes() if r else texts.data[a:b].tobytes() for a, b, r in zip(texts.start, texts.start[1:], n_removed)]
            columns = [piece.column("doc_id"), pa.array(texts.sizes, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_spans, pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept])]
            yield pa.RecordBatch.from_arrays(columns + [pa.array(kept, pa.binary())] * with_text, [f.name for f in fields])

    return whole.mapInArrow(run, T.StructType(fields))
