"""Near-duplicate documents by bottom-k sketches from one hash function.

A document's set is its distinct word tuples.  Its sketch keeps the k smallest
hashes.  Equal sets fall into one class first, so copies cost one row each.
Inverted lists of retained values then propose pairs of classes, the sketch of
the union estimates their similarity, and the exact Jaccard similarity of the
full sets decides.

Why no list of a common value has to be expanded: two sets of similarity 0.8
share at least ``t`` of their retained values (``shared_at_least``), so after
sorting each sketch by corpus frequency, rarest first, they already meet in
the first ``s - t + 1`` values.  Only those enter the lists.

Why no group is expanded into all its pairs: elections link most of a group by
testing each class against a few leaders of its lists.  Classes whose lists
still hold several components then get longer sketches of 512 values, mostly
the whole set, so that ``t`` is exact: the smaller of two linked sets shares 8/9 of its values, and its rarest ninth must hold one of
them.  A copy with so many edits that it links to nothing has mostly values of
its own there and meets few.  What still meets is held against a parity bitmap
of each set: sets differ in at least as many members as their bitmaps in bits.
Every link that could join two components is tested, so the components are
those of all links.

The chance that a linked pair of sets above the sketch size is missed is below
1e-5 a step for a pair at exactly 0.8 (binomial tails of 128, 40 and 512 draws)
and falls fast above it; sets of up to 100 tuples are kept whole there.  The
estimate from the union sketch can only drop a pair with the same small chance.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components, joined
from .kernels import SPACE_SEPARATED, Texts, mix, pieces, words_of
from .storage import Scratch, only_ids

U64 = np.uint64


@dataclass(frozen=True)
class NearDedup:
    """Settings.  ``shingle`` words a tuple; links need intersection / union >= percent / 100."""

    shingle: int = 5
    percent: int = 80
    k: int = 128
    whole_up_to: int = 100
    shared: float = 0.64
    estimate_k: int = 40
    estimate_at_least: float = 0.5
    elections: tuple[range, ...] = (range(3), range(3, 7))
    longer: int = 512
    sigmas: float = 4.75


PARITY = tuple(f"b{i}" for i in range(16))


def _sets(texts: Texts, shingle: int) -> Iterator[np.ndarray]:
    """The sorted distinct 63-bit tuple hashes of each text; a text of fewer words has its sequence as one."""
    words = words_of(texts, SPACE_SEPARATED)
    hashes, at = words.tuples(shingle)
    hashes = hashes >> U64(1)
    borders = np.searchsorted(at, words.first)
    for i in range(len(texts)):
        a, b = borders[i], borders[i + 1]
        if a == b:
            own = words.hash[words.first[i] : words.first[i + 1]]
            if len(own):
                total = U64(len(own))
                for h in own:
                    total = mix(np.array([total * U64(31) + h], dtype=U64))[0]
                yield np.array([total >> U64(1)], dtype=U64)
            else:
                yield hashes[:0]
            continue
        own = np.sort(hashes[a:b])
        fresh = np.ones(len(own), dtype=bool)
        np.not_equal(own[1:], own[:-1], out=fresh[1:])
        yield own[fresh]


_SALT = U64(0x5851F42D4C957F2D)


def _digest(own: np.ndarray) -> tuple[int, int]:
    if not len(own):
        return 0, 0
    return int(np.add.reduce(own).astype(np.int64)), int(np.add.reduce(mix(own ^ _SALT)).astype(np.int64))


def _parity(sets: list[np.ndarray]) -> list[pa.Array]:
    """For each bit of 64 * 16 whether an odd number of the set's members falls on it, as 16 columns."""
    width = 64 * len(PARITY)
    out = np.zeros((len(sets), width), dtype=bool)
    for row, own in zip(out, sets):
        row[:] = np.bincount((own % U64(width)).astype(np.int64), minlength=width) & 1
    return [pa.array(x) for x in np.ascontiguousarray(np.packbits(out, axis=1).view(np.int64).T)]


def profiles(docs: DataFrame, shingle: int, k: int, parity: bool = False) -> DataFrame:
    """(doc_id, n, h1, h2, sketch) for every row: set size, 128-bit digest of the set, and its k smallest hashes; its parity bitmap if asked for."""
    bits = PARITY if parity else ()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                sets = list(_sets(Texts.of(piece.column("text")), shingle))
                digests = np.array([_digest(s) for s in sets], dtype=np.int64).reshape(-1, 2)
                kept = [s[:k].astype(np.int64) for s in sets]
                offsets = np.cumsum([0, *map(len, kept)]).astype(np.int32)
                sketch = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(kept) if kept else []))
                columns = [piece.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests[:, 0]), pa.array(digests[:, 1]), sketch]
                yield pa.RecordBatch.from_arrays(columns + (_parity(sets) if bits else []), ["doc_id", "n", "h1", "h2", "sketch", *bits])

    schema = ", ".join(["doc_id long", "n long", "h1 long", "h2 long", "sketch array<long>", *[f"{b} long" for b in bits]])
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def shared_at_least(opts: NearDedup) -> Column:
    """How many retained values a set of size n shares with any set it may link to."""
    whole = F.ceil(F.col("n") * F.lit(opts.percent) / F.lit(100.0))
    return F.when(F.col("n") <= opts.whole_up_to, whole).otherwise(F.ceil(F.least(F.col("n"), F.lit(opts.k)) * F.lit(opts.shared))).cast("int")


def shared_values(classes: DataFrame) -> DataFrame:
    """(value, rep, n, often): the retained values that several classes have, and how many do."""
    values = classes.where("n > 0").select("rep", "n", F.explode("sketch").alias("value"))
    often = values.groupBy("value").agg(F.count(F.lit(1)).alias("often")).where("often > 1")
    return values.join(often, "value")


def _by_class(values: DataFrame) -> DataFrame:
    """(rep, n, have): the values of each class, rarest first.  They are dealt flat, since lists begun before a shuffle hold one or two values and take more bytes."""
    return values.repartition("rep").groupBy("rep").agg(F.first("n").alias("n"), F.sort_array(F.collect_list(F.struct("often", "value"))).alias("have"))


def inverted_lists(shared: DataFrame, opts: NearDedup) -> DataFrame:
    """(value, rep, n, met): the ``shared_values`` of each class by which it must meet its partners; met grows with the classes that share its values."""
    by_class = _by_class(shared)
    prefix = F.size("have") - shared_at_least(opts) + 1
    met = F.aggregate("have", F.lit(0).cast("long"), lambda total, x: total + x["often"])
    chosen = by_class.where(prefix > 0).select("rep", "n", met.alias("met"), F.explode(F.slice("have", F.lit(1), prefix)).alias("x"))
    return chosen.select(F.col("x.value").alias("value"), "rep", "n", "met")


def _near_in_size(a: str, b: str, opts: NearDedup) -> Column:
    low, high = F.least(F.col(a), F.col(b)), F.greatest(F.col(a), F.col(b))
    return low * 100 >= high * opts.percent


def _sampled_at_least(k: int, share: Column, opts: NearDedup) -> Column:
    """Of ``k`` values drawn from a set of which ``share`` is common, so many are common but for a tail of ``sigmas`` deviations."""
    return F.floor(F.lit(k) * share - F.lit(opts.sigmas) * F.sqrt(F.lit(k) * share * (1 - share)))


def _common_at_least(n: Column, opts: NearDedup) -> Column:
    """The least intersection of two linked sets whose sizes add up to ``n``."""
    return F.ceil(n * F.lit(opts.percent) / F.lit(100.0 + opts.percent) - F.lit(1e-9))


def long_lists(classes: DataFrame, opts: NearDedup, k: int) -> DataFrame:
    """(value, rep, n, met, s, pos, leads): the rarest values of sketches of ``k`` values.

    pos is the rank of the value in its sketch, rarest first.  A class meets any
    partner of its size or more in the entries that lead, and any smaller one
    in one of its own.
    """
    n = F.col("n")
    by_class = _by_class(shared_values(classes.select("rep", "n", F.slice("sketch", 1, k).alias("sketch"))))
    may_be_cut = n * 100 > F.lit(opts.percent * k)
    worst = _sampled_at_least(k, F.lit(opts.percent / 100.0), opts)
    to_any, to_larger = F.ceil(n * opts.percent / F.lit(100.0) - F.lit(1e-9)), _common_at_least(2 * n, opts)
    by_class = by_class.withColumn("s", F.least(n, F.lit(k)))
    by_class = by_class.withColumn("probe", F.col("s") - F.when(may_be_cut, F.least(to_any, worst)).otherwise(to_any) + 1)
    by_class = by_class.withColumn("lead", F.col("s") - F.when(may_be_cut, F.least(to_larger, worst)).otherwise(to_larger) + 1)
    alone = F.col("s") - F.size("have")
    met = F.aggregate("have", F.lit(0).cast("long"), lambda total, x: total + x["often"])
    chosen = by_class.where(F.col("probe") > alone).select("rep", "n", "s", "lead", alone.alias("alone"), met.alias("met"), F.posexplode(F.slice("have", F.lit(1), (F.col("probe") - alone).cast("int"))).alias("at", "x"))
    chosen = chosen.withColumn("pos", F.col("alone") + F.col("at") + 1)
    return chosen.select(F.col("x.value").alias("value"), "rep", "n", "met", "s", "pos", (F.col("pos") <= F.col("lead")).alias("leads"))


def _long_pairs(placed: DataFrame, opts: NearDedup, k: int) -> DataFrame:
    """(u, v): classes of different components that meet in their long lists, may share enough behind that value, and have similar bitmaps."""
    def side(name: str, rows: DataFrame) -> DataFrame:
        return rows.select("value", *[F.col(c).alias(f"{c}_{name}") for c in ("rep", "n", "s", "pos", "component", *PARITY)])

    total, big = F.col("n_u") + F.col("n_v"), F.greatest("n_u", "n_v")
    share = F.least(F.lit(1.0), total * F.lit(opts.percent / (100.0 + opts.percent)) / big)
    common = _common_at_least(total, opts)
    needed = F.when(big <= k, common).otherwise(_sampled_at_least(k, share, opts))
    behind = F.least(F.col("s_u") - F.col("pos_u"), F.col("s_v") - F.col("pos_v"))
    differ = sum((F.bit_count(F.col(f"{b}_u").bitwiseXOR(F.col(f"{b}_v"))) for b in PARITY), F.lit(0))
    smaller = (F.col("n_u") < F.col("n_v")) | ((F.col("n_u") == F.col("n_v")) & (F.col("rep_u") < F.col("rep_v")))
    may_link = smaller & (F.col("component_u") != F.col("component_v")) & _near_in_size("n_u", "n_v", opts) & (behind + 1 >= needed) & (differ <= total - 2 * common)
    pairs = side("u", placed.where("leads")).join(side("v", placed), "value").where(may_link)
    return pairs.select(F.least("rep_u", "rep_v").alias("u"), F.greatest("rep_u", "rep_v").alias("v")).distinct()


def _leader_pairs(lists: DataFrame, opts: NearDedup, seeds: range) -> DataFrame:
    """(u, v): each class with the best leader of its lists from another component, in each of several elections.

    Election 0 takes the class that meets most others, as a text with few edits
    does; the others go by a seeded hash of the class, so that lists of one
    group elect the same one.
    """
    ballots = [F.struct(F.xxhash64("rep", F.lit(i)), F.col("rep")) if i else F.struct("met", -F.col("rep")) for i in seeds]
    leaders = lists.groupBy("value").agg(*[F.max_by(F.struct("rep", "n", "component"), x).alias(f"lead{i}") for i, x in zip(seeds, ballots)])
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("ballot"), F.col(f"lead{i}").alias("lead")) for i in seeds]))
    met = lists.join(leaders, "value").select("rep", "n", "component", each.alias("x")).select("rep", "n", "component", "x.ballot", F.col("x.lead.rep").alias("to"), F.col("x.lead.n").alias("n_to"), F.col("x.lead.component").alias("other"))
    met = met.where("component <> other").where(_near_in_size("n", "n_to", opts)).groupBy("rep", "ballot", "to").agg(F.count(F.lit(1)).alias("lists"))
    best = met.groupBy("rep", "ballot").agg(F.max_by("to", F.struct("lists", -F.col("to"))).alias("to"))
    return best.select(F.least("rep", "to").alias("u"), F.greatest("rep", "to").alias("v")).distinct()


def _open_lists(lists: DataFrame, labels: DataFrame, opts: NearDedup) -> DataFrame:
    """The entries of lists that meet another component of a size that may link, with the component of each.

    Sizes fall into bands of the largest ratio that may link; an entry stands in
    its band and the next, so two such entries share one.
    """
    placed = lists.join(labels.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100.0 / opts.percent)) + F.lit(1e-9)).cast("int")
    dealt = placed.select("value", "component", F.explode(F.array(band, band + 1)).alias("band"))
    several = dealt.groupBy("value", "band").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("value", "band")
    either = several.unionByName(several.select("value", (F.col("band") - 1).alias("band"))).distinct()  # of the entry's two bands the lower
    return placed.withColumn("band", band).join(either, ["value", "band"], "left_semi").drop("band")


def _verified(pairs: DataFrame, classes: DataFrame, docs: DataFrame, opts: NearDedup, tables: Scratch, at_most: int) -> DataFrame:
    """(u, v) of the pairs (u, v) whose sketches allow a link and whose full sets make one."""
    def side(name: str) -> DataFrame:
        return classes.select(F.col("rep").alias(name), F.col("h1").alias(f"h_{name}"), F.slice("sketch", 1, opts.estimate_k).alias(f"s_{name}"))

    union = F.slice(F.array_sort(F.array_union("s_u", "s_v")), 1, opts.estimate_k)
    both = F.array_intersect("s_u", "s_v")
    close = pairs.join(side("v"), "v").join(side("u"), "u").where(F.size(F.array_intersect(union, both)) >= F.size(union) * F.lit(opts.estimate_at_least)).select("u", "v", "h_u", "h_v")

    close = tables.write(close, "close", at_most)  # few files, so few tasks wait for the texts
    ids = close.select(F.col("u").alias("id")).unionByName(close.select(F.col("v").alias("id"))).distinct()
    texts = only_ids(docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text")), "id", ids)

    def text(name: str) -> DataFrame:
        return texts.select(F.col("id").alias(name), F.col("text").alias(f"t_{name}"))

    full = close.join(text("v"), "v").join(text("u"), "u")
    shingle, percent = opts.shingle, opts.percent

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            last: tuple[int, int, np.ndarray] | None = None
            for piece in pieces(batches, "t_v"):
                u, v, h_u, h_v = (piece.column(c).to_numpy() for c in ("u", "v", "h_u", "h_v"))
                good = np.zeros(len(u), dtype=bool)
                for i, right in enumerate(_sets(Texts.of(piece.column("t_v")), shingle)):
                    if last is None or last[:2] != (u[i], h_u[i]):
                        last = (u[i], h_u[i], next(_sets(Texts.of(piece.column("t_u").slice(i, 1)), shingle)))
                    left = last[2]
                    if _digest(left)[0] != h_u[i] or _digest(right)[0] != h_v[i]:
                        last = None  # another row with this doc_id
                        continue
                    inter = len(left) + len(right) - len(np.unique(np.concatenate([left, right])))
                    good[i] = 100 * inter >= percent * (len(left) + len(right) - inter)
                yield pa.RecordBatch.from_arrays([pa.array(u[good]), pa.array(v[good])], ["u", "v"])

    return full.mapInArrow(run, "u long, v long")


def near_duplicates(docs: DataFrame, opts: NearDedup = NearDedup()) -> DataFrame:
    """One row per row of ``docs`` (doc_id, text): doc_id, n_shingles, component_id, kept.

    A null or wordless text has the empty set and links with nothing.  Rows
    without a doc_id link with nothing: component_id null, kept.  Rows that
    repeat a doc_id are judged by their own text.  Other columns are ignored.
    """
    tables = Scratch(docs.sparkSession, "near-duplicates")
    found = tables.write(profiles(docs, opts.shingle, opts.k), "profiles")
    rows = tables.write(found.select("doc_id", "n", "h1", "h2"), "rows")
    real = rows.where("doc_id is not null and n > 0")
    classes = tables.write(found.where("doc_id is not null and n > 0").groupBy("n", "h1", "h2").agg(F.min("doc_id").alias("rep"), F.first("sketch").alias("sketch")), "classes")
    tables.drop("profiles")
    shared = tables.write(shared_values(classes), "shared")  # the shuffles of the counts go before those of the lists come
    leading = tables.write(classes.withColumn("sketch", F.slice("sketch", 1, opts.estimate_k)), "leading")  # what later steps read of a sketch
    tables.drop("classes")
    classes = leading
    lists = tables.write(inverted_lists(shared, opts), "lists")
    tables.drop("shared")

    labels = tried = None
    linked = 0

    def test(pairs: DataFrame, name: str) -> None:
        nonlocal labels, tried, linked
        now = tables.write(pairs if tried is None else pairs.join(tried, ["u", "v"], "left_anti"), f"tried-{name}")
        found = tables.write(_verified(now, classes, docs, opts, tables, now.count()), f"links-{name}")
        tried = now if tried is None else tried.unionByName(now)
        many = found.count()
        linked += many
        labels = components(found, many) if labels is None else tables.write(joined(labels, found, many), f"labels-{name}", 2 * linked)

    placed = lists.withColumn("component", F.col("rep"))
    for i, seeds in enumerate(opts.elections):
        test(_leader_pairs(placed, opts, seeds), f"election{i}")
        placed = tables.write(_open_lists(lists, labels, opts), f"open{i}")
    k = opts.longer
    undecided = tables.write(placed.select("rep").distinct().join(classes.select("rep", "h1", "h2"), "rep").select("rep", F.col("h1").alias("r1"), F.col("h2").alias("r2")), "undecided")
    tables.drop("lists", *[f"open{i}" for i in range(len(opts.elections))])
    texts = only_ids(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id", undecided.select(F.col("rep").alias("doc_id")))
    sets = profiles(texts, opts.shingle, k, parity=True).withColumnRenamed("doc_id", "rep")
    # a rep's doc_id may be on rows with other texts, or on several with this one
    sets = sets.join(undecided, "rep").where("h1 = r1 and h2 = r2").select("rep", "n", "sketch", *PARITY)
    if not real.groupBy("doc_id", "h1", "h2").count().where("count > 1").isEmpty():
        sets = sets.dropDuplicates(["rep"])
    sets = tables.write(sets, "sets")
    long = tables.write(long_lists(sets, opts, k), "long")
    test(_long_pairs(_open_lists(long, labels, opts).join(sets.select("rep", *PARITY), "rep"), opts, k), "long")
    tables.drop(*[x for x in tables.paths if x not in ("rows", "leading", "labels-long")])
    whole = labels

    named = classes.join(whole.withColumnRenamed("node", "rep"), "rep", "left").select("n", "h1", "h2", F.coalesce("component", "rep").alias("component"))
    out = rows.select("doc_id", "n", "h1", "h2").join(named, ["n", "h1", "h2"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
