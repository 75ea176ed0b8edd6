"""Benchmark decontamination by winnowed word k-grams.

Every span of ``window`` words holds a fingerprint: the smallest k-gram hash
of each ``window - k + 1`` consecutive k-grams is kept, on both sides.  A text
and an item that share a window therefore share a fingerprint in it; each
shared fingerprint is extended to the windows around it, word by word.

The items' fingerprints go to the executors in blocks of a fixed size
(``block_words`` item words, checked before each broadcast); the documents
pass once for each block.  One block is the usual case and needs no shuffle.
Items of fewer words than a window are matched whole, through the hashes of
all word tuples of their length.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import ALPHANUMERIC, Texts, Words, pieces, winnowed, words_of
from .storage import Scratch

U64 = np.uint64


@dataclass(frozen=True)
class Decontamination:
    window: int = 10
    k: int = 4
    block_words: int = 2_000_000


@dataclass
class ItemIndex:
    """A block of items: their word hashes, fingerprints (sorted) with places, and the short ones by length."""

    ids: list[str]
    words: np.ndarray
    item: np.ndarray
    prints: np.ndarray
    places: np.ndarray
    short: dict[int, tuple[np.ndarray, np.ndarray]]


def _fingerprints(words: Words, opts: Decontamination) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first word of the kept k-grams.  k-grams never cross texts; windows that do only keep more."""
    hashes, at = words.tuples(opts.k)
    if not len(at):
        return hashes, at
    keep = np.zeros(len(at), dtype=bool)
    breaks = np.flatnonzero(np.diff(words.text[at])) + 1
    for a, b in zip([0, *breaks], [*breaks, len(at)]):
        keep[a:b] = winnowed(hashes[a:b], opts.window - opts.k + 1)
    return hashes[keep], at[keep]


def item_index(ids: list[str], texts: list[str], opts: Decontamination) -> ItemIndex:
    words = words_of(Texts.of(pa.array(texts, pa.string())), ALPHANUMERIC)
    counts = np.diff(words.first)
    hashes, at = _fingerprints(words, opts)
    long_enough = counts[words.text[at]] >= opts.window if len(at) else np.zeros(0, dtype=bool)
    hashes, at = hashes[long_enough], at[long_enough]
    order = np.argsort(hashes, kind="stable")
    short: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for n in range(1, opts.window):
        tuples, first = words.tuples(n)
        whole = counts[words.text[first]] == n if len(first) else np.zeros(0, dtype=bool)
        if whole.any():
            by = np.argsort(tuples[whole], kind="stable")
            short[n] = tuples[whole][by], words.text[first[whole]][by]
    return ItemIndex(ids, words.hash, words.text, hashes[order], at[order], short)


def _matches(sorted_keys: np.ndarray, keys: np.ndarray, most: int = 1 << 18) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All (i, j) with keys[i] == sorted_keys[j], about ``most`` at a time: a frequent key is in many items."""
    low, high = np.searchsorted(sorted_keys, keys, "left"), np.searchsorted(sorted_keys, keys, "right")
    n = high - low
    upto = np.cumsum(n)
    at = 0
    while at < len(keys):
        end = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + most, side="right")))
        i = np.repeat(np.arange(at, end), n[at:end])
        if len(i):
            yield i, np.arange(len(i)) - np.repeat(np.cumsum(n[at:end]) - n[at:end], n[at:end]) + np.repeat(low[at:end], n[at:end])
        at = end


def hits(words: Words, index: ItemIndex, opts: Decontamination) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Mask of hit words, and (text, item) of each occurrence of a window."""
    hit = np.zeros(len(words.hash), dtype=bool)
    texts, items = [], []
    if len(index.prints):
        hashes, at = words.tuples(opts.k)
        known = np.isin(hashes, index.prints)
        if known.any():
            # the minima are sought only near k-grams that some item has: within a shared window both sides keep the same
            _, kept = _fingerprints(words, opts)
            places = np.intersect1d(at[known], kept, assume_unique=True)
            for i, j in _matches(index.prints, hashes[np.searchsorted(at, places)]):
                p, q = places[i], index.places[j]
                back, ahead = opts.window - opts.k, opts.window
                steps = np.arange(-back, ahead)
                a, b = p[:, None] + steps, q[:, None] + steps
                fits = (a >= 0) & (a < len(words.hash)) & (b >= 0) & (b < len(index.words))
                a, b = np.where(fits, a, 0), np.where(fits, b, 0)
                same = fits & (words.hash[a] == index.words[b]) & (words.text[a] == words.text[p][:, None]) & (index.item[b] == index.item[q][:, None])
                run = np.cumsum(np.pad(same, ((0, 0), (1, 0))), axis=1)
                whole = run[:, opts.window :] - run[:, : -opts.window] == opts.window
                row, shift = np.nonzero(whole)
                begin = p[row] - back + shift
                hit[(begin[:, None] + np.arange(opts.window)).ravel()] = True
                texts.append(words.text[begin])
                items.append(index.item[q[row]])
    for n, (keys, owner) in index.short.items():
        hashes, at = words.tuples(n)
        for i, j in _matches(keys, hashes):
            hit[(at[i][:, None] + np.arange(n)).ravel()] = True
            texts.append(words.text[at[i]])
            items.append(owner[j])
    none = np.zeros(0, dtype=np.int64)
    return hit, np.concatenate(texts) if texts else none, np.concatenate(items) if items else none


def _blocks(items: DataFrame, opts: Decontamination) -> Iterator[tuple[list[str], list[str]]]:
    """Items in blocks of at most ``block_words`` words (by bytes / 2); a longer item comes alone."""
    ids: list[str] = []
    texts: list[str] = []
    size = 0
    for row in items.where("text is not null").select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).toLocalIterator():
        if ids and size + len(row.text) // 2 > opts.block_words:
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(row.item_id)
        texts.append(row.text)
        size += len(row.text) // 2
    if ids:
        yield ids, texts


def contamination(docs: DataFrame, items: DataFrame, opts: Decontamination = Decontamination()) -> DataFrame:
    """The columns of ``docs`` plus n_words, hit (array of hit word positions), items (ids with an occurring window, sorted).

    Words are runs of letters, digits and non-ASCII characters, A-Z lower-cased.
    A null text has no words; items that are null or without words match
    nothing; a null item_id is left out of ``items`` though its words are hit.
    Clashing columns of ``docs`` named like a result are replaced.
    """
    spark = docs.sparkSession
    added = ["n_words", "hit", "items"]
    base = docs.drop(*added)
    names = base.columns
    schema = T.StructType([*base.withColumn("text", F.col("text").cast("string")).schema, T.StructField("n_words", T.LongType()), T.StructField("hit", T.ArrayType(T.IntegerType())), T.StructField("items", T.ArrayType(T.StringType()))])

    def with_block(block: tuple[list[str], list[str]]) -> tuple[DataFrame, Broadcast]:
        index = spark.sparkContext.broadcast(item_index(*block, opts))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            with np.errstate(over="ignore"):
                for piece in pieces(batches, "text"):
                    words = words_of(Texts.of(piece.column("text")), ALPHANUMERIC)
                    hit, texts, owners = hits(words, index.value, opts)
                    found: dict[int, set[str]] = {}
                    for t, o in set(zip(texts.tolist(), owners.tolist())):
                        if index.value.ids[o] is not None:
                            found.setdefault(t, set()).add(index.value.ids[o])
                    at = np.flatnonzero(hit)
                    border = np.searchsorted(at, words.first)
                    local = at - words.first[words.text[at]] if len(at) else at
                    yield pa.RecordBatch.from_arrays(
                        [
                            *piece.columns,
                            pa.array(np.diff(words.first), pa.int64()),
                            pa.ListArray.from_arrays(pa.array(border.astype(np.int32)), pa.array(local.astype(np.int32))),
                            pa.array([sorted(found.get(i, ())) for i in range(piece.num_rows)], pa.list_(pa.string())),
                        ],
                        [*names, *added],
                    )

        return base.withColumn("text", F.col("text").cast("string")).mapInArrow(run, schema), index

    blocks = _blocks(items, opts)
    block, following = next(blocks, ([], [])), next(blocks, None)
    if following is None:
        return with_block(block)[0]
    # more items than one index may hold: one block after the other, so that no machine holds two
    tables, row = Scratch(spark, "decontamination"), F.struct("doc_id", F.xxhash64("text"))
    for one in chain([block, following], blocks):
        found, index = with_block(one)
        tables.write(found.where(F.size("hit") > 0).select(row.alias("_found"), "hit", "items"), "hits")
        index.destroy()
    hits_of = spark.read.parquet(*tables.paths["hits"]).groupBy("_found")
    merged = hits_of.agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("hit")))).alias("hit"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    counted, _ = with_block(([], []))
    whole = counted.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("_row"), "n_words", row.alias("_key")).join(merged, F.col("_key").eqNullSafe(F.col("_found")), "left")
    none = F.array().cast(schema["hit"].dataType)
    return whole.select(*[F.col(f"_row.`{c}`") for c in names], "n_words", F.coalesce("hit", none).alias("hit"), F.coalesce("items", F.array().cast(schema["items"].dataType)).alias("items"))


def digest(found: DataFrame) -> DataFrame:
    """The report: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    return found.select(
        "doc_id",
        "n_words",
        F.size("hit").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("hit") > 0).alias("contaminated"),
    )

