"""Sharding by fixed virtual slots.

A record's id hashes into one of a few thousand slots.  Bytes are summed per
slot, slots are packed into shards, and the slot-to-shard map is stored with a
version.  Growing or rebalancing edits the map: only moved slots change shard.

Native: every row-level step is a DataFrame expression.  The map has one row a
slot (a constant), so it is the only thing that comes to the driver.
"""

from __future__ import annotations

import heapq
import json
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from .storage import Scratch


@dataclass(frozen=True)
class Sharding:
    shards: int = 40
    slots: int = 8192
    overhead: int = 16


def slot_of(opts: Sharding) -> Column:
    """The virtual slot of a record: by its doc_id, or by its text where that is null."""
    key = F.when(F.col("doc_id").isNotNull(), F.xxhash64("doc_id")).otherwise(F.xxhash64("text"))
    return F.pmod(key, F.lit(opts.slots)).cast("int")


def record_size(opts: Sharding) -> Column:
    return F.coalesce(F.octet_length("text"), F.lit(0)).cast("long") + opts.overhead


def slot_bytes(docs: DataFrame, opts: Sharding) -> DataFrame:
    """(vslot, bytes, records): at most ``opts.slots`` rows, summed before the shuffle."""
    return docs.groupBy(slot_of(opts).alias("vslot")).agg(F.sum(record_size(opts)).alias("bytes"), F.count(F.lit(1)).alias("records"))


def pack(sizes: dict[int, int], opts: Sharding) -> dict[int, int]:
    """Largest slot first into the lightest shard; ties by number.  Slots without records follow round robin."""
    loads = [(0, s) for s in range(opts.shards)]
    placed: dict[int, int] = {}
    for slot in sorted(range(opts.slots), key=lambda v: (-sizes.get(v, 0), v)):
        if sizes.get(slot):
            load, shard = heapq.heappop(loads)
            heapq.heappush(loads, (load + sizes[slot], shard))
        else:
            shard = slot % opts.shards
        placed[slot] = shard
    return placed


def rebalanced(placed: dict[int, int], sizes: dict[int, int], shards: int) -> dict[int, int]:
    """An edited map for ``shards`` shards: slots leave the fullest shard for the emptiest while that narrows the gap.

    With more shards than before only the new ones take, until they are as full
    as the others; a later call with the same number evens out the rest.
    """
    load = {s: 0 for s in range(shards)}
    held: dict[int, list[tuple[int, int]]] = {s: [] for s in range(shards)}
    out = dict(placed)
    homeless = sorted((v for v, s in out.items() if s >= shards), key=lambda v: -sizes.get(v, 0))
    for v, s in out.items():
        if s < shards:
            load[s] += sizes.get(v, 0)
            held[s].append((sizes.get(v, 0), v))
    for v in homeless:
        to = min(load, key=lambda s: (load[s], s))
        out[v] = to
        load[to] += sizes.get(v, 0)
        held[to].append((sizes.get(v, 0), v))
    grown = [s for s in range(shards) if s not in set(placed.values())]
    for _ in range(len(out)):
        full, bare = max(load, key=lambda s: (load[s], s)), min(grown or load, key=lambda s: (load[s], s))
        gap = load[full] - load[bare]
        fits = [x for x in held[full] if 0 < x[0] < gap]
        if not fits:
            break
        size, v = min(fits, key=lambda x: (abs(x[0] - gap / 2), x[1]))
        held[full].remove((size, v))
        held[bare].append((size, v))
        load[full] -= size
        load[bare] += size
        out[v] = bare
    return out


def map_rows(spark: SparkSession, placed: dict[int, int], sizes: dict[int, int], version: int) -> DataFrame:
    """(version, vslot, shard, bytes): the map as rows, from one literal."""
    text = json.dumps([{"vslot": v, "shard": s, "bytes": sizes.get(v, 0)} for v, s in sorted(placed.items())])
    rows = spark.range(1).select(F.explode(F.from_json(F.lit(text), "array<struct<vslot:int,shard:int,bytes:bigint>>")).alias("x"))
    return rows.select(F.lit(version).alias("version"), "x.*")


def save_map(placed_rows: DataFrame, folder: str) -> None:
    """Add a version to the stored map; earlier versions stay readable."""
    placed_rows.coalesce(1).write.mode("append").partitionBy("version").parquet(folder)


def has_map(spark: SparkSession, folder: str) -> bool:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path)


def latest_map(spark: SparkSession, folder: str, version: int | None = None) -> DataFrame:
    """(vslot, shard, bytes, version): the rows of that version, or of the latest."""
    rows = spark.read.parquet(folder)
    if version is None:
        version = rows.agg(F.max("version")).first()[0]
    return rows.where(F.col("version") == version)


def load_map(spark: SparkSession, folder: str, version: int | None = None) -> tuple[int, dict[int, int], dict[int, int]]:
    """(version, slot to shard, slot to bytes) of that version, or of the latest."""
    found = latest_map(spark, folder, version).collect()  # one row a slot
    return found[0].version, {r.vslot: r.shard for r in found}, {r.vslot: r.bytes for r in found}


def rebalance(spark: SparkSession, folder: str, shards: int) -> int:
    """Store an edited map for ``shards`` shards as the next version, and return its number."""
    version, placed, sizes = load_map(spark, folder)
    save_map(map_rows(spark, rebalanced(placed, sizes, shards), sizes, version + 1), folder)
    return version + 1


def sharded(docs: DataFrame, opts: Sharding = Sharding(), folder: str | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, vslot, map_version for every row.

    The slot-to-shard map is read from ``folder``, in its latest version; where
    none is stored, slots are packed by the bytes of ``docs`` and version 1 is
    stored there (in the shared folder if none is named).

    Law ``bytes``: shards hold nearly equal bytes.  ``slot`` numbers the records
    of a shard from 0 without gaps, by virtual slot, doc_id and checksum; each
    virtual slot is numbered in a task of its own.  A null text has size
    ``overhead`` and the checksum of the empty text.  Without rows the result is
    empty.  Other columns are ignored.
    """
    spark = docs.sparkSession
    tables = Scratch(spark, "sharding")
    counted = tables.write(slot_bytes(docs, opts), "slots")
    folder = folder or f"{tables.folder}/map"
    if not has_map(spark, folder):
        sizes = {r.vslot: r.bytes for r in counted.collect()}  # one row a slot
        save_map(map_rows(spark, pack(sizes, opts), sizes, 1), folder)
    placed = latest_map(spark, folder).select("vslot", "shard", F.col("version").alias("map_version"))
    before = Window.partitionBy("shard").orderBy("vslot").rowsBetween(Window.unboundedPreceding, -1)
    table = counted.join(placed, "vslot").withColumn("start", F.coalesce(F.sum("records").over(before), F.lit(0))).select("vslot", "shard", "map_version", "start")
    rows = docs.select(F.col("doc_id"), record_size(opts).alias("size"), F.crc32(F.coalesce(F.col("text").cast("binary"), F.lit(b""))).alias("text_crc32"), slot_of(opts).alias("vslot"))
    order = Window.partitionBy("vslot").orderBy("doc_id", "text_crc32", "size")
    rows = rows.withColumn("nth", F.row_number().over(order)).join(F.broadcast(table), "vslot")  # at most ``slots`` rows
    return rows.select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("bytes").alias("law"),
        "shard",
        (F.col("start") + F.col("nth") - 1).cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
        "vslot",
        "map_version",
    )
