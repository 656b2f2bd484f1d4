"""Exact dedup through an extendible-hash index on shared files. DataFrame functions only.

The index has a directory of 2**depth slots, one for each value of the leading bits of a text's 64-bit
hash, and buckets that one slot or several serve. It starts as one slot and one bucket. While a bucket holds more than `capacity`
keys it splits by its next leading bit, and where it had a single slot the directory doubles before; the depth follows
the data and has no bound of its own (keys that agree in all 64 bits are one key). Every bucket's entries are written
to the shared folder by owner tasks, each of which has a contiguous range of keys. Texts that share a
hash form a chain in their bucket, told apart by comparing the texts themselves.

Every row finds its slot, the slot's bucket and the chain there; groups are made inside buckets. So a row whose bucket is not
in the directory, or whose chain is in another bucket than the directory says, is not found.

Hot groups: copies of a text are combined in the map tasks before anything is dealt out, and rows
look their group up through a join that Spark can split. The directory is sent to all tasks up to MOST_BROADCAST
bytes by its counted slots, and joined by a shuffle beyond that.

Defined cases: null text counts as the empty text; of rows that repeat both doc_id and text one is
kept at most; a null doc_id never wins over another; repeated rows count in group_size each; an
empty table gives an empty result; other columns are ignored, and exact_dedup returns them as they are, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import stored, text_of

CAPACITY = 8192
#: Bits by which overfull buckets may split before their keys are counted again.
STRIDE = 8
#: Bytes of the directory (16 a slot) up to which it is sent to all tasks.
MOST_BROADCAST = 64 << 20


def key_hash(text: Column) -> Column:
    return F.xxhash64(text)


@dataclass(frozen=True)
class Directory:
    """slots: slot, depth (bits that its bucket's keys share), bucket (the first slot of its bucket). There are 2**depth slots."""

    slots: DataFrame
    depth: int


@dataclass(frozen=True)
class HashIndex:
    """entries, on shared files: bucket, h, chain_pos, chain_len, keep_id, group_size, text_sha256."""

    directory: Directory
    entries: DataFrame


def leading(h: Column, bits: int) -> Column:
    """The leading bits of a hash, as a number from 0."""
    return F.shiftrightunsigned(h, 64 - bits) if bits else F.lit(0).cast("long")


def with_bucket(rows: DataFrame, directory: Directory) -> DataFrame:
    """rows, which have a hash h, with the bucket that the directory names for it; rows without one are lost."""
    slots = directory.slots.select("slot", "bucket")
    if 16 << directory.depth <= MOST_BROADCAST:
        slots = F.broadcast(slots)
    return rows.withColumn("slot", leading(F.col("h"), directory.depth)).join(slots, "slot").drop("slot")


def doubled(directory: Directory, bits: int = 1) -> Directory:
    """Every slot 2**bits times; buckets stay as they are."""
    more = F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << bits) - 1).cast("long")))
    slots = directory.slots.withColumn("__more", more)
    return Directory(slots.select(((F.col("slot") * (1 << bits)) + F.col("__more")).alias("slot"), "depth", (F.col("bucket") * (1 << bits)).alias("bucket")), directory.depth + bits)


def first_directory(spark) -> Directory:
    return Directory(spark.range(1).select(F.col("id").alias("slot"), F.lit(0).alias("depth"), F.col("id").alias("bucket")), 0)


def grown(directory: Directory, keys: DataFrame, capacity: int = CAPACITY, stride: int = STRIDE) -> Directory:
    """The directory after the keys (h, each once) have come: no bucket holds more than `capacity` of them.

    Each round counts the keys of the buckets that may be overfull by their next `stride` bits, splits those buckets bit by bit
    as far as the counts call for it, and doubles the directory as far as the deepest of them needs."""
    open_ = None  # the buckets that the last round split down to its last bit: only these may be overfull still
    while True:
        spare = max(0, min(stride, 64 - directory.depth))
        fine = directory.depth + spare
        asked = with_bucket(keys, directory) if open_ is None else with_bucket(keys, directory).join(F.broadcast(open_) if 16 << directory.depth <= MOST_BROADCAST else open_, "bucket", "left_semi")
        counts = stored(asked.groupBy("bucket", leading(F.col("h"), fine).alias("cell")).agg(F.count(F.lit(1)).alias("n")), "exact-counts")
        full = counts.groupBy("bucket").agg(F.sum("n").alias("held")).where(F.col("held") > capacity)
        overfull = stored(directory.slots.groupBy("bucket", "depth").agg(F.count(F.lit(1)).alias("slots")).join(full, "bucket"), "exact-overfull")
        if not spare or overfull.isEmpty():
            return directory
        # Nodes below an overfull bucket, from its own depth to the last bit counted; a node splits if it holds too many.
        cells = counts.join(overfull.select("bucket", "depth"), "bucket")
        nodes = cells.withColumn("at", F.explode(F.sequence(F.col("depth"), F.lit(fine)))).withColumn("prefix", F.expr(f"shiftright(cell, {fine} - at)"))
        split = nodes.groupBy("bucket", "at", "prefix").agg(F.sum("n").alias("held")).where((F.col("held") > capacity) & (F.col("at") < fine)).select("at", "prefix")
        deepest = 1 + split.agg(F.max("at")).first()[0]
        wide = doubled(directory, max(0, deepest - directory.depth))
        # A slot's bucket is the node behind the last split on its way.
        way = split.select((F.col("at") + 1).alias("new_depth"), F.explode(F.sequence(F.col("prefix") * 2, F.col("prefix") * 2 + 1)).alias("new_prefix"))
        low = directory.depth
        levels = [r[0] for r in way.select("new_depth").distinct().collect()]  # as many as bits at most
        reached = wide.slots.withColumn("new_depth", F.explode(F.array(*[F.lit(b) for b in sorted(levels)]))).withColumn("new_prefix", F.expr(f"shiftright(slot, {wide.depth} - new_depth)"))
        best = reached.join(way, ["new_depth", "new_prefix"]).groupBy("slot").agg(F.max("new_depth").alias("new_depth"))
        depth = F.coalesce("new_depth", "depth")
        slots = wide.slots.join(best, "slot", "left").select("slot", depth.alias("depth"), F.when(F.col("new_depth").isNull(), F.col("bucket")).otherwise(F.expr(f"shiftleft(shiftright(slot, {wide.depth} - new_depth), {wide.depth} - new_depth)")).alias("bucket"))
        directory = Directory(stored(slots.coalesce(1) if 16 << wide.depth <= MOST_BROADCAST else slots, "exact-directory"), wide.depth)
        if deepest < fine or low == directory.depth == 64:
            return directory
        open_ = stored(directory.slots.where(F.col("depth") == fine).select("bucket").distinct(), "exact-open")


def build_index(docs: DataFrame, keys: DataFrame, capacity: int = CAPACITY, hashed=key_hash) -> HashIndex:
    """keys: the column h of all rows, already stored."""
    directory = grown(first_directory(docs.sparkSession), stored(keys.select("h").distinct(), "exact-hashes"), capacity)
    text = text_of()
    rows = with_bucket(docs.select(F.col("doc_id").alias("id"), text.alias("text"), hashed(text).alias("h")), directory)
    # Copies are combined in the map tasks; texts are equal if all their bytes are.
    chains = rows.groupBy("bucket", "h", "text").agg(F.max("id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")).select("bucket", "h", F.sha2("text", 256).alias("text_sha256"), "keep_id", "group_size")
    chain = Window.partitionBy("bucket", "h")
    owned = chains.repartitionByRange("bucket", "h")
    entries = owned.withColumn("chain_len", F.count(F.lit(1)).over(chain)).withColumn("chain_pos", F.row_number().over(chain.orderBy("text_sha256", "keep_id")))
    return HashIndex(directory, stored(entries.sortWithinPartitions("bucket", "h", "chain_pos"), "exact-index"))


def looked_up(keys: DataFrame, docs: DataFrame, index: HashIndex, hashed=key_hash) -> DataFrame:
    """id, keep_id, group_size, sha, n (how often the row is there): each row of keys (id, h, sha) by slot, bucket and chain."""
    rows = with_bucket(keys.groupBy("id", "h", "sha").agg(F.count(F.lit(1)).alias("n")), index.directory)
    single = index.entries.where("chain_len = 1").select("bucket", "h", "keep_id", "group_size")
    found = rows.join(single, ["bucket", "h"]).select("id", "keep_id", "group_size", "sha", "n")
    chained = index.entries.where("chain_len > 1")
    return found if chained.isEmpty() else found.unionByName(_along_chains(docs, chained, index.directory, hashed))


def _along_chains(docs: DataFrame, chained: DataFrame, directory: Directory, hashed) -> DataFrame:
    """Rows whose hash is shared by different texts: equal only if the texts are. There are few, unless the hash is poor."""
    text = text_of()
    rows = with_bucket(docs.select(F.col("doc_id").alias("id"), text.alias("text"), hashed(text).alias("h")), directory)
    inside = stored(rows.join(chained.select("bucket", "h").distinct(), ["bucket", "h"], "left_semi"), "exact-chained")
    best = inside.groupBy("bucket", "h", "text").agg(F.max("id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    held = inside.groupBy("bucket", "id", "h", "text").agg(F.count(F.lit(1)).alias("n"))
    return held.join(best, ["bucket", "h", "text"]).select("id", "keep_id", "group_size", F.sha2("text", 256).alias("sha"), "n")


def exact_groups(docs: DataFrame, capacity: int = CAPACITY, hashed=key_hash) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row per row of docs."""
    text = text_of()
    keys = stored(docs.select(F.col("doc_id").alias("id"), hashed(text).alias("h"), F.sha2(text, 256).alias("sha")), "exact-keys")
    # Rows that repeat a doc_id and its text are counted before the lookup and told apart behind it.
    found = looked_up(keys, docs, build_index(docs, keys, capacity, hashed), hashed)
    found = found.withColumn("nth", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))))
    return found.select(
        F.col("id").alias("doc_id"),
        "keep_id",
        "group_size",
        (F.col("id").eqNullSafe(F.col("keep_id")) & (F.col("nth") == 1)).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )


def exact_dedup(docs: DataFrame, capacity: int = CAPACITY, hashed=key_hash) -> DataFrame:
    """The rows of docs that stay, with all their columns: one of each text, chosen in the text's bucket. Of rows that repeat a
    doc_id and its text the one stays whose other columns have the largest hash."""
    text = text_of()
    others = [c for c in docs.columns if c != "text"]
    rows = docs.select(hashed(text).alias("h"), text.alias("text"), F.col("text").isNull().alias("lacks"), F.struct(*[F.col(f"`{c}`") for c in others]).alias("row"))
    keys = stored(rows.select("h").distinct(), "exact-hashes")
    directory = grown(first_directory(docs.sparkSession), keys, capacity)
    rank = F.struct(F.col("row.doc_id").isNotNull(), F.col("row.doc_id"), F.xxhash64(F.to_json("row")), ~F.col("lacks"))
    kept = with_bucket(rows, directory).groupBy("bucket", "h", "text").agg(F.max_by(F.struct("row", "lacks"), rank).alias("best"))
    at = {c: F.col(f"best.row.`{c}`") for c in others} | {"text": F.when(~F.col("best.lacks"), F.col("text"))}
    return kept.select(*[at[c].alias(c) for c in docs.columns])


ORACLE = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)
"""
