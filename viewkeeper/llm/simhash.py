"""SimHash near-dedup by segment popcounts.

A fingerprint of 64 bits is cut into 32 segments of two bits. Its embedding is the vector of the
segments' bit counts, kept in unary (0, 1, 2 ones as 00, 01, 11), so that the Manhattan distance of
two embeddings is the number of bits in which their codes differ. It is never more than the
Hamming distance of the fingerprints. The 32 axes are cut into six groups; two points within three
steps of each other agree on all axes of three groups at least, so a join on the grid cell of every
choice of three groups finds every pair. A pair that passes the bound is verified on the
fingerprints; it is emitted in the first cell that it shares only.

Copies and other rows of one fingerprint are one point, so that no group of rows is paired with
itself, and a point has at most C(64,1)+C(64,2)+C(64,3) = 43,744 true neighbours. Components come
from minimum labels over the links, with pointer jumping, written to the shared folder each round.

Defined cases: null text counts as the empty text; a text without words has fingerprint zero and is
linked like any other; ties cannot arise as the smallest doc_id names a component; repeated rows
link through their fingerprint; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored, text_of

SHINGLE, SEED, DISTANCE = 3, 42, 3
GROUPS = 2 * DISTANCE
#: Shingles hashed at a time, so that a very long text needs no more memory than this.
CHUNK = 1 << 16
_LOW = 0x5555555555555555


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprint(text: str, size: int = SHINGLE, seed: int = SEED) -> int:
    """The fingerprint as an unsigned number."""
    import numpy as np
    import xxhash

    words = text.encode().lower().split()  # of bytes: ASCII letters and ASCII white space only
    if not words:
        return 0
    digest = xxhash.xxh64_digest
    total = max(1, len(words) - size + 1)
    counts = np.zeros(2048, np.int64)
    place = np.arange(8, dtype=np.intp) * 256
    for at in range(0, total, CHUNK):
        some = words[at : at + CHUNK + size - 1]
        joined = b" ".join(some)
        ends = np.cumsum(np.fromiter(map(len, some), np.int64, len(some)) + 1)
        starts = [0, *ends[:-1].tolist()]
        stops = (ends[size - 1 :] - 1).tolist() or [len(joined)]
        hashed = b"".join([digest(joined[a:b], seed) for a, b in zip(starts, stops)])  # noqa: B905  starts are longer
        counts += np.bincount((np.frombuffer(hashed, np.uint8).reshape(-1, 8) + place).ravel(), minlength=2048)
    bits = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)
    ones = (counts.reshape(8, 256) @ bits).ravel()
    return int.from_bytes(np.packbits(2 * ones > total).tobytes(), "big")


def fingerprints(docs: DataFrame, size: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """doc_id, fp (the fingerprint's bits as a long)."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            found = [signed(fingerprint(t.as_py(), size, seed)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, "doc_id long, fp long")


def embedding(fp: Column) -> Column:
    """The segments' bit counts in unary, in one long."""
    low, next_bit = F.lit(_LOW), F.shiftrightunsigned(fp, 1)
    return F.shiftleft(fp.bitwiseAND(next_bit).bitwiseAND(low), 1).bitwiseOR(fp.bitwiseOR(next_bit).bitwiseAND(low))


def group_masks(groups: int = GROUPS) -> list[int]:
    """The bits of each group's axes."""
    cuts = [round(i * 32 / groups) for i in range(groups + 1)]
    return [sum(3 << (2 * s) for s in range(a, b)) for a, b in zip(cuts, cuts[1:])]  # noqa: B905


def links(points: DataFrame, distance: int = DISTANCE, groups: int = GROUPS) -> DataFrame:
    """a, b: every pair of different fp of points (unique) within `distance` bits, a before b."""
    masks, cells = group_masks(groups), list(combinations(range(groups), groups - distance))
    skipped = [[masks[g] for g in range(cell[-1]) if g not in cell] for cell in cells]  # groups that must differ if this cell is a pair's first
    widest = max(map(len, skipped))
    e = embedding(F.col("fp"))
    dealt = points.select(
        "fp",
        e.alias("e"),
        F.explode(F.array(*[F.struct(F.lit(i).alias("cell"), e.bitwiseAND(F.lit(signed(sum(masks[g] for g in c)))).alias("at")) for i, c in enumerate(cells)])).alias("k"),
    ).select("fp", "e", "k.cell", "k.at")
    left, right = dealt.alias("x"), dealt.alias("y")
    off = F.col("x.e").bitwiseXOR(F.col("y.e"))
    first = F.lit(True)
    for i in range(widest):
        must = F.element_at(F.array(*[F.lit(signed(s[i])) if i < len(s) else F.lit(0).cast("long") for s in skipped]), F.col("x.cell") + 1)
        first = first & ((must == 0) | (off.bitwiseAND(must) != 0))
    near = (
        (F.col("x.cell") == F.col("y.cell"))
        & (F.col("x.at") == F.col("y.at"))
        & (F.col("x.fp") < F.col("y.fp"))
        & (F.bit_count(off) <= distance)
        & (F.bit_count(F.col("x.fp").bitwiseXOR(F.col("y.fp"))) <= distance)
        & first
    )
    return left.join(right, near).select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))


def components(edges: DataFrame) -> DataFrame:
    """v, label: for every vertex of the edges (a, b) the smallest vertex that it reaches."""
    edges = stored(edges.select("a", "b").union(edges.select("b", "a")), "simhash-links")
    labels = stored(edges.groupBy(F.col("a").alias("v")).agg(F.least(F.col("v"), F.min("b")).alias("label")), "simhash-labels")
    while True:
        over = edges.join(labels, edges["b"] == labels["v"]).groupBy("a").agg(F.min("label").alias("best"))
        nearest = labels.join(over, labels["v"] == over["a"]).select("v", F.col("label").alias("was"), F.least("label", "best").alias("next"))
        to = labels.select(F.col("v").alias("next"), F.col("label").alias("jump"))
        moved = stored(nearest.join(to, "next").select("v", "was", F.least("next", "jump").alias("label")), "simhash-labels")
        labels = moved.select("v", "label")
        if moved.where("label <> was").isEmpty():
            return labels


def near_groups(docs: DataFrame, size: int = SHINGLE, seed: int = SEED, distance: int = DISTANCE) -> DataFrame:
    """doc_id, fingerprint, component_id of every row."""
    prints = stored(fingerprints(docs, size, seed), "simhash-prints")
    points = stored(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "simhash-points")
    labels = components(links(points.select("fp"), distance, 2 * distance)).withColumnRenamed("v", "fp")
    named = points.join(labels, "fp", "left").select("fp", "least", F.coalesce("label", "fp").alias("label"))
    named = stored(named, "simhash-named")
    roots = named.groupBy("label").agg(F.min("least").alias("component_id"))
    of_print = named.join(roots, "label").select("fp", "component_id")
    return prints.join(of_print, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def near_dedup(docs: DataFrame) -> DataFrame:
    """The rows of docs with the smallest doc_id of their component, with all their columns, whatever their names.

    Null texts count as empty, and texts without words are linked; rows that share a doc_id stay or go together, and so do
    those without one; an empty table gives an empty one."""
    kept = near_groups(docs).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__kept_id")).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["__kept_id"]), "left_semi")
