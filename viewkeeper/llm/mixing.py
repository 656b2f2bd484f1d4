"""Mixing sources to target weights by highest-quotient (Sainte-Lague) apportionment of equal blocks of words.

Targets: the sources share a budget by weight; what goes beyond a source's cap is shared again by
weight among the others. Quotas: the budget is cut into blocks of `block` words and the blocks go to
the sources by the highest quotients target/1, target/3, target/5 and so on; a source's blocks go to its
shards in the same way, by the shards' words. Only the quotients near the end of the queue can decide,
so a party is given its certain seats at once and only those few are ranked. Selection: in a shard the
documents stand in an order made from the seed; the line of their words is cut into blocks of equal
length, and a seeded permutation of the blocks says which are taken once more than the others.

A hot source is many shards, of about `shard_words` words each, so no task gets a whole source.

Defined cases: null text has size 0; sources are ordered by code point with null last, as a source of
its own; ties between quotients go to the party first in that order; repeated rows are documents of
their own, and of rows that share a doc_id and a size those stand first whose text has the smaller hash, so reruns agree; rows without a
doc_id are dealt to shards by their texts; with no words at all every target and every taken is 0; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, stored, text_of

WEIGHTS = (3, 1, 2)
SHARE, MOST = 1.5, 2
BLOCK = 128
SHARD_WORDS = 1 << 16
SEED = 20_240
#: Bytes of the table of sources up to which it is sent to all tasks.
MOST_BROADCAST = 4 << 20
#: Steps of the seeded permutations: primes above any number of blocks in a shard.
STEPS = (2147483647, 2147483629, 2147483587, 2147483579, 2147483563)


def size_columns(seed: int = SEED) -> list:
    """doc_id, source, size, mark (a seeded number of the document, from its text where it has no doc_id), tie (of its text)."""
    text = text_of()
    mark = _token(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("~"), F.md5(text))))
    return ["doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), mark.alias("mark"), F.xxhash64(text).alias("tie")]


def sizes_of(docs: DataFrame, seed: int = SEED) -> DataFrame:
    return docs.select(*size_columns(seed))


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """source, n, weight, source_size, target. One row per source; n counts them in order."""
    sources = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(by_name) - 1).alias("n")
    own = sources.select("source", "source_size", turn)
    own = own.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), F.col("n") % len(weights) + 1).cast("double"))
    own = own.withColumn("cap", most * F.col("source_size")).withColumn("fills_at", F.col("cap") / F.col("weight"))
    filled = Window.orderBy("fills_at", "n")
    before, after = filled.rowsBetween(Window.unboundedPreceding, -1), filled.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy(F.lit(0))
    level = (share * F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    own = own.withColumn("level", level).withColumn("place", F.row_number().over(filled))
    reached = F.min(F.when(F.col("level") <= F.col("fills_at"), F.struct("place", "level"))).over(everything)["level"]
    return own.withColumn("reached", reached).select(
        "source", "n", "weight", "source_size", F.least(F.col("cap").cast("double"), F.coalesce(F.col("reached") * F.col("weight"), F.col("cap").cast("double"))).alias("target")
    )


def apportion(parties: DataFrame, group: str, votes: str, order: str, seats: str) -> DataFrame:
    """parties with the column quota: within each group, `seats` (same in all its rows) by highest quotients votes/(2k+1)."""
    whole = Window.partitionBy(group)
    p = parties.withColumn("__v", F.sum(votes).over(whole)).withColumn("__n", F.count(F.lit(1)).over(whole))
    share, slack = F.col(votes) / F.col("__v"), F.col("__n") / 2
    certain = F.greatest(F.lit(0), F.floor(share * (F.col(seats) - slack) - 0.5)).cast("long")
    highest = F.ceil(share * (F.col(seats) + slack) + 0.5).cast("long")
    p = p.withColumn("__lo", F.when(F.col("__v") > 0, certain).otherwise(0)).withColumn("__hi", F.when(F.col("__v") > 0, highest).otherwise(-1))
    queue = p.select("*", F.explode_outer(F.when((F.col("__hi") >= F.col("__lo")) & (F.col(votes) > 0), F.sequence("__lo", "__hi"))).alias("__k"))
    ranked = Window.partitionBy(group).orderBy((F.col(votes) / (2 * F.col("__k") + 1)).desc_nulls_last(), order)
    left = F.col(seats) - F.sum(F.when(F.coalesce(F.col("__k"), F.col("__lo")) == F.col("__lo"), F.col("__lo")).otherwise(0)).over(whole)
    won = queue.withColumn("__won", (F.col("__k").isNotNull() & (F.row_number().over(ranked) <= left)).cast("long"))
    keep = [c for c in parties.columns]
    return won.groupBy(*keep).agg((F.max("__lo") + F.sum("__won")).alias("quota"))


def _token(*parts: Column) -> Column:
    """A number below 2**32 made from the parts and the same in any engine that has md5."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("long")


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST, block: int = BLOCK, shard_words: int = SHARD_WORDS, seed: int = SEED, detail: bool = False, carry: bool = False) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row; detail adds passes and the taken blocks (lo, hi in words of the document); carry adds row, the whole row."""
    sizes = stored(sizes_of(docs, seed), "mix-sizes")
    own = targets(sizes, weights, share, most)
    own = own.withColumn("one", F.lit(0)).withColumn("seats", F.round(F.sum("target").over(Window.partitionBy(F.lit(0))) / block).cast("long"))
    own = stored(apportion(own, "one", "target", "n", "seats").withColumnRenamed("quota", "blocks").drop("one", "seats"), "mix-sources")
    held = own.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length("source")), F.lit(0)).alias("bytes")).first()
    per_source = F.broadcast(own) if 64 * held["n"] + held["bytes"] <= MOST_BROADCAST else own
    shards = F.greatest(F.lit(1), F.ceil(F.col("source_size") / shard_words)).cast("long")
    rows, whole = sizes, []
    if carry:
        rows, whole = docs.select(*size_columns(seed), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")), ["row"]
    placed = (
        rows.join(per_source.withColumnRenamed("source", "__source"), F.col("source").eqNullSafe(F.col("__source")))
        .select("doc_id", "size", "source_size", "target", "n", "blocks", "mark", "tie", (F.col("mark") % shards).alias("shard"), *whole)
    )
    line = Window.partitionBy("n", "shard").orderBy("mark", F.col("doc_id"), "size", "tie")
    placed = stored(placed.withColumn("end", F.sum("size").over(line)).withColumn("start", F.col("end") - F.col("size")), "mix-lines")
    held = placed.groupBy("n", "shard").agg(F.sum("size").alias("words"), F.max("blocks").alias("blocks"))
    quotas = apportion(held, "n", "words", "shard", "blocks").drop("blocks")
    cut = F.greatest(F.lit(1), F.round(F.col("words") / block)).cast("long")
    quotas = quotas.withColumn("cut", cut).withColumn("quota", F.least(F.col("quota"), (most * F.col("cut")).cast("long")))
    quotas = quotas.select(
        "n",
        "shard",
        "words",
        "cut",
        F.expr("quota div cut").alias("passes"),
        (F.col("quota") % F.col("cut")).alias("rest"),
        F.element_at(F.array(*map(F.lit, STEPS)), (_token(F.lit(seed), F.col("n"), F.col("shard")) % len(STEPS) + 1).cast("int")).alias("step"),
        _token(F.lit(seed), F.lit("from"), F.col("n"), F.col("shard")).alias("from"),
    )
    got = placed.join(quotas, ["n", "shard"])
    at = lambda p: F.when(F.col("words") > 0, F.floor(((p + 1) * F.col("cut") - 1) / F.greatest(F.col("words"), F.lit(1)))).cast("long")
    edge = lambda j: F.floor(j * F.col("words") / F.col("cut")).cast("long")
    over = F.when(F.col("size") > 0, F.sequence(at(F.col("start")), at(F.col("end") - 1))).otherwise(F.array().cast("array<bigint>"))
    chosen = F.filter(over, lambda j: F.pmod(j * F.col("step") + F.col("from"), F.col("cut")) < F.col("rest"))
    parts = F.transform(chosen, lambda j: F.struct(F.greatest(edge(j), F.col("start")).alias("lo"), F.least(edge(j + 1), F.col("end")).alias("hi")))
    got = got.withColumn("parts", parts)
    taken = F.col("passes") * F.col("size") + F.aggregate("parts", F.lit(0).cast("long"), lambda s, p: s + p["hi"] - p["lo"])
    columns = ["doc_id", "size", "source_size", "target", taken.alias("taken")]
    columns += whole
    if detail:
        columns += ["passes", F.transform("parts", lambda p: F.struct((p["lo"] - F.col("start")).alias("lo"), (p["hi"] - F.col("start")).alias("hi"))).alias("parts")]
    return got.select(*columns)


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The mix itself, with the columns of docs: a row for each full pass over a document, and one with the words of its other taken blocks.

    Rows of which nothing is taken (all those without words among them) are not in it; null texts count as empty; rows that repeat are
    documents of their own; columns of docs may have any names; an empty table gives an empty one."""
    plan = mix(docs, detail=True, carry=True, **options).where("taken > 0")
    whole = plan.where("passes > 0").select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("passes")))).select("row.*")
    part = plan.where("size(parts) > 0").select("row.*", F.to_json("parts").alias("__spans"))
    names = list(docs.columns)
    at, length = names.index("text"), names.index("n_chars") if "n_chars" in names else None

    def run(batches: Iterator) -> Iterator:
        import json
        import re

        import pyarrow as pa

        word = re.compile(WORD)
        for batch in batches:
            texts = []
            for text, spans in zip(batch.column(at), batch.column(batch.num_columns - 1), strict=True):
                text = text.as_py() or ""
                words = [(m.start(), m.end()) for m in word.finditer(text)]
                merged: list[list[int]] = []
                for s in sorted((s["lo"], s["hi"]) for s in json.loads(spans.as_py())):
                    if merged and merged[-1][1] == s[0]:
                        merged[-1][1] = s[1]
                    else:
                        merged.append(list(s))
                texts.append("\n".join(text[words[lo][0] : words[hi - 1][1]] for lo, hi in merged))
            columns = batch.columns[:-1]
            columns[at] = pa.array(texts, pa.string())
            if length is not None:
                columns[length] = pa.array(list(map(len, texts)), columns[length].type)
            yield pa.RecordBatch.from_arrays(columns, names)

    return whole.unionByName(part.mapInArrow(run, docs.schema))


def _md5(*parts: str) -> str:
    return f"('0x' || md5({' || chr(58) || '.join(parts)})[1:8])::BIGINT"


#: The same in SQL, with the seats given one by one and the words of the blocks counted one block at a time.
ORACLE = f"""WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^ \\x09-\\x0D]+'))::BIGINT AS size FROM documents),
o AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS n FROM (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source)),
w AS (SELECT *, {list(WEIGHTS)}[n % {len(WEIGHTS)} + 1]::DOUBLE AS weight, ({MOST} * source_size)::DOUBLE AS cap FROM o),
l AS (SELECT *, cap / weight AS fills_at, ({SHARE}::DOUBLE * (SELECT sum(source_size) FROM o) - coalesce(sum(cap) OVER (ORDER BY cap / weight, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
  / sum(weight) OVER (ORDER BY cap / weight, n ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
t AS (SELECT *, least(cap, coalesce((SELECT min_by(level, (fills_at, n)) FROM l WHERE level <= fills_at) * weight, cap)) AS target FROM l),
q AS (SELECT n, count(*) AS blocks FROM (
  SELECT n, row_number() OVER (ORDER BY target / (2 * range + 1) DESC, n) AS turn FROM t, range((SELECT (sum(source_size) * {MOST} // {BLOCK})::BIGINT + 1 FROM o)) WHERE target > 0)
  WHERE turn <= (SELECT round(sum(target) / {BLOCK}) FROM t) GROUP BY n),
p AS (SELECT d.*, t.n, t.source_size, t.target, coalesce(q.blocks, 0) AS blocks, {_md5(f"'{SEED}'", "d.doc_id")} AS mark,
  mark % greatest(1, ceil(t.source_size / {SHARD_WORDS}))::BIGINT AS shard FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source LEFT JOIN q USING (n)),
e AS (SELECT *, (sum(size) OVER (PARTITION BY n, shard ORDER BY mark, doc_id, size ROWS UNBOUNDED PRECEDING))::BIGINT AS stop, stop - size AS start FROM p),
h AS (SELECT n, shard, sum(size)::BIGINT AS words, max(blocks) AS blocks, greatest(1, round(sum(size) / {BLOCK}))::BIGINT AS cut FROM e GROUP BY ALL),
s AS (SELECT n, shard, count(*) AS quota FROM (
  SELECT n, shard, blocks, row_number() OVER (PARTITION BY n ORDER BY words / (2 * k + 1) DESC, shard) AS turn FROM (SELECT *, unnest(range(blocks)) AS k FROM h WHERE words > 0))
  WHERE turn <= blocks GROUP BY ALL),
g AS (SELECT h.*, least(coalesce(quota, 0), {MOST} * cut) // cut AS passes, least(coalesce(quota, 0), {MOST} * cut) % cut AS rest,
  {list(STEPS)}[{_md5(f"'{SEED}'", "n", "shard")} % {len(STEPS)} + 1] AS step, {_md5(f"'{SEED}'", "'from'", "n", "shard")} AS first FROM h LEFT JOIN s USING (n, shard)),
b AS (SELECT *, (j * words) // cut AS lo, ((j + 1) * words) // cut AS hi FROM (SELECT *, unnest(range(cut)) AS j FROM g WHERE words > 0) WHERE (j * step + first) % cut < rest)
SELECT e.doc_id, e.size, e.source_size, e.target,
  (any_value(g.passes) * e.size + coalesce(sum(least(b.hi, e.stop) - greatest(b.lo, e.start)) FILTER (b.j IS NOT NULL), 0))::BIGINT AS taken
FROM e JOIN g USING (n, shard) LEFT JOIN b ON b.n = e.n AND b.shard = e.shard AND b.hi > e.start AND b.lo < e.stop GROUP BY e.doc_id, e.size, e.source_size, e.target, e.start"""
