"""Exact top-k by inner product with a table of pivots.

Vectors become whole numbers. The distances of every vector to `pivots` pivots are computed once. For
a query q and a candidate c the triangle inequality bounds their distance from below by the largest
difference of their distances to a pivot, and so their inner product from above, as
2*q.c = |q|^2 + |c|^2 - d(q,c)^2. Candidates are evaluated in the order of that bound, and a query stops
as soon as the next bound is below its k-th score. No pair is evaluated twice, and none in another way.

Vectors form shelves of about `shelf`: those nearest the same of the first pivots, of which there are as many as it takes shelves,
dealt out by a hash where they are more. Queries form blocks of up to `block` in the same way. A block first visits the first shelf of its own pivot (its home); the k-th scores found there
go with it to all other shelves, so that these are searched, or passed over whole by the range of their distances, from a
threshold on. The winners of the shelves are ranked at the end. Only the pivots and the number of shelves of each
are sent to tasks or to the driver, and there are `pivots` of both at most.

Defined cases: vectors that are null or hold a null or a number that is not finite take no part;
vectors of unequal length meet as if the shorter ended in zeros; an empty vector scores 0 with all;
ties go to the smaller vec_id; rows that share a vec_id are candidates of their own, are never
candidates of each other, and as queries count once if their vectors are equal; a null vec_id takes no part; an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import first_by_hash, stored

K, SCALE, EVERY = 20, 64, 20
PIVOTS, SAMPLE = 128, 2048
SHELF, BLOCK = 8192, 256
#: Candidates evaluated at a time, in order of their bounds: the first time so many, then twice as many, up to the last.
FIRST, MOST = 64, 2048


def whole_vectors(rows: DataFrame, scale: int = SCALE, column: str = "embedding") -> DataFrame:
    """vec_id, v: the vectors that take part, as whole numbers."""
    x = F.col(column)
    bad = F.exists(x, lambda c: c.isNull() | F.isnan(c.cast("double")) | (F.abs(c.cast("double")) == float("inf")))
    v = F.transform(x, lambda c: F.floor(scale * c.cast("double")).cast("double"))
    return rows.where(x.isNotNull() & F.col("vec_id").isNotNull() & ~F.coalesce(bad, F.lit(True))).select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v"))


def choose_pivots(vectors: DataFrame, count: int = PIVOTS, sample: int = SAMPLE):
    """Far-apart vectors of the `sample` first by a hash of vec_id: which pivots are chosen alters the work, never the result."""
    import numpy as np

    rows = [r["v"] for r in first_by_hash(vectors.withColumn("h", F.xxhash64("vec_id")), "h", sample, "vec_id", "v").collect()]
    width = max(map(len, rows), default=0)
    if not width:
        return np.zeros((0, 0))
    a = np.zeros((len(rows), width))
    for i, r in enumerate(rows):
        a[i, : len(r)] = r
    picked, far = [0], np.square(a - a[0]).sum(1)
    while len(picked) < min(count, len(a)) and far.max() > 0:
        picked.append(int(far.argmax()))
        far = np.minimum(far, np.square(a - a[picked[-1]]).sum(1))
    return a[picked]


def pivot_table(vectors: DataFrame, pivots, cells: int = PIVOTS) -> DataFrame:
    """vec_id, v (the numbers' bytes), square (|v|^2), away (bytes of the distance to each pivot, in single precision), cell (the nearest
    of the first `cells` pivots, which lie far apart)."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            v = matrix(batch.column(1))
            width = max(v.shape[1], pivots.shape[1])
            wide = lambda a: np.pad(a, ((0, 0), (0, width - a.shape[1])))  # noqa: B023, E731
            own, away = wide(v), np.zeros((len(v), len(pivots)))
            for i, p in enumerate(wide(pivots)):
                away[:, i] = np.sqrt(np.square(own - p).sum(1))
            cell = away[:, :cells].argmin(1) if len(pivots) else np.zeros(len(v), int)
            lengths = [len(x) for x in batch.column(1)]
            columns = [batch.column(0), pa.array([row[:n].tobytes() for row, n in zip(v, lengths, strict=True)], pa.binary()), pa.array(np.square(v).sum(1), pa.float64()), pa.array([r.tobytes() for r in away.astype(np.float32)], pa.binary()), pa.array(cell, pa.int32())]
            yield pa.RecordBatch.from_arrays(columns, ["vec_id", "v", "square", "away", "cell"])

    return vectors.mapInArrow(run, "vec_id long, v binary, square double, away binary, cell int")


def matrix(lists):
    """An Arrow array of lists of numbers as rows padded with zeros."""
    import numpy as np
    import pyarrow.compute as pc

    lengths, flat = pc.list_value_length(lists).to_numpy(zero_copy_only=False), lists.flatten().to_numpy(zero_copy_only=False)
    out = np.zeros((len(lengths), int(lengths.max(initial=0))))
    out[np.arange(out.shape[1]) < lengths[:, None]] = flat
    return out


def unpacked(cells, kind=float):
    """The same from an Arrow array of bytes of numbers."""
    import numpy as np
    import pyarrow.compute as pc

    lengths = pc.binary_length(cells).to_numpy(zero_copy_only=False) // np.dtype(kind).itemsize
    flat = np.frombuffer(b"".join(cells.to_pylist()), kind)
    out = np.zeros((len(lengths), int(lengths.max(initial=0))))
    out[np.arange(out.shape[1]) < lengths[:, None]] = flat
    return out


#: Candidates whose bounds are computed at a time, so that they stay in a core's cache.
TILE = 1024
#: Steps from 0 to the cap of the distances that bounds are computed from.
STEPS = 32_000


def intervals(away):
    """Distances as intervals of single precision that surely hold them: a rounding error grows with the distance."""
    import numpy as np

    return [(away * (1 + e)).astype(np.float32) for e in (-(2**-21), 2**-21)]


def bound_from(q_square, c_square, apart):
    """What no inner product exceeds between vectors of these squares that are at least `apart`; with more slack than rounding errors."""
    both = q_square + c_square
    return (both - apart * apart) / 2 + 1e-5 * both + 1


def upper_bounds(q, c):
    """For each query and candidate a number that their inner product does not exceed; -inf for a query's own id.

    The largest difference of two distances to a pivot is a lower bound of the vectors' distance. Distances are counted here in whole
    steps of a grid, and those beyond its cap, which outliers cause, as the cap: both make a difference smaller by two steps at most
    or leave it, so what remains is a lower bound."""
    import numpy as np

    f = np.float32
    each = np.concatenate([q["away"].max(1, initial=0), c["away"].max(1, initial=0)])
    cap = 4 * float(np.median(each)) or 1.0
    step = cap / STEPS
    near, far = (np.ascontiguousarray((np.minimum(x["away"], cap) / step).astype(np.int16).T) for x in (q, c))
    out = np.empty((len(q["id"]), len(c["id"])), f)
    for at in range(0, out.shape[1], TILE):
        some = slice(at, min(at + TILE, out.shape[1]))
        apart = np.zeros((out.shape[0], some.stop - at), np.int16)
        gap = np.empty_like(apart)
        for a, b in zip(near, far, strict=True):
            np.subtract(a[:, None], b[None, some], out=gap)
            np.abs(gap, out=gap)
            np.maximum(apart, gap, out=apart)
        least = np.maximum(apart.astype(f) - 2, 0) * f(step * (1 - 2**-20))
        out[:, some] = bound_from(q["square"][:, None].astype(f), c["square"][None, some].astype(f), least)
    out[q["id"][:, None] == c["id"][None, :]] = -np.inf
    return out


def shelf_bounds(q, c):
    """For each query a number that its inner product with no vector of the shelf exceeds: by the range of the shelf's distances to each pivot."""
    import numpy as np

    (q_low, q_high), (c_low, c_high) = intervals(q["away"]), intervals(c["away"])
    if not q_low.shape[1]:
        return np.full(len(q_low), np.inf)
    apart = np.maximum(0, np.maximum(q_low - c_high.max(0), c_low.min(0) - q_high).max(1))
    return bound_from(q["square"], c["square"].max(), apart.astype(float))


def search_block(q, c, k: int = K, least=None):
    """Top k of candidates c for queries q: (query's place, vec_id, score), and by query how many pairs were evaluated. q and c are dicts of arrays.

    least: for each query a score that k candidates elsewhere reach, or -inf; candidates whose bound is below it cannot win."""
    import numpy as np

    width = max(q["v"].shape[1], c["v"].shape[1])
    wide = lambda a: np.pad(a, ((0, 0), (0, width - a.shape[1])))
    # Whole numbers are exact as doubles up to 2**53; beyond that they are multiplied as Python's numbers.
    reach = max(np.abs(q["v"]).max(initial=0), 1) * max(np.abs(c["v"]).max(initial=0), 1) * max(width, 1)
    qv, cv = wide(q["v"]), wide(c["v"])
    if reach >= 2**53:
        qv, cv = qv.astype(int).astype(object), cv.astype(int).astype(object)
    elif reach < 2**24:
        qv, cv = qv.astype(np.float32), cv.astype(np.float32)  # as exact, and faster
    least = np.full(len(qv), -np.inf) if least is None else least
    evaluated, found = np.zeros(len(qv), int), []
    asked = np.flatnonzero(shelf_bounds(q, c) >= least)
    if not len(asked) or not len(cv):
        return found, evaluated
    bound, ids = upper_bounds({x: a[asked] for x, a in q.items()}, c), c["id"]
    for i, row in zip(asked, bound, strict=True):
        near = np.flatnonzero(row >= max(least[i], np.finfo(np.float32).min))
        near = near[np.argsort(-row[near])]
        own, scores = near[:0], qv[i][:0]
        at, size, limit = 0, max(FIRST, 2 * k), least[i]
        while at < len(near) and row[near[at]] >= limit:
            some = near[at : at + size]
            own, scores = np.concatenate([own, some]), np.concatenate([scores, cv[some] @ qv[i]])
            at, size = at + len(some), min(2 * size, MOST)
            if len(own) > k:
                top = np.lexsort((ids[own], -scores))[:k]
                own, scores = own[top], scores[top]
            if len(own) == k:
                limit = max(limit, scores.min())
        evaluated[i] = at
        found += [(int(i), int(ids[j]), int(s)) for j, s in zip(own, scores, strict=True) if s >= least[i]]
    return found, evaluated


def dealt(table: DataFrame, size: int, label: str) -> DataFrame:
    """table with the group of about `size` rows that each row belongs to in its cell."""
    held = table.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / size).alias("__parts"))
    # A row for each pivot at most.
    return table.join(F.broadcast(held), "cell").withColumn(label, F.pmod(F.xxhash64("vec_id", "v"), "__parts")).drop("__parts")


VISITED = "cell int, block long, query_id long, query_key long, vec_id long, score long, evaluated long, v binary, square double, away binary, least double"


def visit(visits: DataFrame, k: int) -> DataFrame:
    """For each row of visits (cell, block, asked, rows: lists of packed vectors) the shelf's winners, and for each query a row without
    a winner that counts its evaluations and carries its vector with the score that it needs by now."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        schema = pa.schema([("cell", pa.int32()), *((x, pa.int64()) for x in ("block", "query_id", "query_key", "vec_id", "score", "evaluated")), ("v", pa.binary()), ("square", pa.float64()), ("away", pa.binary()), ("least", pa.float64())])

        def arrays(column, i: int):
            flat = column.slice(i, 1).flatten()
            parts = dict(zip([f.name for f in flat.type], flat.flatten(), strict=True))
            numbers = lambda name: parts[name].to_numpy(zero_copy_only=False)
            return parts, {"id": numbers("vec_id"), "v": unpacked(parts["v"]), "square": numbers("square"), "away": unpacked(parts["away"], np.float32)}

        for batch in batches:
            for i in range(batch.num_rows):
                (parts, q), (_, c) = arrays(batch.column(2), i), arrays(batch.column(3), i)
                least = parts["least"].to_numpy(zero_copy_only=False).copy()
                found, evaluated = search_block(q, c, k, least)
                keys = [hash_row(row) for row in q["v"]]
                scores: dict[int, list[int]] = {}
                for p, _, score in found:
                    scores.setdefault(p, []).append(score)
                for p, own in scores.items():
                    if len(own) == k:
                        least[p] = max(least[p], min(own))
                n = len(found)
                none = [None] * n
                ids = [int(x) for x in q["id"]]
                columns = [
                    [batch.column(0)[i].as_py()] * (n + len(ids)),
                    [batch.column(1)[i].as_py()] * (n + len(ids)),
                    [ids[p] for p, _, _ in found] + ids,
                    [keys[p] for p, _, _ in found] + keys,
                    [v for _, v, _ in found] + [None] * len(ids),
                    [s for _, _, s in found] + [None] * len(ids),
                    [0] * n + [int(x) for x in evaluated],
                    none + parts["v"].to_pylist(),
                    none + parts["square"].to_pylist(),
                    none + parts["away"].to_pylist(),
                    none + least.tolist(),
                ]
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(columns, schema, strict=True)], schema=schema)

    return visits.select("cell", "block", "asked", "rows").mapInArrow(run, VISITED)


def top_k(rows: DataFrame, is_query: Column, k: int = K, scale: int = SCALE, pivots: int = PIVOTS, shelf: int = SHELF, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score, evaluated (how many candidates were multiplied with the query; the same in all its rows)."""
    vectors = stored(whole_vectors(rows, scale), "topk-vectors")
    cells = min(pivots, max(1, -(-vectors.count() // shelf)))
    table = stored(pivot_table(vectors, choose_pivots(vectors, pivots), cells), "topk-pivots")
    packed = ["vec_id", "v", "square", "away"]
    shelves = dealt(table, shelf, "part").groupBy("cell", "part").agg(F.collect_list(F.struct(*packed)).alias("rows"))
    shelves = stored(shelves, "topk-shelves")
    places = shelves.groupBy("cell").agg(F.min("part").alias("home"), F.max("part").alias("last")).orderBy("cell").collect()  # a row for each pivot at most
    first = F.create_map(*[F.lit(x) for r in places for x in (r["cell"], r["home"])]) if places else None
    asking = table.where(is_query).dropDuplicates(["vec_id", "v"])
    if not places:
        return asking.select(F.col("vec_id").alias("query_id"), F.lit(0).alias("rank"), "vec_id", F.lit(0).cast("long").alias("score"), F.lit(0).cast("long").alias("evaluated")).limit(0)
    asked = dealt(asking, block, "block").groupBy("cell", "block").agg(F.collect_list(F.struct(*packed, F.lit(float("-inf")).alias("least"))).alias("asked"))
    home = stored(visit(asked.withColumn("part", first[F.col("cell")]).join(shelves, ["cell", "part"]), k), "topk-home")
    blocks = home.where("vec_id is null").groupBy("cell", "block").agg(F.collect_list(F.struct(F.col("query_id").alias("vec_id"), "v", "square", "away", "least")).alias("asked"))
    every = F.array(*[F.struct(F.lit(r["cell"]).alias("cell"), F.lit(r["last"]).alias("last"), F.lit(r["home"]).alias("home")) for r in places])
    stops = blocks.select(F.col("cell").alias("own"), "block", "asked", F.explode(every).alias("stop"))
    stops = stops.select("own", "block", "asked", F.col("stop.cell").alias("cell"), "stop.home", F.explode(F.sequence(F.lit(0).cast("long"), F.col("stop.last"))).alias("part"))
    others = visit(stops.where((F.col("own") != F.col("cell")) | (F.col("part") != F.col("home"))).join(shelves, ["cell", "part"]), k)
    # A query's winners are at most k for each shelf.
    own = Window.partitionBy("query_id", "query_key")
    columns = ["query_id", "query_key", "vec_id", "score", "evaluated"]
    won = home.select(*columns).unionByName(others.select(*columns))
    ranked = won.withColumn("rank", F.row_number().over(own.orderBy(F.col("score").desc_nulls_last(), "vec_id"))).withColumn("evaluated", F.sum("evaluated").over(own))
    return ranked.where((F.col("rank") <= k) & F.col("vec_id").isNotNull()).select("query_id", "rank", "vec_id", "score", "evaluated")


def hash_row(row) -> int:
    """Tells apart different vectors asked under one vec_id; trailing zeros do not matter."""
    import numpy as np
    import xxhash

    last = np.flatnonzero(row)
    x = xxhash.xxh64_intdigest(np.ascontiguousarray(row[: last[-1] + 1 if len(last) else 0]).tobytes())
    return x - (1 << 64) if x >> 63 else x


ORACLE = f"""
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor({SCALE} * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % {EVERY} = 0 AND c.vec_id <> q.vec_id
)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INT) AS rank, vec_id, score
FROM s QUALIFY rank <= {K}
"""
