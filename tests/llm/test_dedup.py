import hashlib
import random
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from viewkeeper.llm import exactdedup, simhash


def by_text(rows):
    groups = defaultdict(list)
    for i, text in rows:
        groups[text or ""].append(i)
    return groups


@pytest.mark.parametrize("bits", [64, 3])
def test_exact_groups_equal_brute_force(docs, texts, bits):
    hashed = exactdedup.key_hash if bits == 64 else lambda t: F.shiftright(F.xxhash64(t), 64 - bits).cast("long")
    found = {r["doc_id"]: r for r in exactdedup.exact_groups(docs, capacity=8, hashed=hashed).collect()}
    for text, ids in by_text(texts.items()).items():
        for i in ids:
            r = found[i]
            assert (r["keep_id"], r["group_size"], r["kept"]) == (max(ids), len(ids), i == max(ids))
            assert r["text_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert len(found) == len(texts)


@pytest.mark.parametrize("stride", [1, 3, 8])
def test_directory_splits_overfull_buckets_only(spark, stride):
    keys = spark.range(4000).select(F.xxhash64("id").alias("h"))
    directory = exactdedup.grown(exactdedup.first_directory(spark), keys, 50, stride)
    rows = directory.slots.collect()
    assert {r["slot"] for r in rows} == set(range(2**directory.depth)) and len(rows) == 2**directory.depth and max(r["depth"] for r in rows) == directory.depth
    held = [0] * 2**directory.depth
    for r in keys.collect():
        held[(r["h"] % 2**64) >> (64 - directory.depth)] += 1
    for r in rows:
        width = 2 ** (directory.depth - r["depth"])
        assert r["bucket"] == r["slot"] // width * width
        assert sum(held[r["bucket"] : r["bucket"] + width]) <= 50
        if r["depth"]:
            parent = r["bucket"] // (2 * width) * 2 * width
            assert sum(held[parent : parent + 2 * width]) > 50
    assert exactdedup.grown(directory, keys.limit(40), 50, stride) is directory


def test_directory_is_as_deep_as_the_keys_need(spark):
    keys = spark.createDataFrame([((3 << 44) + (i << 40),) for i in range(16)], "h long")
    directory = exactdedup.grown(exactdedup.first_directory(spark), keys, 15)
    assert directory.depth == 17 + 4 and directory.slots.select("bucket").distinct().count() == 22
    assert exactdedup.with_bucket(keys, directory).groupBy("bucket").count().agg(F.max("count")).first()[0] <= 15


def test_a_wrong_directory_changes_the_result(docs):
    keys = docs.select(F.col("doc_id").alias("id"), exactdedup.key_hash(F.coalesce("text", F.lit(""))).alias("h"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("sha"))
    index = exactdedup.build_index(docs, keys, 16)
    right = exactdedup.looked_up(keys, docs, index).collect()
    assert sum(r["n"] for r in right) == docs.count() and index.directory.depth > 2
    moved = index.directory.slots.withColumn("bucket", F.when(F.col("bucket") == 0, -1).otherwise(F.col("bucket")))
    one = index.directory.slots.withColumn("bucket", F.lit(0).cast("long"))
    for slots in (moved, one, index.directory.slots.where("slot > 0")):
        wrong = exactdedup.HashIndex(exactdedup.Directory(slots, index.directory.depth), index.entries)
        assert exactdedup.looked_up(keys, docs, wrong).count() < len(right)


def test_index_files_hold_ranges_of_keys(docs):
    keys = docs.select(exactdedup.key_hash(F.coalesce("text", F.lit(""))).alias("h"))
    index = exactdedup.build_index(docs, keys, 16)
    by_file = index.entries.groupBy(F.input_file_name()).agg(F.min(F.struct("bucket", "h")).alias("a"), F.max(F.struct("bucket", "h")).alias("b")).orderBy("a").collect()
    assert all(x["b"] < y["a"] for x, y in zip(by_file, by_file[1:]))  # noqa: B905


def test_exact_path_has_no_python(docs):
    plan = exactdedup.exact_groups(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "InArrow" not in plan and "InPandas" not in plan


def test_exact_edges(edge, none):
    rows = exactdedup.exact_groups(edge).collect()
    assert len(rows) == edge.count()
    kept = {r["doc_id"]: r for r in rows}
    assert Counter((r["doc_id"], r["kept"]) for r in rows if r["doc_id"] == 5) == {(5, True): 1, (5, False): 1}
    assert sorted(r["doc_id"] or 0 for r in exactdedup.exact_dedup(edge).collect()) == [0, 2, 3, 5, 6, 7, 8]
    assert kept[2]["kept"] and not kept[1]["kept"] and kept[2]["group_size"] == 2
    assert kept[5]["group_size"] == 3 and not kept[4]["kept"]
    assert kept[None]["kept"]
    assert exactdedup.exact_groups(none).collect() == []
    assert exactdedup.exact_dedup(edge).columns == edge.columns
    assert sorted((r["doc_id"] or 0, r["text"]) for r in exactdedup.exact_dedup(edge.where("doc_id = 1 or doc_id is null")).collect()) == [(0, "nobody"), (1, None)]
    clash = edge.withColumns({c: F.lit(i) for i, c in enumerate(("h", "id", "sha", "bucket", "slot", "row", "lacks", "__id", "__sha", "kept"))})
    kept = exactdedup.exact_dedup(clash)
    assert kept.columns == clash.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 2, 3, 5, 6, 7, 8]
    assert {tuple(r) for r in kept.collect()} <= {tuple(r) for r in clash.collect()}
    assert Counter(r["doc_id"] for r in exactdedup.exact_groups(clash).collect()) == Counter(r["doc_id"] for r in edge.collect())


def slow_fingerprint(text):
    import xxhash

    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", words) if w]
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(prints, distance=3):
    ids = sorted(prints)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for n, i in enumerate(ids):
        for j in ids[:n]:
            if (prints[i] ^ prints[j]).bit_count() <= distance:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: find(i) for i in ids}


def test_simhash_equals_brute_force(docs, texts):
    prints = {i: slow_fingerprint(t) for i, t in texts.items()}
    want = brute_components(prints)
    rows = simhash.near_groups(docs).collect()
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in rows} == {i: (f"{prints[i]:016x}", want[i]) for i in prints}


def test_links_find_every_pair_in_a_dense_ball(spark):
    r = random.Random(5)
    centre = r.getrandbits(64)
    points = {centre} | {centre ^ (1 << a) ^ (1 << b) for a in range(12) for b in range(12)} | {r.getrandbits(64) for _ in range(300)}
    points |= {p ^ sum(1 << b for b in r.sample(range(64), 3)) for p in list(points)[:60]}
    rows = spark.createDataFrame([(simhash.signed(p),) for p in points], "fp long")
    found = [(p["a"], p["b"]) for p in simhash.links(rows).collect()]
    signed = sorted(map(simhash.signed, points))
    want = {(a, b) for i, a in enumerate(signed) for b in signed[i + 1 :] if ((a ^ b) % 2**64).bit_count() <= 3}
    assert len(found) == len(set(found)) and set(found) == want


def test_components_of_a_chain(spark):
    chain = spark.range(60).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert {r["label"] for r in simhash.components(chain).collect()} == {0}


def test_embedding_is_a_lower_bound(spark):
    r = random.Random(1)
    rows = [(simhash.signed(r.getrandbits(64)), simhash.signed(r.getrandbits(64))) for _ in range(200)]
    df = spark.createDataFrame(rows, "x long, y long").select("x", "y", F.bit_count(simhash.embedding(F.col("x")).bitwiseXOR(simhash.embedding(F.col("y")))).alias("l1"))
    for q in df.collect():
        pops = [[(v >> (2 * s) & 1) + (v >> (2 * s + 1) & 1) for s in range(32)] for v in (q["x"] % 2**64, q["y"] % 2**64)]
        assert q["l1"] == sum(abs(a - b) for a, b in zip(*pops, strict=True)) <= ((q["x"] ^ q["y"]) % 2**64).bit_count()


def test_simhash_edges(edge, none):
    rows = {r["doc_id"]: r for r in simhash.near_groups(edge).collect()}
    assert rows[1]["fingerprint"] == "0" * 16 and rows[3]["component_id"] == 1
    assert rows[5]["component_id"] == 4
    assert simhash.near_groups(none).collect() == []
    clash = edge.withColumns({c: F.lit("clash") for c in ("fingerprint", "component_id", "fp", "a", "b", "v", "label", "__kept_id")})
    assert sorted(map(str, simhash.near_groups(clash).collect())) == sorted(map(str, simhash.near_groups(edge).collect()))
    assert simhash.near_dedup(clash).columns == clash.columns and simhash.near_dedup(clash).count() == simhash.near_dedup(edge).count()
    assert simhash.near_dedup(edge).columns == edge.columns
    assert simhash.fingerprint("x y z " * 50_000) == simhash.fingerprint("x y z " * 50_000)


def test_long_text_is_hashed_whole():
    text = " ".join(f"w{i % 977}" for i in range(simhash.CHUNK + 5000))
    assert simhash.fingerprint(text) == slow_fingerprint(text)
