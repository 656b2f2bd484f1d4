"""The pipeline against brute force, stage by stage."""

import hashlib
import re
from collections import Counter, defaultdict

import corpus_pipeline
from pyspark.sql import functions as F
from viewkeeper.llm import langid, mixing

from .test_nearcopies import brute_components


def test_stages_equal_brute_force(spark, sf, tmp_path):
    from tokenizers import Tokenizer

    from viewkeeper.llm import bpe

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    states = [docs]
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, states[-1], sf).write.parquet(str(tmp_path / str(i)))
        states.append(spark.read.parquet(str(tmp_path / str(i))))
    start, known, exact, near, mix, tokens = [s.collect() for s in states]
    assert all(s.columns == columns for s in states[:-1])

    labels = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    assert {r["doc_id"] for r in known} == {i for i, r in labels.items() if r["lang_pred"] != "und" and r["score"] >= langid.LEAST_SCORE}
    assert all(r["doc_id"] in {k["doc_id"] for k in known} for r in start if re.search("[A-Za-z]{3} [A-Za-z]{2}", r["text"] or ""))

    last = {}
    for r in known:
        last[r["text"]] = max(r["doc_id"], last.get(r["text"], -1))
    assert sorted(r["doc_id"] for r in exact) == sorted(last.values())

    roots = brute_components([(r["doc_id"], r["text"]) for r in exact])
    assert sorted(r["doc_id"] for r in near) == sorted(set(roots.values()))

    plan = {r["doc_id"]: r["taken"] for r in mixing.mix(states[3]).collect() if r["taken"]}
    words = Counter()
    for r in mix:
        words[r["doc_id"]] += len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
        assert r["n_chars"] == len(r["text"])
    assert words == plan

    t = Tokenizer.from_file(bpe.vocabulary_path())
    want = Counter((r["doc_id"], hashlib.sha256(",".join(map(str, t.encode(r["text"], add_special_tokens=False).ids)).encode()).hexdigest()) for r in mix)
    assert Counter((r["doc_id"], r["ids_sha256"]) for r in tokens) == want
    assert len(corpus_pipeline.run(spark, sf).columns) == 4


def test_stages_take_empty_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, sf).collect() == []


def test_stages_take_nulls_repeats_long_texts_and_clashing_columns(spark, sf, edge):
    """Every stage on rows of every kind: the rows that stay are rows that came, and columns of other names stay as they are."""
    names = ("h", "id", "sha", "bucket", "score", "size", "row", "mark", "point", "component_id", "label", "fingerprint", "__id", "__kept_id")
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(30).withColumn("keep_id", F.lit("x"))
    docs = docs.unionByName(edge).unionByName(edge.where("doc_id = 6 or doc_id is null")).withColumns({c: F.lit(i) for i, c in enumerate(names)})
    came = Counter(map(tuple, docs.drop("text", "n_chars").collect()))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, docs, sf)
        assert kept.columns == docs.columns
        rows = Counter(map(tuple, kept.drop("text", "n_chars").collect()))
        assert rows and (set(rows) <= set(came) if name == "mix_sources" else rows <= came), name
    tokens = corpus_pipeline.STAGES[-1][1](spark, docs.where("doc_id is null or doc_id <> 7"), sf)
    assert tokens.count() == docs.where("doc_id is null or doc_id <> 7").count()


def test_near_dedup_keeps_one_of_each_group(spark, sf, edge):
    rows = corpus_pipeline.near_dedup(spark, edge, sf).collect()
    assert sorted(r["doc_id"] or 0 for r in rows) == [0, 1, 4, 6, 7, 8]


def test_sources_are_met(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    taken, target = defaultdict(int), {}
    for r in mixing.mix(docs).join(docs.select("doc_id", "source"), "doc_id").collect():
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
    assert all(abs(taken[s] - target[s]) < 300 for s in target)


def test_workers_are_given_few_bytes_at_a_time(spark, sf):
    """Whole texts in batches of a number of rows alone can be any size."""
    from viewkeeper.llm.common import BATCH_BYTES

    name, docs = "spark.sql.execution.arrow.maxBytesPerBatch", spark.read.parquet(f"{sf}/documents.parquet")
    size = "doc_id long, n long"

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["doc_id", "n"])

    long = spark.range(0, 3000, 1, 1).selectExpr("id AS doc_id", "repeat('word ', 2000) AS text")
    before = spark.conf.get(name, None)
    try:
        for stage in ("language_id", "near_dedup", "mix_sources", "bpe"):
            spark.conf.unset(name)
            dict(corpus_pipeline.STAGES)[stage](spark, docs.limit(20), sf)
            assert max(r["n"] for r in long.mapInArrow(run, size).collect()) < BATCH_BYTES + 100_000
        spark.conf.set(name, "1000000")
        dict(corpus_pipeline.STAGES)["bpe"](spark, docs.limit(20), sf)
        assert spark.conf.get(name) == "1000000"
    finally:
        spark.conf.unset(name)
        if before is not None:
            spark.conf.set(name, before)
