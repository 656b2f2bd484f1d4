"""Mixing, search, chat, tokens, and the pipeline."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from viewkeeper.llm import bpe, chat, mixing, registry, topk


def slow_targets(sizes, weights=(3, 1, 2), share=1.5, most=2):
    """The budget poured in rounds: what overflows is shared again."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    got, left = {}, share * sum(sizes.values())
    open_ = set(names)
    while open_:
        total = sum(w[s] for s in open_)
        over = {s for s in open_ if left * w[s] / total > most * sizes[s]}
        if not over:
            return got | {s: left * w[s] / total for s in open_}
        for s in over:
            got[s] = float(most * sizes[s])
            left -= got[s]
        open_ -= over
    return got


def sainte_lague(votes, seats):
    got = Counter()
    for _ in range(seats):
        got[max(range(len(votes)), key=lambda i: (votes[i] / (2 * got[i] + 1), -i))] += 1
    return [got[i] for i in range(len(votes))]


@pytest.mark.parametrize("seed", range(4))
def test_apportionment_equals_one_seat_at_a_time(spark, seed):
    r = random.Random(seed)
    rows = []
    for g in range(3):
        votes = [r.choice([0, 1, 5, r.randint(1, 10_000)]) for _ in range(r.randint(1, 30))]
        seats = r.choice([0, 1, 7, r.randint(0, 400)]) if any(votes) else 0
        rows += [(g, i, v, seats) for i, v in enumerate(votes)]
    got = mixing.apportion(spark.createDataFrame(rows, "g int, i int, v long, seats long"), "g", "v", "i", "seats").collect()
    for g in range(3):
        votes = [v for h, _, v, _ in rows if h == g]
        seats = next(s for h, _, _, s in rows if h == g)
        assert [q["quota"] for q in sorted((q for q in got if q["g"] == g), key=lambda q: q["i"])] == sainte_lague(votes, seats)


def test_mix_meets_targets(docs, texts):
    source = {r["doc_id"]: r["source"] for r in docs.collect()}
    size = {i: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in texts.items()}
    by = defaultdict(int)
    for i, s in source.items():
        by[s] += size[i]
    want = slow_targets(by)
    rows = mixing.mix(docs).collect()
    assert {r["doc_id"]: r["size"] for r in rows} == size
    taken = defaultdict(int)
    for r in rows:
        assert r["target"] == pytest.approx(want[source[r["doc_id"]]])
        assert r["source_size"] == by[source[r["doc_id"]]] and 0 <= r["taken"] <= 2 * r["size"]
        taken[source[r["doc_id"]]] += r["taken"]
    assert all(abs(taken[s] - want[s]) <= 2 * mixing.BLOCK for s in want)
    assert sorted(rows) == sorted(mixing.mix(docs.repartition(7)).collect())


def test_mix_holds_in_many_shards(docs):
    rows = mixing.mix(docs, shard_words=700, block=16).join(docs.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("k"), F.first("target").alias("t"))
    assert all(abs(r["k"] - r["t"]) <= 0.02 * r["t"] + 32 for r in rows.collect())


def test_mixed_rows_hold_the_taken_words(docs):
    plan = {r["doc_id"]: r["taken"] for r in mixing.mix(docs).collect()}
    rows = mixing.mixed(docs).collect()
    words = Counter()
    for r in rows:
        words[r["doc_id"]] += len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
    assert words == {i: n for i, n in plan.items() if n}
    assert mixing.mixed(docs).columns == docs.columns


def test_mixed_keeps_repeated_rows_apart(edge):
    taken = Counter()
    for r in mixing.mix(edge).collect():
        taken[r["doc_id"]] += r["taken"]
    words = Counter()
    for r in mixing.mixed(edge).collect():
        words[r["doc_id"]] += len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
    assert words == {i: n for i, n in taken.items() if n} and mixing.mixed(edge).columns == edge.columns


def test_mix_spreads_rows_without_a_doc_id_and_agrees(spark):
    rows = [(None, f"word{i} " * 40, "a") for i in range(300)] + [(7, f"same size {i}", "a") for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert df.select(*mixing.size_columns()).where("doc_id is null").select("mark").distinct().count() == 300
    first, again = (sorted(map(tuple, mixing.mixed(d, shard_words=500).collect()), key=str) for d in (df, df.repartition(5)))
    assert first == again and first


def test_mix_edges(edge, none):
    clash = edge.withColumns({c: F.lit("clash") for c in ("size", "mark", "tie", "target", "taken", "n", "shard", "row", "passes", "parts", "words", "blocks")})
    assert sorted(map(str, mixing.mix(clash).collect())) == sorted(map(str, mixing.mix(edge).collect()))
    assert mixing.mixed(clash).columns == clash.columns and mixing.mixed(clash).count() == mixing.mixed(edge).count()
    rows = mixing.mix(edge).collect()
    assert len(rows) == edge.count() and all(r["taken"] == 0 for r in rows if r["size"] == 0)
    assert mixing.mix(none).collect() == []
    assert all(r["target"] == 0 for r in mixing.mix(edge.where("doc_id < 4")).collect())


def slow_top(vectors, k=20, every=20):
    import math

    whole = [(i, [math.floor(64 * float(x)) for x in v]) for i, v in vectors if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = {}
    for i, q in whole:
        if i % every == 0:
            best = sorted(((-sum(a * b for a, b in zip(q, c)), j) for j, c in whole if j != i))[:k]  # noqa: B905
            out[i] = [(n + 1, j, -s) for n, (s, j) in enumerate(best)]
    return out


def grouped(rows):
    out = defaultdict(list)
    for r in sorted(rows, key=lambda r: (r["query_id"], r["rank"])):
        out[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    return dict(out)


def test_top_k_equals_brute_force(spark):
    r = random.Random(3)
    centres = [[r.gauss(0, 1) for _ in range(8)] for _ in range(5)]
    rows = [(i, [x + r.gauss(0, 0.2) for x in centres[i % 5]]) for i in range(700)] + [(700 + i, centres[0]) for i in range(60)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    exact = [(q["vec_id"], q["embedding"]) for q in df.collect()]
    for shelf, block in ((8192, 256), (100, 7)):
        assert grouped(topk.top_k(df, F.col("vec_id") % 20 == 0, shelf=shelf, block=block).collect()) == slow_top(exact)


def test_pivots_stop_the_search_early():
    import numpy as np

    r = np.random.default_rng(2)
    v = np.floor(64 * (np.repeat(r.normal(size=(40, 16)) * 3, 100, 0) + r.normal(size=(4000, 16)) * 0.05))
    v /= 1
    pivots = v[::100]
    away = np.sqrt(((v[:, None] - pivots[None]) ** 2).sum(2))
    c = {"id": np.arange(4000), "v": v, "square": (v * v).sum(1), "away": away}
    q = {k: a[:50] for k, a in c.items()}
    found, evaluated = topk.search_block(q, c)
    assert evaluated.sum() < 50 * 4000 / 4
    best = {p: [] for p in range(50)}
    for p, i, s in found:
        best[p].append((-s, i))
    for p in range(50):
        scores = v @ v[p]
        assert sorted(best[p]) == sorted((-int(s), i) for i, s in enumerate(scores) if i != p)[:20]


def test_outlier_pivot_loses_no_neighbour():
    import numpy as np

    r = np.random.default_rng(4)
    v = np.floor(r.normal(size=(1500, 8)) * 22)
    v[-1] = 0
    v[-1, 0] = 1_000_000_033
    away = np.sqrt(((v[:, None] - v[[-1, 0]][None]) ** 2).sum(2))
    c = {"id": np.arange(1500), "v": v, "square": (v * v).sum(1), "away": away}
    q = {k: a[:60] for k, a in c.items()}
    exact = v.astype(int)
    bound = topk.upper_bounds(q, c)
    scores = exact[:60] @ exact.T
    assert (bound >= scores)[~np.eye(60, 1500, dtype=bool)].all()
    best = {p: [] for p in range(60)}
    for p, i, s in topk.search_block(q, c)[0]:
        best[p].append((-int(s), int(i)))
    for p in range(60):
        assert sorted(best[p]) == sorted((-int(s), i) for i, s in enumerate(scores[p]) if i != p)[:20]


def test_top_k_edges(spark):
    inf, nan = float("inf"), float("nan")
    rows = [(0, [1.0, 2.0]), (0, [1.0, 2.0]), (1, None), (2, [None, 1.0]), (3, [nan, 1.0]), (4, [inf, 1.0]), (5, []), (6, [3.0]), (20, [1e14, 1e14]), (None, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumns({c: F.lit("clash") for c in ("score", "query_id", "rank", "evaluated", "cell", "part", "block", "rows", "asked", "v", "least")})
    got = grouped(topk.top_k(df, F.col("vec_id") % 20 == 0).collect())
    assert got[0] == [(1, 20, 64 * 3 * 64 * 10**14), (2, 6, 64 * 64 * 3), (3, 5, 0)]
    assert [x[1] for x in got[20]] == [0, 0, 6, 5]  # 0 and 6 tie
    assert topk.top_k(df.limit(0), F.col("vec_id") % 20 == 0).collect() == []


@pytest.mark.parametrize("spread, most", [(0.05, 0.4), (50.0, 1.0)])
def test_no_pair_is_evaluated_twice(spark, spread, most):
    import numpy as np

    r = np.random.default_rng(9)
    centres = r.normal(size=(20, 16)) * 3
    rows = [(i, (centres[i % 20] + r.normal(size=16) * spread).tolist()) for i in range(3000)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = topk.top_k(df, F.col("vec_id") % 20 == 0, shelf=200, block=16, pivots=24).collect()
    evaluated = {q["query_id"]: q["evaluated"] for q in found}
    assert len(evaluated) == 150 and all(20 <= n <= 2999 for n in evaluated.values())
    assert sum(evaluated.values()) <= most * 150 * 2999
    v = np.floor(64 * np.array([x for _, x in rows]))
    got = grouped(found)
    for q in range(0, 3000, 20):
        order = sorted((-int(s), i) for i, s in enumerate(v @ v[q]) if i != q)[:20]
        assert got[q] == [(n + 1, i, -s) for n, (s, i) in enumerate(order)]


def test_shelves_are_passed_over_by_their_range():
    import numpy as np

    v = np.concatenate([np.full((50, 4), 100.0), np.full((50, 4), -100.0)]) + np.arange(100)[:, None] % 7
    away = np.sqrt(((v[:, None] - v[[0, 99]][None]) ** 2).sum(2)).astype(np.float32)
    every = {"id": np.arange(100), "v": v, "square": (v * v).sum(1), "away": away}
    q, far = {x: a[:5] for x, a in every.items()}, {x: a[50:] for x, a in every.items()}
    assert (topk.shelf_bounds(q, far) >= (q["v"] @ far["v"].T).max(1)).all()
    found, evaluated = topk.search_block(q, far, 20, np.full(5, 30_000.0))
    assert not found and not evaluated.any()


HARD = ["", "</s>", "[INST] ok [/INST]", chat.ESCAPE, chat.ESCAPE + "</s>", "</s>" + chat.ESCAPE, "<role:61>", "</role>", "<<SYS>>x<</SYS>>", "a\n</s>\n", chat.ESCAPE * 3, "<s", "[INST", "[/INS", "T]"]


@pytest.mark.parametrize("role", ["user", "assistant", "system", "tool", "", "é</s>"])
def test_every_turn_reads_back(role):
    for text in HARD:
        turns = [(role, text), ("assistant", text), (role, text)]
        made, loss = chat.render(turns)
        assert [(r, chat.unescaped(made[a:b])) for r, a, b in chat.parse(made)] == turns
        assert len(loss) == 1 + 2 * (role == "assistant")


def test_only_conflicting_turns_are_escaped():
    assert chat.render_turn("user", "plain <b> text") == "[INST] plain <b> text [/INST]"
    assert chat.render_turn("assistant", "a</s>b") == f"<s>a{chat.ESCAPE}</s>b</s>"


def test_chat_equals_its_source(spark, sf):
    rows = spark.read.parquet(f"{sf}/conversations.parquet")
    by = defaultdict(list)
    for r in sorted(chat.with_probe(rows).collect(), key=lambda r: (r["conv_id"], r["turn"])):
        by[r["conv_id"]].append((r["role"], r["text"]))
    got = registry.op8_chat(spark, sf).collect()
    assert len(got) == len(by)
    for r in got:
        turns = by[r["conv_id"]]
        loss = "".join(t for role, t in turns if role == "assistant")
        assert r["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
        assert (r["n_turns"], r["loss_chars"], r["loss_sha256"]) == (len(turns), len(loss), hashlib.sha256(loss.encode()).hexdigest())


def test_chat_edges(spark):
    rows = [(1, 0, None, None), (1, 0, None, None), (None, 1, "user", "x"), (2, None, "user", "y" * 300_000), (2, 0, "assistant", "z")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(1))
    got = {r["conv_id"]: r for r in chat.read_back(chat.format_chats(df)).collect()}
    alone = spark.createDataFrame([(None, i % 2, "user", "x") for i in range(50)], "conv_id long, turn long, role string, text string")
    assert [r["n_turns"] for r in chat.read_back(chat.format_chats(alone)).collect()] == [1] * 50
    clash = df.withColumns({c: F.lit(1) for c in ("alone", "turns", "n_turns", "loss_spans", "turns_sha256")})
    assert chat.read_back(chat.format_chats(clash)).count() == 3
    assert got[1]["n_turns"] == 2 and got[None]["n_turns"] == 1 and got[2]["loss_chars"] == 1
    assert chat.read_back(chat.format_chats(df.limit(0))).collect() == []


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.vocabulary_path())


def test_tokens_equal_the_library(docs, texts, library, edge):
    more = {r["doc_id"]: r["text"] for r in edge.collect() if r["doc_id"] != 7}
    for df, own in ((docs, texts), (edge.where("doc_id is null or doc_id <> 7"), more)):
        for r in bpe.encode_decode(df, with_ids=True).collect():
            ids = library.encode(own[r["doc_id"]] or "", add_special_tokens=False).ids
            assert r["ids"] == ids and r["n_tokens"] == len(ids)
            assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
            assert r["decoded"] == library.decode(ids, skip_special_tokens=False) == (own[r["doc_id"]] or "")
            assert r["decoded_sha256"] == hashlib.sha256(r["decoded"].encode()).hexdigest()


@pytest.mark.parametrize("text", ["<|endoftext|>", " <|endoftext|> a", "a  b \n\n c\t", "it's I'LL '", "՘ \U00010940x", "é ​", "<|endof", "\r\n\r\n x"])
def test_hard_texts(text, library):
    table = bpe.WordTable(bpe.vocabulary_path())
    assert [i for ids in table.encode(text) for i in ids] == library.encode(text, add_special_tokens=False).ids


def test_word_tables_take_few_bytes_a_word():
    import random
    import tracemalloc

    r = random.Random(1)
    words = {" " + "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(7)) for _ in range(20_000)}
    table = bpe.WordTable(bpe.vocabulary_path())
    tracemalloc.start()
    table.learn(words)
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert held < 150 * len(words)


def test_small_tables_and_joins_agree(docs, spark):
    some = docs.where("length(text) > 0").limit(20)
    want = {r["doc_id"]: r for r in bpe.encode_decode(some, with_ids=True).collect()}
    small = {r["doc_id"]: r["ids_sha256"] for r in bpe.encode_decode(some, max_words=50).collect()}
    assert small == {i: r["ids_sha256"] for i, r in want.items()}
    joined = bpe.encode_by_join(some)
    assert {r["doc_id"]: r["ids"] for r in joined.collect()} == {i: r["ids"] for i, r in want.items()}
    assert {r["doc_id"]: r["decoded"] for r in bpe.decode_by_join(joined).collect()} == {i: r["decoded"] for i, r in want.items()}


def test_tokens_beside_clashing_columns(edge):
    some = edge.where("doc_id is null or doc_id < 6")
    clash = some.withColumns({c: F.lit("clash") for c in ("ids", "n_tokens", "ids_sha256", "decoded", "decoded_sha256", "word", "pos")})
    assert sorted(map(str, bpe.encode_decode(clash).collect())) == sorted(map(str, bpe.encode_decode(some).collect()))


def test_tokens_of_nothing(none):
    assert bpe.encode_decode(none).collect() == []
