"""Byte-level BPE encoding and decoding through distinct-word tables.

Words are split inside Spark tasks, block by block. A block keeps a table of its distinct words;
each is encoded once, by the tokenizers library, and the ids go back to every position of the word
through its place in the table. Decoding looks each id up in the id-to-piece table (one row per
id of the vocabulary, so its size is fixed) and joins the pieces' bytes.

A task's word table is emptied at `max_words` entries, so memory is bounded; nothing is dropped, as
a word that comes again is encoded again. It holds ids as bytes, four for each, and one copy of those of a word that is one piece. `word_table` and `encode_by_join` are the same method with
one table for the whole corpus and relational joins; they shuffle each occurrence, about ten times
the text, and are for corpora where that is cheap.

Defined cases: null text counts as the empty text (no ids, the digest of nothing); texts are encoded
whole whatever their length; repeated rows give repeated results; empty tables give empty results;
other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
from array import array
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_of

VOCABULARY = "byte_bpe_50k.json"
MAX_WORDS = 1_000_000
#: How the byte-level pre-tokenizer cuts a text into words.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

#: Up to this character the pattern and the library were found to cut alike; above it they may know different versions of Unicode.
STABLE = "\u0557"
#: Fixed value: the library's white space, as ranges of a pattern.
WHITE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


def vocabulary_path() -> str:
    from viewkeeper import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in the vocabulary file, back to the byte."""
    plain = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    moved = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(moved)}


def load_pieces(path: str) -> list[bytes]:
    """The bytes of every id, in order of id."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    letters = byte_letters()
    pieces = {i: bytes(letters[c] for c in piece) for piece, i in spec["model"]["vocab"].items()}
    pieces |= {t["id"]: t["content"].encode() for t in spec["added_tokens"]}
    return [pieces.get(i, b"") for i in range(max(pieces) + 1)]


def packed(ids: list[int]) -> bytes:
    return array("I", ids).tobytes()


def unpacked(ids: bytes) -> list[int]:
    return memoryview(ids).cast("I").tolist()


class WordTable:
    """Distinct words of a task: each with its ids, packed.

    Texts are cut at white space; a run of other characters, with the blank before it, is a word. A word that is new is cut into the
    tokenizer's own pieces, and a piece that is new is encoded by the tokenizer's model, so either is worked on once."""

    def __init__(self, path: str, max_words: int = MAX_WORDS):
        import re

        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            added = json.load(f)["added_tokens"]
        self.added = {t["content"]: packed([t["id"]]) for t in added}
        self.special = re.compile("(" + "|".join(map(re.escape, self.added)) + ")") if added else None
        self.runs = re.compile(f" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+").findall
        self.by_pattern = regex.compile(SPLIT).findall
        self.odd = re.compile(f"[^\x00-{STABLE}]").search
        self.letters = [c for _, c in sorted((b, c) for c, b in byte_letters().items())]
        self.max_words = max_words
        self.ids: dict[str, bytes] = dict(self.added)
        self.pieces: dict[str, bytes] = {}

    def split(self, word: str) -> list[str]:
        """By pattern where letters and digits are the same in every Unicode version, else by the library's own splitter."""
        if not self.odd(word):
            return self.by_pattern(word)
        return [word[a:b] for _, (a, b) in self.tokenizer.pre_tokenizer.pre_tokenize_str(word)]

    def words(self, text: str) -> list[str]:
        """The words of the text in order; a special token is a word."""
        if self.special is None or "<" not in text:
            return self.runs(text)
        out: list[str] = []
        for i, part in enumerate(self.special.split(text)):
            out.extend([part] if i % 2 else self.runs(part))
        return out

    def piece_ids(self, piece: str) -> bytes:
        found = self.pieces.get(piece)
        if found is None:
            tokens = self.tokenizer.model.tokenize("".join(map(self.letters.__getitem__, piece.encode())))
            found = self.pieces[piece] = packed([t.id for t in tokens])
        return found

    def learn(self, words: set[str]) -> None:
        new = [w for w in words if w not in self.ids]
        if len(self.ids) + len(new) > self.max_words:
            self.ids, self.pieces = dict(self.added), {}
            new = [w for w in words if w not in self.added]
        for w in new:
            pieces = self.split(w)
            self.ids[w] = self.piece_ids(w) if pieces == [w] else b"".join(map(self.piece_ids, pieces))

    def encode_packed(self, text: str) -> bytes:
        """The ids of the text."""
        words = self.words(text)
        self.learn(set(words))
        return b"".join(map(self.ids.__getitem__, words))

    def encode(self, text: str) -> list[list[int]]:
        """The ids of each word of the text, in order of position."""
        words = self.words(text)
        self.learn(set(words))
        return [unpacked(self.ids[w]) for w in words]


def encode_decode(docs: DataFrame, path: str | None = None, max_words: int = MAX_WORDS, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row; with_ids adds ids and decoded."""
    path = path or vocabulary_path()
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>, decoded string" if with_ids else "")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        table, pieces = WordTable(path, max_words), load_pieces(path)
        numbers = list(map(str, range(len(pieces))))
        for batch in batches:
            made: dict[str, list] = {k: [] for k in ("n", "ids", "decoded", "all_ids", "text")}
            for text in batch.column(1):
                ids = unpacked(table.encode_packed(text.as_py()))
                decoded = b"".join(map(pieces.__getitem__, ids)).decode("utf-8", "replace")
                made["n"].append(len(ids))
                made["ids"].append(hashlib.sha256(",".join(map(numbers.__getitem__, ids)).encode()).hexdigest())
                made["decoded"].append(hashlib.sha256(decoded.encode()).hexdigest())
                if with_ids:
                    made["all_ids"].append(ids)
                    made["text"].append(decoded)
            columns = [batch.column(0), pa.array(made["n"], pa.int64()), pa.array(made["ids"], pa.string()), pa.array(made["decoded"], pa.string())]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns += [pa.array(made["all_ids"], pa.list_(pa.int32())), pa.array(made["text"], pa.string())]
                names += ["ids", "decoded"]
            yield pa.RecordBatch.from_arrays(columns, names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, schema)


def split_words(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, at, word: every word of every text by position."""
    path = path or vocabulary_path()

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        table = WordTable(path)
        for batch in batches:
            for doc, text in zip(batch.column(0), batch.column(1), strict=True):
                words = table.words(text.as_py())
                for i in range(0, len(words), 100_000):
                    some = words[i : i + 100_000]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([doc.as_py()] * len(some), pa.int64()), pa.array(range(i, i + len(some)), pa.int64()), pa.array(some, pa.string())], ["doc_id", "at", "word"]
                    )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, "doc_id long, at long, word string")


def word_table(words: DataFrame, path: str | None = None) -> DataFrame:
    """word, ids: each distinct word of the corpus, encoded once."""
    path = path or vocabulary_path()

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        table = WordTable(path)
        for batch in batches:
            words = batch.column(0).to_pylist()
            table.learn(set(words))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([unpacked(table.ids[w]) for w in words], pa.list_(pa.int32()))], ["word", "ids"])

    return words.select("word").distinct().mapInArrow(run, "word string, ids array<int>")


def encode_by_join(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids: the corpus-wide table joined back by position. doc_id must be unique and texts not empty."""
    words = split_words(docs, path)
    return (
        words.join(word_table(words, path), "word")
        .groupBy("doc_id")
        .agg(F.array_sort(F.collect_list(F.struct("at", "ids"))).alias("parts"))
        .select("doc_id", F.flatten(F.transform("parts", lambda p: p["ids"])).alias("ids"))
    )


def piece_table(spark, path: str | None = None) -> DataFrame:
    """token_id, piece (bytes): one row per id of the vocabulary."""
    return spark.createDataFrame(list(enumerate(map(bytearray, load_pieces(path or vocabulary_path())))), "token_id int, piece binary")


def decode_by_join(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, decoded: the ids of each document through the piece table, broadcast as its size is the vocabulary's."""
    pieces = piece_table(encoded.sparkSession, path)
    return (
        encoded.select("doc_id", F.posexplode("ids").alias("at", "token_id"))
        .join(F.broadcast(pieces), "token_id")
        .groupBy("doc_id")
        .agg(F.array_sort(F.collect_list(F.struct("at", "piece"))).alias("parts"))
        .select("doc_id", F.aggregate("parts", F.lit(b""), lambda a, p: F.concat(a, p["piece"])).cast("string").alias("decoded"))
    )
