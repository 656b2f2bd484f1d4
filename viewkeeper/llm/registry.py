"""The queries of this package and their SQL, for the driver."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, exactdedup, htmltext, langid, mixing, pii, secrets, simhash, topk
from .common import table


def _documents(operator) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: operator(table(spark, sf_dir, "documents"))


def op3_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.main_texts(table(spark, sf_dir, "pages"))


def op7_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % topk.EVERY == 0).drop("evaluated")


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.read_back(chat.format_chats(chat.with_probe(table(spark, sf_dir, "conversations"))))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_langid": _documents(langid.identify),
        "op2_pii": _documents(pii.find_pii),
        "op3_html_text": op3_html_text,
        "op4_simhash": _documents(simhash.near_groups),
        "op5_mixing": _documents(mixing.mix),
        "op6_secrets": _documents(secrets.find_secrets),
        "op7_topk": op7_topk,
        "op8_chat": op8_chat,
        "op9_exact_dedup": _documents(exactdedup.exact_groups),
        "op10_bpe": _documents(bpe.encode_decode),
    }


def oracle_sql() -> dict[str, str]:
    """Only where DuckDB can say the same; the others are tested against brute force."""
    return {
        "op5_mixing": mixing.ORACLE,
        "op6_secrets": secrets.ORACLE,
        "op7_topk": topk.ORACLE,
        "op8_chat": chat.ORACLE,
        "op9_exact_dedup": exactdedup.ORACLE,
    }
