"""Secret scans with an incremental ledger of blobs.

Every version of every text is addressed by the SHA-256 of its bytes. The ledger, a Parquet table in
a shared folder, says which rules (name and version) a blob has been scanned with and what they found.
A scan reads only the blobs that miss a rule, with the rules they miss, appends what it
finds, and joins the findings back to all rows that hold the blob. Copies are scanned once; a new rule
version is run over all blobs, and alone.

Defined cases: null text counts as the empty text; texts are searched whole, by patterns that need
time in proportion to the text; spans that start together are ordered by rule; repeated rows give repeated results; empty tables give
empty results and add nothing to the ledger; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, text_of, work_path

BASE = ("assign", "access", "hex")


@dataclass(frozen=True)
class Rule:
    """A pattern whose matches count if their `group` has `least` characters; it is tried only on texts that hold one of `needs`."""

    name: str
    version: int
    pattern: str
    needs: tuple[str, ...] = ()
    group: int = 0
    least: int = 0

    @property
    def key(self) -> str:
        return f"{self.name}@{self.version}"


#: The first three patterns are fixed values. In (?a) letters of either case are ASCII letters only.
RULES = (
    Rule("assign", 1, r"(?ai:(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+))", (":", "="), 2, 12),
    Rule("access", 1, r"AKIA[A-Z0-9]+", ("AKIA",), 0, 18),
    Rule("hex", 1, r"[0-9a-f]{16,}", (), 0, 16),
    Rule("private_key", 1, r"-----BEGIN (?:[A-Z]+ )?PRIVATE KEY-----[A-Za-z0-9+/=\s]*-----END (?:[A-Z]+ )?PRIVATE KEY-----", ("-----BEGIN",)),
    Rule("web_token", 1, r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{10,}+\.[A-Za-z0-9_-]{10,}+\.[A-Za-z0-9_-]{10,}+", ("eyJ",)),
    Rule("hub_token", 1, r"gh[pousr]_[A-Za-z0-9]{36,}+", ("gh",)),
    Rule("chat_token", 1, r"xox[abprs]-[A-Za-z0-9-]{10,}+", ("xox",)),
    Rule("maps_key", 1, r"AIza[0-9A-Za-z_-]{35}", ("AIza",)),
)


def compiled(rules) -> dict[str, Callable[[str], list[tuple[int, int]]]]:
    """For each rule's key what gives the spans of its matches."""

    def finder(rule: Rule) -> Callable[[str], list[tuple[int, int]]]:
        pattern = re.compile(rule.pattern)

        def find(text: str) -> list[tuple[int, int]]:
            if rule.needs and not any(n in text for n in rule.needs):
                return []
            return [m.span() for m in pattern.finditer(text) if len(m[rule.group]) >= rule.least]

        return find

    return {r.key: finder(r) for r in rules}


LEDGER = "blob string, rules array<string>, found array<struct<rule:string,start:int,end:int>>"


def read_ledger(spark, path: str) -> DataFrame | None:
    try:
        return spark.read.schema(LEDGER).parquet(path)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return None


def scan_new(docs: DataFrame, ledger_path: str, rules=RULES) -> DataFrame:
    """Scan what the ledger lacks, append it, and return the ledger's rows for these rules: blob, found."""
    spark, keys = docs.sparkSession, [r.key for r in rules]
    blobs = docs.select(F.sha2(text_of(), 256).alias("blob"), text_of().alias("text"))
    wanted = F.array(*map(F.lit, keys))
    ledger = read_ledger(spark, ledger_path)
    if ledger is None:
        todo = blobs.groupBy("blob", "text").agg(F.max(F.lit(1)).alias("one")).select("blob", "text", wanted.alias("rules"))
    else:
        done = ledger.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("rules"))).alias("done"))
        lacks = blobs.select("blob").distinct().join(done, "blob", "left")
        lacks = lacks.select("blob", F.when(F.col("done").isNull(), wanted).otherwise(F.array_except(wanted, "done")).alias("rules")).where("size(rules) > 0")
        todo = blobs.groupBy("blob", "text").agg(F.max(F.lit(1)).alias("one")).join(stored(lacks, "secrets-lacking"), "blob").select("blob", "text", "rules")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        finders = compiled(rules)
        kind = pa.list_(pa.struct([("rule", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))
        for batch in batches:
            found = []
            for text, own in zip(batch.column(1), batch.column(2), strict=True):
                text = text.as_py()
                found.append([{"rule": k, "start": a, "end": b} for k in own.as_py() for a, b in finders[k](text)])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(found, kind)], ["blob", "rules", "found"])

    todo.mapInArrow(run, LEDGER).write.mode("append").parquet(ledger_path)
    ours = spark.read.schema(LEDGER).parquet(ledger_path).select("blob", F.filter("found", lambda f: f["rule"].isin(*keys)).alias("found"))
    if ledger is not None:
        # Distinct, as two scans at once may have appended the same findings.
        ours = ours.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("found"))).alias("found"))
    return ours


def find_secrets(docs: DataFrame, ledger_path: str | None = None, rules=RULES) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, blob of every row. Without a path the ledger is a new one."""
    path = ledger_path or work_path(docs.sparkSession, "secrets-ledger")
    held = stored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.sha2(text_of(), 256).alias("blob")), "secrets-held")
    rows = held.join(scan_new(docs, path, rules), "blob")
    order = {r.key: i for i, r in enumerate(rules)}

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            counts: list[list[int]] = [[] for _ in BASE]
            digests, spans = [], []
            for found in batch.column(2).to_pylist():
                found = sorted((f["start"], order[f["rule"]], f["end"], f["rule"].rpartition("@")[0]) for f in found)
                lines = [(name, f"{name}:{a}:{b}") for a, _, b, name in found]
                for i, k in enumerate(BASE):
                    counts[i].append(sum(n == k for n, _ in lines))
                digests.append(hashlib.sha256(",".join(s for n, s in lines if n in BASE).encode()).hexdigest())
                spans.append(",".join(s for _, s in lines))
            columns = [batch.column(1), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests, pa.string()), pa.array(spans, pa.string()), batch.column(0)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", *(f"n_{k}" for k in BASE), "base_sha256", "spans", "blob"])

    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, blob string"
    return rows.select("blob", "doc_id", "found").mapInArrow(run, schema)


def _oracle() -> str:
    """The same in SQL: a rule's matches and the pieces between them give the places of its spans."""
    parts = []
    for i, r in enumerate(RULES):
        pattern = r.pattern.replace("(?ai:", "(?i:").replace("}+", "}").replace("(?<![A-Za-z0-9_-])", "").replace("'", "''").replace("\\x20", " ")
        parts.append(
            f"SELECT doc_id, '{r.name}' AS rule, {i} AS place, {r.least} AS least, regexp_extract_all(t, '{pattern}', 0) AS whole, "
            f"regexp_extract_all(t, '{pattern}', {r.group}) AS own, string_split_regex(t, '{pattern}') AS gaps FROM d"
        )
    counts = ", ".join(f"count(*) FILTER (rule = '{k}') AS n_{k}" for k in BASE)
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), m AS ({" UNION ALL ".join(parts)}),
u AS (SELECT *, unnest(generate_series(1, len(whole))) AS i FROM m WHERE len(whole) > 0),
s AS (SELECT doc_id, rule, place, (list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(whole[1:i - 1], lambda x: length(x))), 0))::BIGINT AS a, length(whole[i]) AS n
  FROM u WHERE length(own[i]) >= least),
l AS (SELECT *, rule || ':' || a || ':' || (a + n) AS line FROM s)
SELECT d.doc_id, {counts}, sha256(coalesce(string_agg(line, ',' ORDER BY a, place) FILTER (place < {len(BASE)}), '')) AS base_sha256,
coalesce(string_agg(line, ',' ORDER BY a, place), '') AS spans, sha256(any_value(t)) AS blob FROM d LEFT JOIN l USING (doc_id) GROUP BY d.doc_id"""


ORACLE = _oracle()
