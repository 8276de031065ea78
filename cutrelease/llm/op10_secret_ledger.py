"""Secret scans over an incremental blob ledger.

Every version of a text is a blob named by the SHA-256 of its bytes. The ledger is a Parquet table of (blob, rule
version, findings); a scan reads the texts of those blobs only that the ledger lacks under the present rule version,
each once, whatever the number of paths that hold it, and findings are joined back to all paths.

The query keeps the ledger of a table under the shared folder, by the table's path, so that a second scan of it reads
new blobs only, or all of them for a new rule version.

Null and empty texts are the empty blob, which has no findings; texts of any length are scanned whole. A null doc_id is a
path like any other; rows repeat as in the input, and of the paths of a blob with the least doc_id any may be read.
Findings that begin at one place are in the order of their kinds. An empty table gives no rows. Positions are code
points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import checkpointed, join_hot, map_texts, read_table, shared_base, text_or_empty, written

RULE_VERSION = 1

# The base kinds first, in the order that breaks ties; then those that this ledger adds.
KEYWORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ASSIGN = re.compile("(" + "|".join("".join(f"[{c.upper()}{c}]" for c in w) for w in KEYWORDS[:4]) + r"""|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile("AKIA[A-Z0-9]+")
LONG_HEX = re.compile("[0-9a-f]{24,}")
PRIVATE_KEY = re.compile("-----BEGIN [A-Z ]*PRIVATE KEY-----")
SIGNED_TOKEN = re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+")
URL_LOGIN = re.compile(r"[a-z][a-z0-9+.-]{1,20}://[^\s/:@]{1,64}:[^\s/:@]{1,64}@")
PREFIXED = re.compile(r"gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|[rs]k_live_[A-Za-z0-9]{16,}")
KINDS = ("assign", "access", "hex", "private_key", "signed_token", "url_login", "prefixed")
BASE = 3


def find_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, number of the kind, end) of all secrets, in order."""
    found = []
    lower = text.lower()
    if any(w in lower for w in ("passw", "secret", "token", "api")):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end()) for m in LONG_HEX.finditer(text)]
    if "-----BEGIN " in text:
        found += [(m.start(), 3, m.end()) for m in PRIVATE_KEY.finditer(text)]
    if "eyJ" in text:
        found += [(m.start(), 4, m.end()) for m in SIGNED_TOKEN.finditer(text)]
    if "://" in text:
        found += [(m.start(), 5, m.end()) for m in URL_LOGIN.finditer(text)]
    if "_" in text or "xox" in text:
        found += [(m.start(), 6, m.end()) for m in PREFIXED.finditer(text)]
    return sorted(found)


def listed(spans) -> str:
    return ",".join(f"{KINDS[k]}:{start}:{end}" for start, k, end in spans)


def blobs(paths: DataFrame) -> DataFrame:
    """Each path with the name of its blob."""
    return paths.select("doc_id", F.sha2(text_or_empty(), 256).alias("blob_id"))


def scan(texts: DataFrame, rule_version: int = RULE_VERSION) -> DataFrame:
    """Ledger rows of the given (blob_id, text) rows."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            all_spans = [find_spans(t or "") for t in batch.column("text").to_pylist()]
            out = {"blob_id": batch.column("blob_id"), "rule_version": [rule_version] * len(all_spans)}
            for k, kind in enumerate(KINDS[:BASE]):
                out[f"n_{kind}"] = [sum(s[1] == k for s in spans) for spans in all_spans]
            out["base_sha256"] = [hashlib.sha256(listed([s for s in spans if s[1] < BASE]).encode()).hexdigest() for spans in all_spans]
            out["spans"] = [listed(spans) for spans in all_spans]
            return out

        return work

    return map_texts(texts, ["blob_id", "text"], LEDGER_SCHEMA, make)


LEDGER_SCHEMA = "blob_id string, rule_version int, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


class BlobLedger:
    """A ledger kept as Parquet under a folder that all executors share."""

    def __init__(self, spark: SparkSession, folder: str, rule_version: int = RULE_VERSION):
        self.spark, self.folder, self.rule_version = spark, folder, rule_version

    def rows(self) -> DataFrame:
        from pyspark.errors import AnalysisException

        try:
            return self.spark.read.schema(LEDGER_SCHEMA).parquet(self.folder)
        except AnalysisException:  # nothing is written yet
            return self.spark.createDataFrame([], LEDGER_SCHEMA)

    def seen(self) -> DataFrame:
        return self.rows().where(F.col("rule_version") == self.rule_version)

    def unseen(self, paths: DataFrame) -> DataFrame:
        """(blob_id, text) once for each blob without an entry: its text comes from the path of the least doc_id."""
        held = blobs(paths).groupBy("blob_id").agg(F.min("doc_id").alias("holder"))
        # a table without a partitioning by blob, so that the join deals both sides by the pair of blob and path
        held = checkpointed(held.join(self.seen().select("blob_id"), "blob_id", "left_anti").withColumnRenamed("blob_id", "held"))
        texts = paths.select("doc_id", text_or_empty().alias("text"), F.sha2(text_or_empty(), 256).alias("blob_id"))
        # of a blob of many paths one row only finds its partner
        return texts.join(held, (F.col("blob_id") == F.col("held")) & F.col("doc_id").eqNullSafe(F.col("holder"))).select("blob_id", "text")

    def update(self, paths: DataFrame) -> None:
        """Scan what is unseen and append it; a failed run leaves no rows behind and can be repeated."""
        scan(self.unseen(paths), self.rule_version).dropDuplicates(["blob_id"]).write.mode("append").parquet(self.folder)

    def findings(self, paths: DataFrame) -> DataFrame:
        """All columns of a blob's entry for every path, null where it is not scanned yet. Entries of blobs with a large
        share of the paths go to all tasks, so that no task joins all of their paths."""
        named = written(blobs(paths), "paths")
        sizes = checkpointed(named.groupBy("blob_id").agg(F.count(F.lit(1)).alias("paths")))
        total = sizes.agg(F.coalesce(F.sum("paths"), F.lit(0))).first()[0]
        entries = self.seen().dropDuplicates(["blob_id"]).drop("rule_version")
        entries = sizes.join(entries, "blob_id", "left")
        return join_hot(named, entries, ["blob_id"], F.col("paths"), int(total)).drop("paths")


def ledger_folder(spark: SparkSession, source: str) -> str:
    """The place of a source's ledger in the shared folder: later scans of the source find what earlier ones wrote."""
    return f"{shared_base(spark)}/secret-ledger-{hashlib.sha256(source.encode()).hexdigest()[:16]}"


def op10_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    ledger = BlobLedger(spark, ledger_folder(spark, sf_dir))
    ledger.update(docs)
    return ledger.findings(docs).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")


def _kind_sql(number: int, pattern: str, also: str = "true") -> str:
    quoted = pattern.replace("'", "''")
    return f"select doc_id, {number} k, regexp_extract_all(t, '{quoted}') m, string_split_regex(t, '{quoted}') p, '{quoted}' pat from d where {also}"


_PATTERNS = [ASSIGN.pattern, "AKIA[A-Z0-9]{16,}", LONG_HEX.pattern, PRIVATE_KEY.pattern, SIGNED_TOKEN.pattern, URL_LOGIN.pattern, PREFIXED.pattern]
_KIND_NAMES = "[" + ", ".join(f"'{k}'" for k in KINDS) + "]"
SQL = f"""
with d as (select doc_id, coalesce(text, '') t from documents), f as (
{" union all ".join(_kind_sql(i, p) for i, p in enumerate(_PATTERNS))}
), e as (
  select doc_id, k, m[i] s, list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0) a
  from (select *, unnest(range(1, len(m) + 1)) i from f where len(m) > 0)
), g as (
  select doc_id, k, a, ({_KIND_NAMES})[k + 1] || ':' || cast(a as bigint) || ':' || cast(a + length(s) as bigint) w
  from e where k <> 0 or length(regexp_extract(s, '{ASSIGN.pattern.replace("'", "''")}', 2)) >= 6
), h as (
  select doc_id, sum(case when k = 0 then 1 else 0 end) n0, sum(case when k = 1 then 1 else 0 end) n1, sum(case when k = 2 then 1 else 0 end) n2,
    string_agg(case when k < 3 then w end, ',' order by a, k) base, string_agg(w, ',' order by a, k) spans from g group by doc_id
)
select d.doc_id, cast(coalesce(n0, 0) as bigint) n_assign, cast(coalesce(n1, 0) as bigint) n_access, cast(coalesce(n2, 0) as bigint) n_hex,
  sha256(coalesce(base, '')) base_sha256, coalesce(spans, '') spans from d left join h using (doc_id)
"""
