"""Secret scans over an incremental blob ledger (DataFrame functions only)."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import PREFIX, text_or_empty, written
from .spans import found, joined, placed

P = PREFIX
LEDGER = "blob string, rule string, spans array<struct<s:int,e:int>>"


@dataclass(frozen=True)
class Rule:
    """A kind of secret: a Java pattern and the check that a match must pass."""

    kind: str
    pattern: str
    least: int = 0
    group: int = 0

    @property
    def version(self) -> str:
        return f"{self.kind}@{hashlib.sha256(f'{self.pattern}|{self.least}|{self.group}'.encode()).hexdigest()[:12]}"

    def holds(self, value: Column) -> Column:
        part = F.regexp_extract(value, self.pattern, self.group) if self.group else value
        return F.length(part) >= self.least


ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*+[:=]\x20*+["']?([A-Za-z0-9+/_.=-]+)"""
#: Base kinds in their fixed order, then those that the scan adds.
BASE_RULES = (Rule("assign", ASSIGN, 12, 1), Rule("access", r"AKIA[A-Z0-9]++", 18), Rule("hex", r"[0-9a-f]{16,}+", 16))
ADDED_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,2000}\.eyJ[A-Za-z0-9_-]{10,2000}\.[A-Za-z0-9_-]{10,2000}"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}+"),
)
RULES = BASE_RULES + ADDED_RULES


def blobs_of(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """One row for each distinct text: its SHA-256 address and itself. Null counts as the empty text."""
    text = text_or_empty(text_col)
    return docs.select(F.sha2(text.cast("binary"), 256).alias("blob"), text.alias("content")).groupBy("blob").agg(F.first("content").alias("content"))


def scan_unseen(docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """New ledger rows: for each blob and rule version that ``ledger`` lacks, the spans found (an empty array if none).

    A blob whose pairs are all in the ledger isn't scanned; a changed rule has another version and is scanned for anew,
    alone. Empty texts are blobs too, without spans; an empty table gives no rows.
    """
    blobs = blobs_of(docs, text_col)
    if ledger is None:
        blobs = blobs.withColumn("seen", F.array().cast("array<string>"))
    else:
        known = ledger.filter(F.col("rule").isin([r.version for r in rules])).groupBy("blob").agg(F.collect_set("rule").alias("seen"))
        blobs = blobs.join(known, "blob", "left").withColumn("seen", F.coalesce("seen", F.array().cast("array<string>")))
        blobs = blobs.filter(F.size("seen") < len(rules))
    unseen = {r: ~F.array_contains("seen", r.version) for r in rules}
    nothing = F.array().cast("array<string>")
    hits = blobs.withColumns({P + r.kind: F.when(unseen[r], found(F.col("content"), r.pattern)).otherwise(nothing) for r in rules})

    def spans(r: Rule) -> Column:
        of = F.col(P + r.kind)
        good = F.transform(F.filter(placed(F.col("content"), of, r.pattern), lambda x: r.holds(x["v"])), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e")))
        return F.when(F.exists(of, r.holds), good).otherwise(F.array().cast("array<struct<s:int,e:int>>"))

    entries = F.array(*(F.struct(unseen[r].alias("new"), F.lit(r.version).alias("rule"), spans(r).alias("spans")) for r in rules))
    out = hits.select("blob", F.explode(F.filter(entries, lambda x: x["new"])).alias("x"))
    return out.select("blob", "x.rule", "x.spans")


class BlobLedger:
    """The table of findings by blob and rule version, kept as Parquet and only ever appended to."""

    def __init__(self, path: str, rules: tuple[Rule, ...] = RULES):
        self.path, self.rules = path, rules

    def entries(self, spark) -> DataFrame | None:
        jvm = spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(self.path)
        return spark.read.schema(LEDGER).parquet(self.path) if at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at) else None

    def update(self, docs: DataFrame, text_col: str = "text") -> DataFrame:
        """Scans what is unseen, appends it, and returns all entries. A rerun after a loss adds nothing twice."""
        spark = docs.sparkSession
        scan_unseen(docs, self.entries(spark), self.rules, text_col).write.mode("append").option("compression", "zstd").parquet(self.path)
        return self.entries(spark)

    def findings(self, docs: DataFrame, text_col: str = "text") -> DataFrame:
        """``docs`` with the array ``findings`` of (s, rank, e, kind), through the ledger, for every path of each blob."""
        return findings_by_path(docs, self.update(docs, text_col), self.rules, text_col)


def findings_by_path(docs: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    rank = F.create_map(*(F.lit(x) for i, r in enumerate(rules) for x in (r.version, i)))
    kind = F.create_map(*(F.lit(x) for r in rules for x in (r.version, r.kind)))
    flat = ledger.filter(F.col("rule").isin([r.version for r in rules]) & (F.size("spans") > 0)).select(
        F.col("blob").alias(P + "blob"), F.transform("spans", lambda x: F.struct(x["s"].alias("s"), rank[F.col("rule")].alias("rank"), x["e"].alias("e"), kind[F.col("rule")].alias("kind"))).alias("found")
    )
    by_blob = flat.groupBy(P + "blob").agg(F.array_sort(F.flatten(F.collect_list("found"))).alias("findings"))
    paths = docs.withColumn(P + "path", F.sha2(text_or_empty(text_col).cast("binary"), 256))
    empty = F.array().cast("array<struct<s:int,rank:int,e:int,kind:string>>")
    kept = [c for c in docs.columns if c != "findings"]
    return paths.join(by_blob, F.col(P + "path") == F.col(P + "blob"), "left").select(*kept, F.coalesce("findings", empty).alias("findings"))


def secret_digest(docs: DataFrame, ledger: BlobLedger | None = None) -> DataFrame:
    """Counts of base spans, their digest and all spans of every row."""
    slim = docs.select("doc_id", "text")
    if ledger is None:
        entries = written(scan_unseen(slim), "ledger")
        rows = findings_by_path(slim, entries).drop("text")
    else:
        rows = ledger.findings(slim).drop("text")
    base = F.filter("findings", lambda x: x["rank"] < len(BASE_RULES))
    count = lambda i: F.size(F.filter("findings", lambda x: x["rank"] == i)).cast("long")
    return rows.select(
        "doc_id", *(count(i).alias(f"n_{r.kind}") for i, r in enumerate(BASE_RULES)), F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("findings")).alias("spans")
    )
