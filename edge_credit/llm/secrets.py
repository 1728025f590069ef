"""Secret scans over an incremental ledger of content-addressed blobs, in DataFrame operations only.

Every text of every version is a blob, named by the SHA-256 of its content. The ledger holds the findings of each
(blob, rule version) pair that has been scanned, also where nothing was found. A scan takes the distinct blobs
whose pair the ledger lacks, finds all spans, and joins findings back to every path that has that content. A text
that thousands of paths share is scanned once, and a new rule version scans again only what is still there.

Positions come from splitting a text by a rule's pattern: pieces between matches and the matches themselves
alternate, so running sums of their lengths are the code-point offsets; no text is copied for that.

Edge cases: a null text is the empty blob; repeated rows share a blob and each gets its findings; a null path is
kept; findings of different rules may overlap and all are listed; an empty table gives no rows; other columns are
not read by the scan, and pass through redaction under whatever names.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edge_credit.llm.support import cut, fresh_name


@dataclass(frozen=True)
class Rule:
    """A kind of secret. ``least``: code points that group ``measured`` needs at least."""

    kind: str
    pattern: str
    least: int
    measured: int = 0


# The base rules, then those that the method adds.
BASE_RULES = (
    Rule("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 2),
    Rule("access", r"AKIA[A-Z0-9]+", 20),
    Rule("hex", r"[0-9a-f]{24,}", 24),
)
ADDED_RULES = (
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 1),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]*", 20),
    Rule("code_host", r"gh[pousr]_[A-Za-z0-9]{30,}", 34),
    Rule("bearer", r"(?i)bearer\x20+[A-Za-z0-9+/_.=-]{16,}", 23),
)
RULES = BASE_RULES + ADDED_RULES
RULE_VERSION = 1


def blobs_of(paths: DataFrame, path: str = "doc_id", content: str = "text") -> DataFrame:
    """``path, blob, content``: each version of each path and its content's name."""
    text = F.coalesce(F.col(content).cast("string"), F.lit(""))
    return paths.select(F.col(path).alias("path"), F.sha2(text, 256).alias("blob"), text.alias("content"))


def scan_blobs(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``blob, spans`` of distinct blobs; spans are (start, end, rank, kind), by start, then the rule's rank."""
    columns = [F.col("blob")]
    for rank, rule in enumerate(rules):
        pattern = F.lit(rule.pattern)
        between = F.transform(F.split("content", rule.pattern, -1), F.length)
        whole = F.transform(F.regexp_extract_all("content", pattern, F.lit(0)), F.length)
        parts = F.transform(F.regexp_extract_all("content", pattern, F.lit(rule.measured)), F.length) if rule.measured else whole
        columns.append(F.arrays_zip(between.alias("gap"), whole.alias("size"), parts.alias("part")).alias(f"r{rank}"))
    lengths = blobs.select(*columns)
    hit = [F.when(F.size(f"r{rank}") > 1, F.struct(F.lit(rank).alias("rank"), F.lit(rule.kind).alias("kind"), F.lit(rule.least).alias("least"), F.col(f"r{rank}").alias("matches"))) for rank, rule in enumerate(rules)]
    found = lengths.select("blob", F.explode(F.filter(F.array(*hit), lambda x: x.isNotNull())).alias("x")).select("blob", "x.rank", "x.kind", "x.least", F.posexplode("x.matches").alias("i", "m"))
    order = Window.partitionBy("blob", "rank").orderBy("i").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = found.withColumn("end", F.sum(F.col("m.gap") + F.coalesce("m.size", F.lit(0))).over(order)).where(F.coalesce("m.part", F.lit(0)) >= F.col("least"))
    return ends.groupBy("blob").agg(F.sort_array(F.collect_list(F.struct((F.col("end") - F.col("m.size")).cast("long").alias("start"), F.col("end").cast("long").alias("end"), "rank", "kind"))).alias("spans"))


def unseen(blobs: DataFrame, ledger: DataFrame | None, version: int) -> DataFrame:
    """One row of each blob whose pair with ``version`` the ledger lacks."""
    distinct = blobs.groupBy("blob").agg(F.any_value("content").alias("content"))
    if ledger is None:
        return distinct
    return distinct.join(ledger.where(F.col("rule_version") == version).select("blob"), "blob", "left_anti")


def scan_into_ledger(paths: DataFrame, ledger_path: str, path: str = "doc_id", content: str = "text", version: int = RULE_VERSION, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Scan what the ledger (Parquet, partitioned by rule version) lacks, append it, and return the findings of
    all ``paths`` from the ledger. A blob that a broken-off run has appended twice counts once."""
    spark = paths.sparkSession
    shape = "blob string, spans array<struct<start:bigint,end:bigint,rank:int,kind:string>>, rule_version int"
    blobs = blobs_of(paths, path, content)
    try:
        known = spark.read.schema(shape).parquet(ledger_path)
    except Exception as e:  # the first run has no ledger yet
        if "PATH_NOT_FOUND" not in str(e):
            raise
        known = None
    new = unseen(blobs, known, version)
    scanned = new.select("blob").join(scan_blobs(new, rules), "blob", "left").withColumn("rule_version", F.lit(version))
    cut(scanned).write.mode("append").partitionBy("rule_version").parquet(ledger_path)
    full = spark.read.schema(shape).parquet(ledger_path).where(F.col("rule_version") == version)
    return back_to_paths(blobs, full.dropDuplicates(["blob"]))


def back_to_paths(blobs: DataFrame, findings: DataFrame, salts: int = 32) -> DataFrame:
    """``path, blob, spans`` for every row of ``blobs``; a blob of very many paths is dealt to ``salts`` tasks."""
    hits = findings.where(F.size("spans") > 0).select("blob", "spans").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    dealt = blobs.select("path", "blob", F.pmod(F.xxhash64("path"), F.lit(salts)).cast("int").alias("salt"))
    joined = dealt.join(hits, ["blob", "salt"], "left")
    return joined.select("path", "blob", F.coalesce("spans", F.array().cast("array<struct<start:bigint,end:bigint,rank:int,kind:string>>")).alias("spans"))


def find_secrets(paths: DataFrame, path: str = "doc_id", content: str = "text", ledger: DataFrame | None = None, version: int = RULE_VERSION, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``path, blob, spans`` for every row of ``paths``: from ``ledger`` where it has the pair, else scanned now."""
    blobs = blobs_of(paths, path, content)
    findings = scan_blobs(unseen(blobs, ledger, version), rules)
    if ledger is not None:
        findings = findings.unionByName(ledger.where(F.col("rule_version") == version).select("blob", "spans").dropDuplicates(["blob"]))
    return back_to_paths(blobs, findings)


def spans_text(spans: str, kinds: tuple[str, ...] | None = None) -> F.Column:
    """``kind:start:end`` of the spans (of some kinds), joined by commas."""
    chosen = F.col(spans) if kinds is None else F.filter(spans, lambda s: s["kind"].isin(*kinds))
    return F.array_join(F.transform(chosen, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(documents: DataFrame, mark: str = "[REDACTED]") -> DataFrame:
    """``documents`` with every secret span replaced by ``mark``; overlapping spans are one. All columns stay;
    a null text stays null."""
    blob = fresh_name(documents, "blob")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    named = documents.withColumn(blob, F.sha2(text, 256))
    hits = scan_blobs(unseen(documents.select(F.sha2(text, 256).alias("blob"), text.alias("content")), None, RULE_VERSION))
    salts = 32
    salt, spans = fresh_name(documents, "salt"), fresh_name(documents, "spans")
    dealt = hits.select(F.col("blob").alias(blob), F.col("spans").alias(spans)).withColumn(salt, F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    joined = named.withColumn(salt, F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int")).join(dealt, [blob, salt], "left")
    # spans come by start: where one begins after all before it have ended, the text since then is kept
    first = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("parts"))
    step = F.aggregate(
        spans, first,
        lambda acc, s: F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(s["start"] >= acc["at"], F.concat(acc["parts"], F.array(F.col("text").substr((acc["at"] + 1).cast("int"), (s["start"] - acc["at"]).cast("int"))))).otherwise(acc["parts"]).alias("parts")),
        lambda acc: F.array_join(F.concat(acc["parts"], F.array(F.col("text").substr((acc["at"] + 1).cast("int"), F.length("text")))), mark),
    )
    clean = F.when(F.col(spans).isNull() | F.col("text").isNull(), F.col("text")).otherwise(step)
    return joined.select(*[clean.alias(c) if c == "text" else F.col(f"`{c}`") for c in documents.columns])
