"""Secret scans with an incremental blob ledger, in DataFrame functions only.

Every version of every path is addressed by the SHA-256 of its content. The ledger keeps
which (blob, rule set) pairs have been scanned and what was found; a scan reads only the
pairs that it lacks, each blob once, and findings are joined back to all paths.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class Rule:
    """Leftmost matches of `pattern` that don't overlap; one stays if `group` has `least` characters or more."""

    kind: str
    version: int
    pattern: str
    group: int = 0
    least: int = 0


#: The three kinds that always count, then public formats of other secrets.
RULES = (
    Rule("assign", 1, "((?i:password|passwd|secret|token|api_?key))[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 6),
    Rule("access", 1, "AKIA[A-Z0-9]{16,}"),
    Rule("hex", 1, "[0-9a-f]{24,}"),
    Rule("private_key", 1, "-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"),
    Rule("web_token", 1, "eyJ[A-Za-z0-9_-]{10,}\\.[A-Za-z0-9_-]{10,}\\.[A-Za-z0-9_-]*"),
    Rule("url_login", 1, "[a-z]{2,10}://[A-Za-z0-9._-]+:[^\\x20\\x09-\\x0D:@/]+@"),
    Rule("hosted_token", 1, "(?:gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,})"),
)
SCANNED = "blob binary, kind string, version int"
FINDINGS = "blob binary, kind string, version int, start int, end int"


def find_spans(blobs: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    """FINDINGS rows of `blobs` (blob, text, due: array of the rules' places to run); starts by code point, ends exclusive."""
    tries = []
    for i, r in enumerate(rules):
        p = F.lit(r.pattern)
        pieces = F.transform(F.split("text", r.pattern, -1), lambda x: F.length(x))
        whole = F.transform(F.regexp_extract_all("text", p, F.lit(0)), lambda x: F.length(x))
        told = F.transform(F.regexp_extract_all("text", p, F.lit(r.group)), lambda x: F.length(x)) if r.group else whole
        found = F.arrays_zip(F.slice(pieces, F.lit(1), F.size(whole)).alias("gap"), whole.alias("size"), told.alias("told"))
        tries.append(F.when(F.array_contains("due", i) & F.col("text").rlike(r.pattern), F.struct(F.lit(i).alias("rule"), found.alias("found"))))
    hits = blobs.select("blob", F.explode(F.filter(F.array(*tries), lambda x: x.isNotNull())).alias("hit"))
    each = hits.select("blob", F.col("hit.rule").alias("rule"), F.posexplode("hit.found").alias("n", "m"))
    upto = Window.partitionBy("blob", "rule").orderBy("n")
    each = each.withColumn("end", F.sum(F.col("m.gap") + F.col("m.size")).over(upto).cast("int"))
    named = F.array(*[F.struct(F.lit(r.kind).alias("kind"), F.lit(r.version).alias("version"), F.lit(r.least).alias("least")) for r in rules])
    each = each.withColumn("r", named[F.col("rule")]).where("m.told >= r.least")
    return each.select("blob", "r.kind", "r.version", (F.col("end") - F.col("m.size")).cast("int").alias("start"), "end")


class Ledger:
    """Tables of scanned pairs and of findings under one shared path."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        for name, schema in (("scanned", SCANNED), ("findings", FINDINGS)):
            spark.createDataFrame([], schema).write.mode("append").parquet(f"{path}/{name}")

    def scanned(self) -> DataFrame:
        return self.spark.read.schema(SCANNED).parquet(f"{self.path}/scanned").distinct()

    def findings(self) -> DataFrame:
        """Findings once each, though a run that died between its two writes left some twice."""
        return self.spark.read.schema(FINDINGS).parquet(f"{self.path}/findings").distinct()

    def update(self, blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> None:
        """Scans the blobs (blob, text; copies allowed) for the rule versions that the ledger lacks."""
        done = self.scanned().groupBy("blob").agg(F.collect_set(F.struct("kind", "version")).alias("done"))
        once = blobs.groupBy("blob").agg(F.first("text").alias("text"))
        all_ = F.array(*[F.struct(F.lit(r.kind).alias("kind"), F.lit(r.version).alias("version")) for r in rules])
        due = F.filter(F.sequence(F.lit(0), F.lit(len(rules) - 1)), lambda i: F.col("done").isNull() | ~F.array_contains("done", all_[i]))
        open_ = once.join(done, "blob", "left").withColumn("due", due).drop("done").where("size(due) > 0")
        find_spans(open_, rules).write.mode("append").parquet(f"{self.path}/findings")
        pairs = blobs.select("blob").distinct().select("blob", F.explode(all_).alias("r")).select("blob", "r.kind", "r.version")
        pairs.join(self.scanned(), ["blob", "kind", "version"], "left_anti").write.mode("append").parquet(f"{self.path}/scanned")


def scan(versions: DataFrame, ledger: Ledger, rules: tuple[Rule, ...] = RULES, path_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """One row per row of `versions` (paths and contents): path columns, blob, spans.

    spans: array<struct<start, rank, end, kind>>, sorted; rank is the rule's place. Null texts
    are empty. Copies share one scan and one set of findings; repeated rows are kept; a long
    text is scanned whole; an empty table gives no rows; other columns are ignored.
    """
    named = versions.select(*path_cols, F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")).withColumn("blob", F.unhex(F.sha2("text", 256)))
    ledger.update(named.select("blob", "text"), rules)
    rank = F.array_position(F.array(*[F.lit(r.kind) for r in rules]), F.col("kind"))
    current = F.array(*[F.struct(F.lit(r.kind).alias("kind"), F.lit(r.version).alias("version")) for r in rules])
    wanted = ledger.findings().where(F.array_contains(current, F.struct("kind", "version")))
    per_blob = wanted.groupBy("blob").agg(F.sort_array(F.collect_list(F.struct("start", rank.alias("rank"), "end", "kind"))).alias("spans"))
    none = F.array().cast("array<struct<start:int,rank:bigint,end:int,kind:string>>")
    return named.drop("text").join(per_blob, "blob", "left").withColumn("spans", F.coalesce("spans", none))
