"""Secret scans with an incremental ledger of blobs, from DataFrame functions only.

Every version of a text is a blob named by its SHA-256. The ledger, a Parquet folder, has
a row for each pair of blob and rule version that was scanned, with the spans found, none
included. A scan looks only at pairs that the ledger lacks, each blob once however many
paths hold it, appends them, and joins the findings back to all paths.

A pattern's places follow from splitting the text at its matches: the gaps' and matches'
lengths add up to the starts. Defined results: a null text counts as empty; rows with a
null doc_id are scanned and masked as any other; repeated rows are each given their findings; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text, stored, work_dir


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    group: int = 0  # the group whose length counts
    least: int = 0


#: The base kinds first, in the order that breaks ties.
RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 16),
    Rule("hex", r"[0-9a-f]+", 0, 32),
    # Up to its end; where none comes, with the lines of its body that follow.
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----(?:[^-]*-----END [A-Z ]{0,40}PRIVATE KEY-----|(?:\r?\n[A-Za-z0-9+/=]{16}[A-Za-z0-9+/=]*){0,60})"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]{16,}"),
)
BASE = 3
VERSION = "2"
SPANS = "array<struct<start:int,rule:int,end:int>>"
#: What a text must have for a rule's pattern to match with its length; cheaper than the pattern where those are common.
_FIRST = {"access": r"AKIA[A-Z0-9]{12}", "hex": r"[0-9a-f]{32}", "pem": r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"}


def _spans(text: Column, number: int, rule: Rule) -> Column:
    """The rule's spans in a text, in order."""
    pattern = F.lit(rule.pattern)
    whole = F.transform(F.regexp_extract_all(text, pattern, F.lit(0)), F.length)
    sized = F.transform(F.regexp_extract_all(text, pattern, F.lit(rule.group)), F.length)
    gaps = F.transform(F.split(text, rule.pattern, -1), F.length)
    parts = F.arrays_zip(gaps.alias("gap"), whole.alias("whole"), sized.alias("sized"))

    def add(a: Column, p: Column) -> Column:
        start = a["at"] + p["gap"]
        end = start + p["whole"]
        span = F.array(F.struct(start.alias("start"), F.lit(number).alias("rule"), end.alias("end")))
        return F.struct(F.coalesce(end, start).alias("at"), F.when(p["sized"] >= rule.least, F.concat(a["spans"], span)).otherwise(a["spans"]).alias("spans"))

    none = F.array().cast(SPANS)
    found = F.aggregate(parts, F.struct(F.lit(0).alias("at"), none.alias("spans")), add, lambda a: a["spans"])
    return F.when(text.rlike(_FIRST.get(rule.kind, rule.pattern)), found).otherwise(none)


def scan_texts(texts: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds spans (start, rule, end), by start and then rule."""
    each = [_spans(F.col("text"), k, r) for k, r in enumerate(rules)]
    return texts.withColumn("spans", F.sort_array(F.concat(*each)))


def joined(spans: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """kind:start:end, comma-joined."""
    names = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", names[s["rule"]], s["start"], s["end"])), ",")


def scan(docs: DataFrame, ledger: str | None = None, rules: tuple[Rule, ...] = RULES, version: str = VERSION) -> DataFrame:
    """doc_id, blob, n_assign, n_access, n_hex, base_sha256, spans (text), places (array).

    ``ledger``: a folder that holds earlier scans and gets this one's; none: a new one.
    """
    spark = docs.sparkSession
    named = id_text(docs).withColumn("blob", F.sha2("text", 256))
    paths = stored(named.select("doc_id", F.unhex("blob").alias("blob")))
    unseen = paths.groupBy("blob").agg(F.min("doc_id").alias("least"))
    if ledger is None:
        ledger = work_dir(spark)
    else:
        try:
            unseen = unseen.join(spark.read.parquet(ledger).where(F.col("version") == version).select("blob"), "blob", "left_anti")
        except Exception as e:  # a ledger that is not there yet has seen nothing
            if "PATH_NOT_FOUND" not in str(e):
                raise
    here = named.select("doc_id", F.unhex("blob").alias("seen"), "text")
    to_scan = here.join(unseen.hint("shuffle_hash"), (F.col("seen") == F.col("blob")) & F.col("doc_id").eqNullSafe(F.col("least")), "left_semi").withColumnRenamed("seen", "blob")
    scan_texts(to_scan, rules).select("blob", F.lit(version).alias("version"), "spans").write.mode("append").parquet(ledger)
    # A path that the table holds twice is scanned twice, with the same findings.
    # Stored, so that both sides of the join are plain and a blob that many paths hold can be split.
    findings = stored(spark.read.parquet(ledger).where((F.col("version") == version) & (F.size("spans") > 0)).groupBy("blob").agg(F.first("spans").alias("places")))
    out = paths.join(findings, "blob", "left").withColumn("places", F.coalesce("places", F.array().cast(SPANS)))
    base = F.filter("places", lambda s: s["rule"] < BASE)
    count = lambda k: F.size(F.filter("places", lambda s: s["rule"] == k)).cast("long")
    return out.select(
        "doc_id", F.lower(F.hex("blob")).alias("blob"), *[count(k).alias(f"n_{rules[k].kind}") for k in range(BASE)],
        F.sha2(joined(base, rules), 256).alias("base_sha256"), joined(F.col("places"), rules).alias("spans"), "places",
    )


def redact(docs: DataFrame, ledger: str | None = None, rules: tuple[Rule, ...] = RULES, mask: str = "[SECRET]") -> DataFrame:
    """The documents with every span replaced; spans that overlap become one."""
    found = scan(docs, ledger, rules).where(F.size("places") > 0).groupBy(F.col("doc_id").alias("found_id"), "blob").agg(F.first("places").alias("places"))
    here = docs.withColumn("found_blob", F.sha2(F.coalesce("text", F.lit("")), 256))
    joined_docs = here.join(found.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("found_id")) & (F.col("found_blob") == F.col("blob")), "left")

    def put(a: Column, s: Column) -> Column:
        gap = F.substring(F.col("text"), a["at"] + 1, F.greatest(s["start"] - a["at"], F.lit(0)))
        fresh = (s["start"] >= a["at"]) | (a["at"] == 0)
        return F.struct(F.greatest(a["at"], s["end"]).alias("at"), F.when(fresh, F.concat(a["text"], gap, F.lit(mask))).otherwise(a["text"]).alias("text"))

    rest = lambda a: F.concat(a["text"], F.substring(F.col("text"), a["at"] + 1, F.length("text")))
    clean = F.aggregate("places", F.struct(F.lit(0).alias("at"), F.lit("").alias("text")), put, rest)
    return joined_docs.select(*[F.when(F.col("places").isNull(), F.col("text")).otherwise(clean).alias("text") if c == "text" else F.col(c) for c in docs.columns])


def _oracle() -> str:
    """DuckDB: starts from the gaps between matches, as above, but with cumulative sums of unnested rows."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    part = """SELECT doc_id, {k} AS rule, {name} AS kind, start, start + n AS stop FROM (
        SELECT doc_id, i, n, sized, (sum(gap) OVER o + coalesce(sum(n) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS start FROM (
            SELECT doc_id, unnest(range(1, len(m) + 1)) AS i, length(unnest(gaps[1:len(m)])) AS gap, length(unnest(m)) AS n, length(unnest(g)) AS sized FROM (
                SELECT doc_id, string_split_regex(text, {p}) AS gaps, regexp_extract_all(text, {p}) AS m, regexp_extract_all(text, {p}, {group}) AS g FROM d))
        WINDOW o AS (PARTITION BY doc_id ORDER BY i)) WHERE sized >= {least}"""
    parts = " UNION ALL ".join(part.format(k=k, name=quote(r.kind), p=quote(r.pattern), group=r.group, least=r.least) for k, r in enumerate(RULES))
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
s AS ({parts}),
a AS (SELECT doc_id, count(*) FILTER (rule = 0) AS n_assign, count(*) FILTER (rule = 1) AS n_access, count(*) FILTER (rule = 2) AS n_hex,
             string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rule) FILTER (rule < {BASE}) AS base,
             string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rule) AS spans FROM s GROUP BY doc_id)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
       sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN a USING (doc_id)
"""


ORACLE_SQL = _oracle()
