"""Secret scans over an incremental blob ledger.

Texts are content-addressed: every version of every path is known by the digest of its bytes, a blob
is scanned once for each version of a rule, and findings are joined back to all paths that hold it. The
ledger keeps the (blob, rule, rule version) pairs that were scanned with their findings, so that a later
run scans only what it has not seen: new blobs by all rules, old blobs by new rule versions.

Matches are found in the JVM: splitting at a rule's pattern and extracting it give alternating
lengths whose running sums are the spans.

Cases: null text is empty and has no findings; a text that occurs in many rows is one blob; an empty
table gives no rows; rows with equal doc_id and text are kept apart as rows; spans count code points,
their end is exclusive; further columns of the input are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, stored, table, text_of


@dataclass(frozen=True)
class Rule:
    kind: str
    order: int
    version: int
    pattern: str
    group: int  # whose length counts
    least: int


# The base rules, in the order in which their kinds are listed.
RULES = (
    Rule("assign", 0, 1, r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", 1, 1, r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", 2, 1, r"[0-9a-f]{24,}", 0, 24),  # a run is matched whole, so shorter runs need no match
)

SPANS = "array<struct<start:int,kind_no:int,kind:string,end:int>>"
LEDGER = f"blob binary, rule string, version int, spans {SPANS}"


def matches(text: Column, rule: Rule) -> Column:
    """The rule's spans in a text, those that are too short left out."""
    between = F.transform(F.split(text, rule.pattern, -1), lambda x: F.length(x))
    whole = F.transform(F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0)), lambda x: F.length(x))
    judged = F.transform(F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group)), lambda x: F.length(x)) if rule.group else whole
    state = F.struct(F.lit(0).alias("at"), F.array().cast(SPANS).alias("found"))

    def step(acc, x):
        start = acc["at"] + x["gap"]
        end = start + x["len"]
        span = F.struct(start.alias("start"), F.lit(rule.order).alias("kind_no"), F.lit(rule.kind).alias("kind"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(x["judged"] >= rule.least, F.concat(acc["found"], F.array(span))).otherwise(acc["found"]).alias("found"))

    parts = F.arrays_zip(F.slice(between, 1, F.size(whole)).alias("gap"), whole.alias("len"), judged.alias("judged"))
    found = F.aggregate(parts, state, step, lambda acc: acc["found"])
    return F.when(text.rlike(rule.pattern), found).otherwise(F.array().cast(SPANS))


def blob_of(text: Column) -> Column:
    return F.unhex(F.sha2(text.cast("binary"), 256))


def addressed(docs: DataFrame) -> DataFrame:
    """Every path (doc_id) with the digest of the version it holds."""
    return docs.select("doc_id", blob_of(text_of()).alias("blob"))


def scan(docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """New ledger entries: one row for each blob of these documents and rule version that the ledger lacks.

    One holder of each unseen blob is chosen on rows of a digest and an id; only the holders' texts are scanned.
    """
    version = lambda r: F.struct(F.lit(r.kind).alias("rule"), F.lit(r.version).alias("version"))
    wanted = addressed(docs).groupBy("blob").agg(F.min("doc_id").alias("_holder")).withColumn("_todo", F.array(*[version(r) for r in rules]))
    if ledger is not None:
        seen = ledger.groupBy("blob").agg(F.collect_set(F.struct("rule", "version")).alias("_seen"))
        left = F.when(F.col("_seen").isNull(), F.col("_todo")).otherwise(F.array_except("_todo", "_seen"))
        wanted = wanted.join(seen, "blob", "left").withColumn("_todo", left).where(F.size("_todo") > 0).drop("_seen")
    texts = docs.select(F.col("doc_id").alias("_id"), text_of().alias("_t")).withColumn("_b", blob_of(F.col("_t")))
    unseen = wanted.join(texts, (F.col("blob") == F.col("_b")) & F.col("_holder").eqNullSafe(F.col("_id")))
    entry = lambda r: F.struct(F.lit(r.kind).alias("rule"), F.lit(r.version).alias("version"), F.when(F.array_contains("_todo", version(r)), matches(F.col("_t"), r)).alias("spans"))
    found = unseen.select("blob", F.filter(F.array(*[entry(r) for r in rules]), lambda x: x["spans"].isNotNull()).alias("_found"))
    once = found.groupBy("blob").agg(F.first("_found").alias("_found"))  # a holder may stand in the table twice
    return once.select("blob", F.inline("_found"))


def findings(ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """All spans of each blob that has any, by the current rule versions, in order of start, then kind."""
    current = F.array(*[F.struct(F.lit(r.kind).alias("rule"), F.lit(r.version).alias("version")) for r in rules])
    rows = ledger.where(F.array_contains(current, F.struct("rule", "version")) & (F.size("spans") > 0))
    every = F.collect_set(F.struct("rule", "version", "spans"))  # an entry may stand twice in a ledger that two runs have written
    return rows.groupBy("blob").agg(F.array_sort(F.flatten(F.transform(every, lambda x: x["spans"]))).alias("spans"))


def kept_ledger(docs: DataFrame, path: str, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The ledger at path, brought up to date: what it lacks of these documents and rule versions is scanned and appended."""
    spark = docs.sparkSession
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    known = place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place)
    new = scan(docs, spark.read.schema(LEDGER).parquet(path) if known else None, rules)
    new.write.mode("append").parquet(path)
    return spark.read.schema(LEDGER).parquet(path)


def by_path(docs: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Findings joined back to every path: doc_id, blob, spans."""
    rows = addressed(docs).join(findings(ledger, rules), "blob", "left")
    return rows.withColumn("spans", F.coalesce("spans", F.array().cast(SPANS)))


def joined(spans: Column) -> Column:
    one = lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))
    return F.array_join(F.transform(spans, one), ",")


def redacted(docs: DataFrame, mark: str = "[SECRET]", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The documents with every span replaced by a mark, n_chars brought up to date; same columns and rows."""
    ledger = stored(scan(docs, None, rules), "ledger")
    rows = docs.withColumn("_blob", blob_of(text_of()))
    found = findings(ledger, rules).select(F.col("blob").alias("_blob"), F.col("spans").alias("_spans"))
    rows = rows.join(found, "_blob", "left")
    state = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc, x):
        gap = F.substring(F.col("text"), acc["at"] + 1, F.greatest(F.lit(0), x["start"] - acc["at"]))
        out = F.when(x["start"] >= acc["at"], F.concat(acc["out"], gap, F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), out.alias("out"))

    rest = lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text")))
    clean = F.when(F.col("_spans").isNull(), F.col("text")).otherwise(F.aggregate("_spans", state, step, rest))
    rows = rows.withColumn("text", clean)
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.when(F.col("_spans").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long")))
    return rows.select(*docs.columns)


def spans_sql(kind: str, order: int, pattern: str, group: int, least: int) -> str:
    parts = f"SELECT doc_id, regexp_split_to_array(t, '{pattern}') AS gap, regexp_extract_all(t, '{pattern}', 0) AS whole, regexp_extract_all(t, '{pattern}', {group}) AS judged FROM d"
    at = f"SELECT doc_id, gap, whole, judged, unnest(range(1, len(whole) + 1)) AS i FROM ({parts})"
    start = "list_sum(list_transform(gap[1:i], lambda x: len(x))) + coalesce(list_sum(list_transform(whole[1:i - 1], lambda x: len(x))), 0)"
    return f"SELECT doc_id, '{kind}' AS kind, {order} AS kind_no, CAST({start} AS BIGINT) AS a, CAST({start} + len(whole[i]) AS BIGINT) AS b FROM ({at}) WHERE len(judged[i]) >= {least}"


ORACLE = (
    "WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), s AS ("
    + " UNION ALL ".join(spans_sql(r.kind, r.order, r.pattern.replace("'", "''"), r.group, r.least) for r in RULES)
    + "), j AS (SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex, string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, kind_no) AS spans FROM s GROUP BY 1) "
    "SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(spans, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN j ON d.doc_id = j.doc_id"
)


def op1_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rows = by_path(docs, kept_ledger(docs, f"{shared_dir(spark)}/secret-ledger"))
    count = lambda kind: F.size(F.filter("spans", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return rows.select("doc_id", *[count(r.kind) for r in RULES], F.sha2(joined(F.col("spans")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
