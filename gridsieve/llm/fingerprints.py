"""Document fingerprints: a canonical exact digest.

A text is brought to canonical form (Unicode compatibility composition, full case folding,
white space runs folded to one blank, ends trimmed), digested by a 128-bit xxhash, and every
bucket of equal digests is compared byte by byte: where a bucket holds different canonical
texts, each gets an ordinal of its own, so that equal fingerprints mean equal canonical texts.

Everything runs in the JVM: ICU through ``reflect``, no Python on the executors.

Cases: null text counts as empty; equal texts have equal fingerprints whatever their rows; a
table with one row has itself as its next document; repeated doc_ids are ordered by text; null
doc_ids come first; an empty table gives no rows; further columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import may_match, stored, table, text_of

#: Rows aimed at in each range of ids, and the most ranges.
ROWS_PER_RANGE, MOST_RANGES, COARSE = 800, 8192, 64


def canonical(text: Column) -> Column:
    """Compatibility composition, case folding, white space folding; composed again as folding may decompose."""
    compose = lambda c: F.reflect(F.lit("com.ibm.icu.text.Normalizer"), F.lit("compose"), c, F.lit(True))
    folded = F.reflect(F.lit("com.ibm.icu.lang.UCharacter"), F.lit("foldCase"), compose(text), F.lit(True))
    return F.trim(F.regexp_replace(compose(folded), r"[\s\p{Z}\x1C-\x1F\x85]+", " "))


def wide_hash(canon: Column) -> tuple[Column, Column]:
    """Two xxhash64 values, each chained behind a seed of its own."""
    return F.xxhash64(F.lit(1), canon), F.xxhash64(canon, F.lit(2), F.length(canon))


def _hex(h1: Column, h2: Column) -> Column:
    return F.lower(F.concat(F.lpad(F.hex(h1), 16, "0"), F.lpad(F.hex(h2), 16, "0")))


def may_have_copies(rows: DataFrame) -> DataFrame:
    """The rows whose digest may occur more than once, by a bitmap of fixed size over one half of the digest."""
    twice = rows.groupBy("_h1", "_h2").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1")
    return may_match(rows, F.col("_h1"), twice, F.col("_h1"))


def collisions(docs: DataFrame) -> DataFrame:
    """(h1, h2, canon, ordinal) of the texts whose digest another canonical text has too: as a rule none.

    Digests are counted on rows of two longs; the texts that may have a copy are compared as bytes, a
    group of copies collapsing to one text in each map task.
    """
    rows = docs.select(text_of().alias("_t")).select(canonical(F.col("_t")).alias("_c"))
    h1, h2 = wide_hash(F.col("_c"))
    rows = rows.select(h1.alias("_h1"), h2.alias("_h2"), "_c")
    texts = may_have_copies(rows).distinct()
    mixed = stored(texts.groupBy("_h1", "_h2").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select("_h1", "_h2"), "collisions")
    if not mixed.limit(1).count():
        return mixed.withColumn("_c", F.lit("")).withColumn("_ordinal", F.lit(0))
    order = Window.partitionBy("_h1", "_h2").orderBy("_c")
    return stored(texts.join(mixed, ["_h1", "_h2"], "left_semi").withColumn("_ordinal", F.row_number().over(order) - 1), "collisions")


def fingerprint_groups(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, copies: the document groups with equal canonical text, collisions kept apart."""
    rows = docs.select("doc_id", text_of().alias("_t")).withColumn("_c", canonical(F.col("_t")))
    h1, h2 = wide_hash(F.col("_c"))
    rows = rows.select("doc_id", h1.alias("_h1"), h2.alias("_h2"), "_c")
    rows = rows.join(collisions(docs), ["_h1", "_h2", "_c"], "left")
    prints = rows.select("doc_id", _print(F.col("_h1"), F.col("_h2"), F.col("_ordinal")).alias("fingerprint"))
    counts = prints.groupBy("fingerprint").agg(F.count(F.lit(1)).alias("copies"))
    return prints.join(counts, "fingerprint").select("doc_id", "fingerprint", "copies")


def _print(h1: Column, h2: Column, ordinal: Column) -> Column:
    return F.concat(_hex(h1, h2), F.when(ordinal > 0, F.concat(F.lit("-"), ordinal.cast("string"))).otherwise(""))


def id_ranges(ids: DataFrame) -> list[int]:
    """Splitters of doc_id into ranges of about equal counts; at most MOST_RANGES numbers come to the driver."""
    n = ids.count()
    ranges = max(1, min(MOST_RANGES, n // ROWS_PER_RANGE))
    if ranges == 1:
        return []
    shares = [i / ranges for i in range(1, ranges)]
    at = ids.agg(F.percentile_approx("doc_id", shares, max(10_000, 10 * ranges)).alias("a")).first()["a"]
    return sorted(set(at or []))


def range_of(value: Column, splitters: list[int]) -> Column:
    """Number of splitters that are at most value, by two short scans; null values come before all."""
    if not splitters:
        return F.lit(0)
    heads = F.array(*[F.lit(x).cast("long") for x in splitters[::COARSE]])
    every = F.array(*[F.lit(x).cast("long") for x in splitters])
    below = lambda xs: F.size(F.filter(xs, lambda x: x <= value))
    head = below(heads)
    fine = (head - 1) * COARSE + below(F.slice(every, F.greatest(F.lit(1), (head - 1) * COARSE + 1), COARSE))
    return F.when(value.isNull() | (head == 0), 0).otherwise(fine)


def with_next(docs: DataFrame) -> DataFrame:
    """Each document with the text and digest of the next one by doc_id, the last with those of the first.

    Texts move once: ranges of ids are windows of bounded size, and the first document of a range is
    also sent to the range before it, where it stands last.
    """
    ids = docs.select("doc_id")
    splitters = id_ranges(ids)
    firsts = (
        ids.groupBy(range_of(F.col("doc_id"), splitters).alias("_range"))
        .agg(F.min(F.struct(F.col("doc_id").isNotNull(), "doc_id")).alias("_m"))
        .select("_range", "_m.doc_id").orderBy("_range").collect()
    )  # at most one row a range
    starts = {r["doc_id"]: firsts[i - 1]["_range"] for i, r in enumerate(firsts)}
    pairs = [F.lit(x) for k, v in starts.items() if k is not None for x in (k, v)]
    guest_of = F.create_map(*pairs)[F.col("doc_id")] if pairs else F.lit(None).cast("int")
    if None in starts:
        guest_of = F.when(F.col("doc_id").isNull(), starts[None]).otherwise(guest_of)
    canon = canonical(F.col("_t"))
    h1, h2 = wide_hash(F.col("_c"))
    rows = (
        docs.select("doc_id", text_of().alias("_t"))
        .withColumn("_c", canon)
        .select("doc_id", "_t", h1.alias("_h1"), h2.alias("_h2"))
        .withColumn("_guest", guest_of)
        .withColumn("_at", F.explode(F.when(F.col("_guest").isNull(), F.array(F.struct(range_of(F.col("doc_id"), splitters).alias("r"), F.lit(0).alias("g"))))
            .otherwise(F.array(F.struct(range_of(F.col("doc_id"), splitters).alias("r"), F.lit(0).alias("g")), F.struct(F.col("_guest").alias("r"), F.lit(1).alias("g"))))))
        .select("doc_id", "_t", "_h1", "_h2", F.col("_at.r").alias("_range"), F.col("_at.g").alias("_g"))
    )
    order = Window.partitionBy("_range").orderBy("_g", F.col("doc_id").asc_nulls_first(), "_t")
    following = F.lead(F.struct(F.col("_t").alias("t"), F.col("_h1").alias("h1"), F.col("_h2").alias("h2"))).over(order)
    return rows.withColumn("_next", following).where("_g = 0").drop("_range", "_g")


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """The digest columns of op9: each text against its edited form and against the next document."""
    n = F.length("_t")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring(F.col("_t"), F.lit(1), n - half), F.substring(F.col("_next.t"), F.lit(1), half))
    rows = with_next(docs).withColumn("_e", edited).withColumn("_ec", canonical(F.col("_e")))
    h1, h2 = wide_hash(F.col("_ec"))
    rows = rows.withColumn("_eh1", h1).withColumn("_eh2", h2)
    same = lambda a, b: F.when(a, F.when(b, 1.0).otherwise(0.0)).otherwise(0.0)  # noqa: E731  bytes only where digests agree
    own, next_canon = canonical(F.col("_t")), canonical(F.col("_next.t"))
    rows = rows.select(
        "doc_id", n.cast("long").alias("n_chars"), F.sha2(F.col("_e").cast("binary"), 256).alias("edited_sha256"), "_h1", "_h2", "_eh1", "_eh2",
        same((F.col("_h1") == F.col("_eh1")) & (F.col("_h2") == F.col("_eh2")), own == F.col("_ec")).alias("near_edited"),
        same((F.col("_h1") == F.col("_next.h1")) & (F.col("_h2") == F.col("_next.h2")), own == next_canon).alias("near_next"),
        F.sha2(own, 256).alias("_sha"), F.sha2(F.col("_ec"), 256).alias("_esha"),
    )
    mixed = collisions(docs).select("_h1", "_h2", F.sha2(F.col("_c"), 256).alias("_sha"), "_ordinal")
    rows = rows.join(mixed, ["_h1", "_h2", "_sha"], "left")
    mixed = mixed.select(F.col("_h1").alias("_eh1"), F.col("_h2").alias("_eh2"), F.col("_sha").alias("_esha"), F.col("_ordinal").alias("_eordinal"))
    rows = rows.join(mixed, ["_eh1", "_eh2", "_esha"], "left")
    return rows.select("doc_id", "n_chars", "edited_sha256", _print(F.col("_h1"), F.col("_h2"), F.col("_ordinal")).alias("fingerprint"), _print(F.col("_eh1"), F.col("_eh2"), F.col("_eordinal")).alias("edited_fingerprint"), "near_edited", "near_next")


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_fingerprints(table(spark, sf_dir, "documents"))
