"""Exact deduplication by skew-safe combining.

Rows are grouped three times on the digest and the whole normalised text: inside
each map task (the partial aggregate), in salted groups, and over all salts. Every
group key holds the full content, so texts are compared byte for byte at each stage
and the digest only chooses the partition. A group with a third of all rows leaves
each task as one row, and each salt as one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import saved

#: The characters x20 and x09 to x0D, deleted before texts are compared.
BLANKS = " \t\n\x0b\x0c\r"
#: Largest code point count is at most 2**31, ids are 64 bits: both fit a decimal of 38 digits, which hash aggregation can update in place.
STEP = "36893488147419103232"
#: Stands for a null id, one above the largest.
NO_ID = "9223372036854775808"


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), BLANKS, "")


def exact_groups(docs: DataFrame, salts: int = 16) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal if they are once blanks are deleted; null counts as empty. Of equal texts
    the row with the most code points in the original stays, then the smallest doc_id; a null
    doc_id comes last. If rows repeat the doc_id that stays, all of them count as kept. Further
    columns are ignored; an empty table gives no rows. Two different texts with one SHA-256
    digest would stop the job rather than be merged.
    """
    one = F.lit(1).cast("decimal(38,0)")
    rank = F.char_length(F.coalesce("text", F.lit(""))).cast("decimal(10,0)") * F.lit(STEP).cast("decimal(20,0)")
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        normalised(F.col("text")).alias("body"),
        (rank.cast("decimal(38,0)") - F.coalesce(F.col("doc_id").cast("decimal(20,0)"), F.lit(NO_ID).cast("decimal(20,0)"))).cast("decimal(38,0)").alias("rank"),
    ).withColumn("digest", F.unhex(F.sha2("body", 256)))
    salted = rows.groupBy("digest", "body", F.pmod(F.spark_partition_id(), F.lit(salts)).alias("salt")).agg(F.max("rank").alias("rank"), F.count(F.lit(1)).alias("n"))
    whole = salted.groupBy("digest", "body").agg(F.max("rank").alias("rank"), F.sum("n").alias("n"))
    # the negated id is what is left of the rank modulo STEP
    back = F.pmod(-F.col("rank"), F.lit(STEP).cast("decimal(38,0)"))
    ident = F.when(back > F.lit(NO_ID).cast("decimal(38,0)"), back - F.lit(STEP).cast("decimal(38,0)")).when(back < F.lit(NO_ID).cast("decimal(38,0)"), back).cast("long")
    classes = saved(whole.select("digest", ident.alias("keep_id"), F.col("n").alias("group_size"), one.cast("int").alias("variant")), "exact")
    clash = classes.groupBy("digest").agg(F.sum("variant").alias("v")).where("v > 1").limit(1)
    if not clash.isEmpty():
        raise ValueError("two different texts share a SHA-256 digest")
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(normalised(F.col("text")), 256)).alias("digest"))
    return keyed.join(classes.drop("variant"), "digest").select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


SQL = """
WITH rows AS (
  SELECT CAST(doc_id AS BIGINT) AS doc_id, length(coalesce(text, '')) AS chars,
         sha256(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g')) AS digest
  FROM documents),
kept AS (
  SELECT digest, count(*) AS group_size, first(doc_id ORDER BY chars DESC, doc_id NULLS LAST) AS keep_id
  FROM rows GROUP BY digest)
SELECT doc_id, keep_id, group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, digest AS text_sha256
FROM rows JOIN kept USING (digest)
"""
