"""Operator 8 [native]: exact deduplication by content sort.

Each text is normalised (runs of ASCII white space become one space). Sampled splitters
range-partition the rows by a bounded prefix of the normalised bytes and their SHA-256; an external
sort within each range places equal texts next to each other, and the window operator compares
the whole normalised texts of neighbours. Of equal texts the smallest id stays.

A text that many rows share would fill one range. Such texts are found first by counting digests
(partial sums, no text moves); there are at most ``4 x partitions`` of them by the threshold's
definition. Their rows get a salt derived from the id and the other plain columns, so a group is spread
over as many ranges as its size needs, also where its rows share an id or have none, and the parts'
smallest ids are then combined in one small aggregate. Rows alike in every column share a range.

Null text counts as empty. Of rows with the same id and text one is kept. A null id sorts last. Empty
tables give empty results; extra columns only feed the salt, and names that clash are left out of it.
"""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

SPACES = r"[\x20\x09-\x0D]+"
PREFIX = 48


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), SPACES, " ")


def _row_hash(df: DataFrame, text_col: str) -> Column:
    """A hash of a row's plain columns but the text, the same whenever a lost task runs again."""
    named = Counter(c.lower() for c in df.columns)
    plain = [f.name for f in df.schema if f.name != text_col and named[f.name.lower()] == 1 and isinstance(f.dataType, T.AtomicType) and not isinstance(f.dataType, T.VariantType)]
    return F.xxhash64(*(F.col("`" + c.replace("`", "``") + "`") for c in plain)) if plain else F.lit(0).cast("long")


def _salted(df: DataFrame, id_col: str, text_col: str, carry: Column) -> DataFrame:
    """Rows with digest, prefix and the salt that splits a text which many rows share."""
    partitions = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    docs = df.select(F.col(id_col).alias("doc_id"), normalised(F.col(text_col)).alias("norm"), _row_hash(df, text_col).alias("row_hash"), carry.alias("carried"))
    docs = docs.withColumn("text_sha256", F.sha2("norm", 256))
    total = df.count()
    share = max(32, total // (4 * partitions))
    copies = docs.groupBy("text_sha256").agg(F.count(F.lit(1)).alias("copies")).where(F.col("copies") > share)
    hot = F.broadcast(copies.select("text_sha256", F.ceil(F.col("copies") / share).cast("int").alias("parts")))
    docs = docs.join(hot, "text_sha256", "left")
    salt = F.when(F.col("parts").isNotNull(), F.pmod("row_hash", F.col("parts"))).otherwise(F.lit(0)).cast("int")
    return docs.withColumns({"salt": salt, "prefix": F.substring("norm", 1, PREFIX)}).drop("row_hash")


def _equal_texts():
    return W.partitionBy("prefix", "text_sha256", "salt", "norm")


def _by_id():
    return _equal_texts().orderBy(F.col("doc_id").asc_nulls_last())


def deduplicate(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row for each input row."""
    ranged = _salted(df, id_col, text_col, F.lit(None)).repartitionByRange("prefix", "text_sha256", "salt")
    local = ranged.select(
        "doc_id",
        "text_sha256",
        "parts",
        "salt",
        F.min("doc_id").over(_equal_texts()).alias("low"),
        F.count(F.lit(1)).over(_equal_texts()).alias("n"),
        F.row_number().over(_by_id()).alias("nth"),
    )
    first = F.col("nth") == 1
    cold = local.where(F.col("parts").isNull()).select("doc_id", F.col("low").alias("keep_id"), F.col("n").alias("group_size"), first.alias("kept"), "text_sha256")
    # the parts of a hot text: each part compared its texts in full, and the digest
    # stands for the comparison between parts; of parts with the same smallest id the first keeps its row
    parts = local.where(F.col("parts").isNotNull())
    whole = parts.where(first).groupBy("text_sha256").agg(F.min("low").alias("keep_id"), F.sum("n").alias("group_size"), F.min(F.struct(F.isnull("low"), "low", "salt"))["salt"].alias("keeper"))
    warm = parts.join(F.broadcast(whole), "text_sha256").select(
        "doc_id", "keep_id", "group_size", (first & (F.col("salt") == F.col("keeper"))).alias("kept"), "text_sha256"
    )
    return cold.unionByName(warm)


def kept_rows(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows that stay, with all their columns. Rows move once; the normalised text is made again behind the sort key."""
    rows = _salted(df, id_col, text_col, F.struct(*(F.col(f"`{c}`") for c in df.columns))).drop("norm")
    ranged = rows.repartitionByRange("prefix", "text_sha256", "salt").withColumn("norm", normalised(F.col("carried")[text_col]))
    local = ranged.withColumn("nth", F.row_number().over(_by_id())).where(F.col("nth") == 1).drop("norm")
    first = local.where(F.col("parts").isNotNull()).withColumn("part", F.row_number().over(W.partitionBy("text_sha256").orderBy(F.col("doc_id").asc_nulls_last()))).where(F.col("part") == 1)
    kept = local.where(F.col("parts").isNull()).select("carried").unionByName(first.select("carried"))
    return kept.select("carried.*")
