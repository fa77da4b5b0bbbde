"""The operators as stages of a corpus pipeline: each takes and returns rows with the columns of ``documents``."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm import exact_dedup, jaccard_join, language_id, packing, substring_dedup


def keep_identified(docs: DataFrame) -> DataFrame:
    """Documents whose language can be told; those without a letter go."""
    labelled = docs.where(~language_id.held_out() & F.col("doc_id").isNotNull())
    shared = docs.sparkSession.sparkContext.broadcast(language_id.train(labelled))
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, _ = shared.value.predict(pc.fill_null(batch.column(at).cast(pa.string()), "").to_pylist())
            yield batch.filter(pa.array([n != "und" for n in names], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def keep_first_copies(docs: DataFrame) -> DataFrame:
    """Of documents with equal normalised texts the one with the smallest id."""
    return exact_dedup.kept_rows(docs)


def keep_one_of_near_copies(docs: DataFrame) -> DataFrame:
    """Of each group of near copies the document with the smallest id."""
    linked = jaccard_join.link(docs)
    gone = linked.where(F.col("component_id") != F.col("doc_id")).select(F.col("doc_id").alias("gone_id"), F.col("text_hash").alias("gone_text"))
    same = (F.col("doc_id") == F.col("gone_id")) & (F.xxhash64("text") == F.col("gone_text"))
    return docs.join(gone, same, "left_anti")


def cut_repeats(docs: DataFrame) -> DataFrame:
    """Documents without the words that a window shares with a smaller id; untouched ones keep their text as it is."""
    out = substring_dedup.deduplicate(docs, keep_text=True, carry=docs.columns)
    cut = F.col("n_removed") > 0
    text = F.when(cut, F.col("kept_text")).otherwise(F.col("carried.text"))
    own = {"text": text, "n_chars": F.when(cut, F.char_length("kept_text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("carried.n_chars"))}
    return out.select(*(own.get(c, F.col(f"carried.{c}")).alias(c) for c in docs.columns))


def packed(docs: DataFrame) -> DataFrame:
    """The pieces of all documents and their places in the sequences."""
    return packing.pack(docs)
