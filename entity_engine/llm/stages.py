"""Operators as stages of a pipeline: documents in, documents out."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from entity_engine.llm.common import ROW, packed, unpacked
from entity_engine.llm.decontamination import decontaminate
from entity_engine.llm.jaccard_join import jaccard_components
from entity_engine.llm.pii import sanitise
from entity_engine.llm.quality_rules import quality_rules
from entity_engine.sources.tables import materialize


#: Rows of keys (up to about 32 bytes) that are broadcast rather than joined through a shuffle of whole documents.
BROADCAST_ROWS = 500_000


def _small(keys: DataFrame) -> DataFrame:
    return F.broadcast(keys) if keys.count() <= BROADCAST_ROWS else keys


def keep_quality(docs: DataFrame) -> DataFrame:
    """The documents that pass the quality rules, unchanged.

    Rows are told by doc_id, language and a digest of the text, on which the verdict rests; only those of rejected rows travel.
    """
    rejected = materialize(quality_rules(docs).filter("NOT kept").select(F.col("doc_id").alias("__id"), F.col("lang").alias("__lang"), F.col("text_key").alias("__text")).distinct(), "rejected")
    lang = F.coalesce(F.col("lang").cast("string"), F.lit("")) if "lang" in docs.columns else F.lit("")
    same = docs.doc_id.cast("long").eqNullSafe(rejected["__id"]) & (lang == rejected["__lang"]) & (F.xxhash64(docs.text.cast("string")) == rejected["__text"])
    return docs.join(_small(rejected), same, "left_anti")


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """Of each group of near duplicates the document with the least doc_id. Documents without words or without an id
    stay; rows that share a doc_id stand or fall together."""
    found = jaccard_components(docs)
    extra = materialize(found.filter("doc_id > component_id").select("doc_id").distinct(), "copies")
    return docs.join(_small(extra), "doc_id", "left_anti").select(*docs.columns)


def without_benchmark(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Documents without the passages that benchmark items share with them."""
    found = decontaminate(packed(docs), benchmark, keep=(ROW,), clean=True)
    return unpacked(found.select(ROW, "clean_text"), F.col("clean_text"))


def without_personal_data(docs: DataFrame) -> DataFrame:
    """Documents with personal data and the terms that give it away replaced."""
    return sanitise(docs)
