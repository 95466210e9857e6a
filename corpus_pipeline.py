"""The corpus pipeline: each stage works on all that the stage before it kept.

The stages return the columns of documents, whatever their number and order; the last
returns the token ids. Nulls, empty tables and clashing column names are handled
as by the operators; each stage's own rule is in its docstring.
"""

from __future__ import annotations

import functools

from rolereach import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolereach.llm import bpe_codec, line_runs, mixing, quality, simhash_similar
from rolereach.llm.common import table, written

VOCABULARY = "byte_bpe_50k.json"
#: The columns of documents; any others go through a stage in one column, so that no name of theirs meets a name of an operator's own.
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def sheltered(stage):
    """The stage for documents with any further columns, whatever their names."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        own = [c for c in COLUMNS if c in docs.columns]
        others = [c for c in docs.columns if c not in own]
        if not others:
            return stage(spark, docs, sf_dir)
        carried = F.struct(*(F.col(f"`{c}`").alias(f"f{k}") for k, c in enumerate(others))).alias("carried")
        out = stage(spark, docs.select(*own, carried), sf_dir)
        place = {c: F.col(f"carried.f{k}") for k, c in enumerate(others)}
        return out.select(*(place.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns))

    return run


@sheltered
def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the operator predicts to be of low quality (a score below 0.7) go; a null or empty text is scored like any other, and rows that share an id or a text are scored one by one."""
    model = quality.learn_quality(docs, table(spark, sf_dir, "labels"))
    return quality.drop_low_quality(docs, model)


@sheltered
def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines found in ten or more documents go; the document stays, if need be with an empty text (so does a null one). Rows that repeat an id count as one document."""
    kept = line_runs.drop_common_lines(docs, carry=tuple(c for c in docs.columns if c != "text"))
    new = {"text": F.col("kept_text"), "n_chars": F.length("kept_text").cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else None}
    return kept.select(*((new[c] if new.get(c) is not None else F.col(c)).alias(c) for c in docs.columns))


@sheltered
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group stays, groups linked by a similarity of 0.8 on five-word shingles: one with the least id.

    A row goes only if another row stands for its own text; rows that share an id, or have none, are judged one by one.
    """
    return simhash_similar.one_of_each_group(docs)


@sheltered
def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row is repeated as often as the mix takes it; what it does not take goes.

    Rows may share an id, and repeated rows are documents of their own; a null or wordless text has no words to take
    and goes; a null source is a source of its own; ties between documents of one length go by a seeded hash.
    """
    docs = written(docs.withColumn("_row", F.monotonically_increasing_id()), "keyed")
    taken = mixing.mix(docs, carry=("_row",)).filter("copies > 0").select("_row", F.explode(F.sequence(F.lit(1), "copies")).alias("_copy"))
    return docs.join(taken, "_row").select(*(c for c in docs.columns if c != "_row"))


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, and whether they decode to that text; a null text has no ids, and repeated rows are encoded each."""
    return bpe_codec.encoded_and_checked(docs, _tokenizer_assets.path(VOCABULARY))


STAGES = [
    ("quality", quality_filter),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("source_mix", source_mix),
    ("encoding", encoding),
]

#: No stage before the last can be written in SQL (learned scores, XXH64, a knapsack program).
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
