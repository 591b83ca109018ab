"""A training corpus from raw documents: five stages, each over all that the one before kept.

Rejected by the quality classifier; all but one of each group of near duplicates; those
contaminated by the benchmark; then the rest in the mixed order of their sources, and
their token ids. The mixed order is that of the rows in the stage's files, which the last
stage writes its segments by; ``start`` counts ids in that order. Where rows come without
files, as in tests, the last stage goes by ``doc_id``.

Each stage judges a row by its own text, so rows without an id or with a repeated one are
kept or dropped each by itself. Null texts are empty ones: scored like them, linked with
nothing, free of benchmark passages, and encoded as the end id alone. Of equal rows that
have words, the second stage keeps one. An empty table gives an empty one at every stage.
Without two kinds of labels the first stage rejects nothing; without benchmark items the
third drops nothing. Further columns are carried through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chroma_rounds.llm import decontaminate, line_quality, mixing, ngram_join, token_planes
from chroma_rounds.llm.common import read_table, stored


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the line field rejects."""
    return line_quality.accepted(docs, read_table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near duplicates."""
    return ngram_join.one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that hold benchmark passages."""
    return decontaminate.decontaminated(docs, read_table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deals the rows out in the order of the Pfair schedule of their sources."""
    return mixing.in_mixed_order(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes token segments in the order of the rows and reads them back."""
    from chroma_rounds import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    if not docs.inputFiles():
        return token_planes.token_digest(token_planes.write_token_segments(docs, path))
    rows = docs.select("doc_id", "text", F.col("_metadata.file_name").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    return token_planes.token_digest(token_planes.write_token_segments(rows, path, order=["_file", "_row"]))


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", decontamination),
    ("mixing sources to target weights", mix),
    ("token-ID / binary output", tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each one's rows written and read again."""
    docs = read_table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        docs = stored(docs, f"pipeline-{k}") if k + 1 < len(STAGES) else docs
    return docs


#: The classifier, the mixing order and the tokenizer have no SQL; tests hold every stage against plain code.
ORACLE_SQL = None
