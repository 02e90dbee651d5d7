"""A corpus pipeline in stages; each calls one operator of graphloom.llm and takes effect on what the last one kept.

quality rules reject documents; line dedup cuts repeated lines from texts (rows stay, n_chars follows the text);
near-dedup (SimHash and MinHash, five-word Jaccard of 0.8 or more) leaves one document of each group; mixing repeats or leaves
out documents so that sources come to their targets; SentencePiece encoding adds token ids. All stages but the last
return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from graphloom.llm import linededup, mixing, neardup, pieces, quality
from graphloom.llm.common import table, tidy

#: Where the tokenizer's model lies; a parameter of the last stage.
MODEL = "piece_bpe_32k.model"


def quality_rules(spark, docs, sf_dir):
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def line_dedup(spark, docs, sf_dir):
    out = linededup.without_repeats(docs)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def near_dedup(spark, docs, sf_dir):
    return neardup.keep_one(docs)


def source_mix(spark, docs, sf_dir):
    return mixing.mixed(docs)


def sentencepiece(spark, docs, sf_dir):
    from graphloom import _tokenizer_assets

    return pieces.add_pieces(docs, _tokenizer_assets.path(MODEL))


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", line_dedup),
    ("near dedup", near_dedup),
    ("source mix", source_mix),
    ("sentencepiece", sentencepiece),
]

#: The learned rules, minimum hashing and balanced sampling have no SQL form; tests/llm holds the brute-force versions.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = step(docs, stage, sf_dir)
    return docs


def step(docs, stage, sf_dir):
    """What a stage returns, written; what it left beside goes."""

    @tidy
    def written(docs):
        return stage(docs.sparkSession, docs, sf_dir)

    return written(docs)
