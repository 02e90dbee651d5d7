"""Queries of this subpackage, by name."""

from __future__ import annotations

from . import langid, linededup, mixing, neighbours, pieces, quality, simhash, substring, tokens, warc
from .common import table


def _tokenizer(name: str) -> str:
    from graphloom import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op10_token_counts(spark, sf_dir):
    return tokens.count_tokens(table(spark, sf_dir, "documents"), _tokenizer("word_bpe_49k.json"), limit=2048)


def op1_mixing(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents"))


def op2_language(spark, sf_dir):
    return langid.identify(table(spark, sf_dir, "documents"))


def op3_pieces(spark, sf_dir):
    return pieces.encode(table(spark, sf_dir, "documents"), _tokenizer("piece_bpe_32k.model"))


def op4_lines(spark, sf_dir):
    return linededup.decide(table(spark, sf_dir, "documents"))


def op5_quality(spark, sf_dir):
    return quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_warc(spark, sf_dir):
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op7_simhash(spark, sf_dir):
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op8_substring(spark, sf_dir):
    return substring.remove_repeats(table(spark, sf_dir, "documents"))


def op9_neighbours(spark, sf_dir):
    return neighbours.nearest(table(spark, sf_dir, "embeddings"))


def queries():
    return {"op1_mixing": op1_mixing, "op2_language": op2_language, "op3_pieces": op3_pieces, "op4_lines": op4_lines, "op5_quality": op5_quality, "op6_warc": op6_warc, "op7_simhash": op7_simhash, "op8_substring": op8_substring, "op9_neighbours": op9_neighbours, "op10_token_counts": op10_token_counts}


def oracle_sql():
    return {}
