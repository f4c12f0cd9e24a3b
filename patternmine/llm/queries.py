"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from patternmine.llm import chat as _chat
from patternmine.llm import jaccard as _jaccard
from patternmine.llm import language as _language
from patternmine.llm import line_dedup as _lines
from patternmine.llm import matroska as _matroska
from patternmine.llm import mixing as _mixing
from patternmine.llm import pitman_yor as _pitman_yor
from patternmine.llm import quality as _quality
from patternmine.llm import simhash as _simhash
from patternmine.llm import viterbi as _viterbi
from patternmine.sources.readers import load

TABLE: dict = {}
SQL: dict[str, str] = {}


def _add(name, sql=None):
    def keep(f):
        TABLE[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


@_add("op1_line_dedup", _lines.SQL)
def op1(spark, d):
    return _lines.line_dedup(load(spark, d, "documents"))


@_add("op2_source_mix")
def op2(spark, d):
    return _mixing.mix(load(spark, d, "documents").select("doc_id", "source", "text"))


@_add("op3_fingerprints")
def op3(spark, d):
    return _simhash.fingerprint_report(load(spark, d, "documents").select("doc_id", "text"))


@_add("op4_matroska")
def op4(spark, d):
    return _matroska.media_report(load(spark, d, "documents"))


@_add("op5_sentencepiece")
def op5(spark, d):
    return _viterbi.encode_documents(load(spark, d, "documents"))


@_add("op6_jaccard_join")
def op6(spark, d):
    return _jaccard.link_components(load(spark, d, "documents"))


@_add("op7_chat_format")
def op7(spark, d):
    return _chat.conversation_digests(_chat.with_extra(load(spark, d, "conversations")))


@_add("op8_pitman_yor")
def op8(spark, d):
    return _pitman_yor.score_documents(load(spark, d, "documents"))


@_add("op9_quality")
def op9(spark, d):
    return _quality.quality_scores(load(spark, d, "documents"), load(spark, d, "labels"))


@_add("op10_language")
def op10(spark, d):
    return _language.identify(_language.document_evidence(load(spark, d, "documents")))


@_add("page_language")
def page_language(spark, d):
    return _language.identify(_language.page_evidence(load(spark, d, "pages")))


def queries() -> dict:
    return dict(TABLE)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
