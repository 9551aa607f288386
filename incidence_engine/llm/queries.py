"""The queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from incidence_engine.llm.decontamination import leaked_documents
from incidence_engine.llm.licenses import licenses_of_documents
from incidence_engine.llm.oracles import secret_spans
from incidence_engine.llm.packing import pack_documents
from incidence_engine.llm.quality import quality_of_documents
from incidence_engine.llm.scoring import score_documents
from incidence_engine.llm.secrets import secrets_of_documents
from incidence_engine.llm.sharding import shard_documents
from incidence_engine.llm.simhash import near_duplicate_documents
from incidence_engine.llm.vectors import near_duplicate_vectors
from incidence_engine.llm.warc import archived_pages


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_packing": pack_documents,
        "op2_secrets": secrets_of_documents,
        "op3_sharding": shard_documents,
        "op4_decontamination": leaked_documents,
        "op5_warc": archived_pages,
        "op6_licenses": licenses_of_documents,
        "op7_vectors": near_duplicate_vectors,
        "op8_simhash": near_duplicate_documents,
        "op9_quality": quality_of_documents,
        "op10_scoring": score_documents,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_secrets": secret_spans()}
