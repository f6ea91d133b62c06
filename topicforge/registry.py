"""All registered queries of the topic engine and their SQL counterparts."""

from __future__ import annotations

from topicforge.operators import corpus_queries, model_queries, relational, sampler_queries, workloads
from topicforge.streaming import event_queries

MODULES = (corpus_queries, sampler_queries, model_queries, workloads, relational, event_queries)


def flagship(spark, sf_dir):
    """Top words of the topics after an iteration of the delayed-count sampler on order baskets."""
    return sampler_queries.top_words_after(spark, sf_dir)


def queries() -> dict:
    return {k: v for m in MODULES for k, v in m.QUERIES.items()}


def oracle_sql() -> dict:
    return {k: v for m in MODULES for k, v in m.SQL.items()}
