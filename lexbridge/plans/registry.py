"""All registered queries outside the llm subpackage, with their SQL."""

from __future__ import annotations

from lexbridge.plans import learn_queries, lexicon_queries, mt_queries, natural_queries, operator_queries, stream_queries, word_queries

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

for _module in (lexicon_queries, learn_queries, mt_queries, word_queries, operator_queries, stream_queries, natural_queries):
    QUERIES.update(_module.QUERIES)
    ORACLES.update(_module.ORACLES)
