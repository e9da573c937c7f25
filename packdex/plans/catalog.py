"""All registered queries of the index engine, and their SQL."""

from packdex.plans import relational_queries, search_queries, size_queries, update_queries  # noqa: F401
from packdex.plans.registry import ORACLES, QUERIES

FLAGSHIP = "rank_len_words"

__all__ = ["FLAGSHIP", "ORACLES", "QUERIES"]
