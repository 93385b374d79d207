"""Skew-resistant distributed equi-joins as DataFrame rewrites."""

from .model import Cluster, JoinSpec
from .operators import (
    adaptive_basic_join,
    adaptive_choice,
    double_skew_counts,
    double_skew_join,
    duplication_join,
    hash_join,
    hybrid_adaptive_join,
    hybrid_count,
    hybrid_duplication_join,
    hybrid_query_join,
    hybrid_retrieval_join,
    prepared,
    query_join,
    rebalanced_hybrid_duplication_join,
    retrieval_join,
    salt_join,
    semijoin_reduction,
)

__all__ = [
    "Cluster", "JoinSpec", "adaptive_basic_join", "adaptive_choice", "double_skew_counts", "double_skew_join", "duplication_join", "hash_join", "hybrid_adaptive_join", "hybrid_count",
    "hybrid_duplication_join", "hybrid_query_join", "hybrid_retrieval_join", "prepared", "query_join", "rebalanced_hybrid_duplication_join", "retrieval_join",
    "salt_join", "semijoin_reduction",
]
