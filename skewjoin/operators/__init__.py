"""The join methods: one rewrite each, all with the result of the plain join."""

from .basic import adaptive_basic_join, adaptive_choice, query_join, retrieval_join, semijoin_reduction
from .classic import auto_roles, duplication_join, hash_join, native_join, salt_join
from .double import double_skew_counts, double_skew_join
from .hybrid import answer_stats, hybrid_adaptive_join, hybrid_count, hybrid_query_join, hybrid_retrieval_join, prepared
from .rival import hybrid_duplication_join, rebalanced_hybrid_duplication_join

__all__ = [
    "adaptive_basic_join", "adaptive_choice", "answer_stats", "auto_roles", "double_skew_counts", "double_skew_join", "duplication_join", "hash_join", "hybrid_adaptive_join", "hybrid_count",
    "hybrid_duplication_join", "hybrid_query_join", "hybrid_retrieval_join", "native_join", "prepared", "query_join", "rebalanced_hybrid_duplication_join",
    "retrieval_join", "salt_join", "semijoin_reduction",
]
