"""Other ways to answer the same queries; each has run(...) -> BaselineResult.  Details that the method's
literature leaves open are reconstructions and say so."""

from .connection import connection_graph
from .fixpoint import BaselineResult, NotApplicable, lfp_pushed, lfp_seminaive, lfp_then_select, relevant_fact_expansion, tc_full
from .others import duplicated_parallel, native_recursive_cte, partitioned_local, restart_subquery, rule_goal_graph, sequential
from .rewrite import counting_rewrite, magic_rewrite, rewritten_rules, supplementary_rewrite

__all__ = [
    "BaselineResult", "NotApplicable", "connection_graph", "counting_rewrite", "duplicated_parallel", "lfp_pushed", "lfp_seminaive", "lfp_then_select", "magic_rewrite",
    "native_recursive_cte", "partitioned_local", "relevant_fact_expansion", "restart_subquery", "rewritten_rules", "rule_goal_graph", "sequential", "supplementary_rewrite", "tc_full",
]
