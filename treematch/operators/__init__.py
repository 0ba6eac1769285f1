"""Operators: the index, matching, set-level reduction, structural joins and measures."""

from treematch.operators.costs import PlanCosts, plan_costs, task_skew
from treematch.operators.index import TreeIndex
from treematch.operators.match import explain_match, match_moves, twig_anti, twig_exists, twig_match
from treematch.operators.sinks import read_match, write_match

__all__ = ["PlanCosts", "TreeIndex", "explain_match", "match_moves", "plan_costs", "read_match", "task_skew", "twig_anti", "twig_exists", "twig_match", "write_match"]
