"""Minimum-cost trees that join given terminals of a graph with positive integer costs."""

from treesearch.problems.steiner.graph import Graph, check_tree
from treesearch.problems.steiner.solver import SteinerSolver, heuristic

__all__ = ["Graph", "SteinerSolver", "check_tree", "heuristic"]
