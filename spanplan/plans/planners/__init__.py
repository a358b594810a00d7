"""Planners: from a summary and a number of parts to a layout."""

from .base import PlanResult
from .dynamic import best_borders
from .exact import exact_grid, exact_tree
from .genetic import genetic_grid, genetic_grid_dp, genetic_tree
from .greedy import greedy_tree
from .simple import kd_median, random_search, single_block, uniform_grid

PLANNERS = {
    "greedy_tree": greedy_tree,
    "genetic_tree": genetic_tree,
    "genetic_grid": genetic_grid,
    "genetic_grid_dp": genetic_grid_dp,
    "uniform_grid": uniform_grid,
    "single_block": single_block,
    "kd_median": kd_median,
    "random_search": random_search,
}

__all__ = ["PLANNERS", "PlanResult", "best_borders", "exact_grid", "exact_tree", "genetic_grid", "genetic_grid_dp", "genetic_tree", "greedy_tree", "kd_median", "random_search", "single_block", "uniform_grid"]
