"""Tests of graph structure from samples, on Spark DataFrames.

The functions here are the user's way in; modules below hold the parts.
"""

from __future__ import annotations

from pyspark.sql import SparkSession

from graphsketch.functions.register import register as _register_functions
from graphsketch.operators.baselines import direct_clique, direct_colorable, direct_connectivity, witness_connectivity, witness_max_degree
from graphsketch.operators.connectivity import sketch_test as test_connectivity
from graphsketch.operators.connectivity import sketch_test_graph as test_connectivity_graph
from graphsketch.operators.distance import graph_distance
from graphsketch.operators.distance import to_clique_density as distance_to_clique_density
from graphsketch.operators.distance import to_connected as distance_to_connected
from graphsketch.operators.distance import to_k_colorable as distance_to_k_colorable
from graphsketch.operators.experiments import run_trials, simulate_trials
from graphsketch.operators.metrics import cost_model, error_table, theory_bounds
from graphsketch.operators.moments import covariance
from graphsketch.operators.precision import debiased_entries, fit_columns, multiplier_quantile, select_edges
from graphsketch.operators.subgraph import recovery as clique_recovery
from graphsketch.operators.subgraph import sketch_clique as test_clique
from graphsketch.operators.subgraph import sketch_clique_given as test_clique_given
from graphsketch.operators.subgraph import sketch_clique_graph as test_clique_graph
from graphsketch.operators.subgraph import sketch_coloring as test_colorable
from graphsketch.operators.subgraph import sketch_coloring_given as test_colorable_given
from graphsketch.operators.subgraph import sketch_coloring_graph as test_colorable_graph
from graphsketch.sources.files import register_source as _register_source
from graphsketch.sources.matrices import SampleMatrix, load_matrix


def register(spark: SparkSession) -> None:
    """SQL functions, table functions and the simulation source."""
    _register_functions(spark)
    _register_source(spark)


for _f in (test_connectivity, test_connectivity_graph, test_clique, test_clique_given, test_clique_graph, test_colorable, test_colorable_given, test_colorable_graph):
    _f.__test__ = False  # not for test collectors

__all__ = [
    "SampleMatrix", "clique_recovery", "cost_model", "covariance", "debiased_entries", "direct_clique", "direct_colorable", "direct_connectivity",
    "distance_to_clique_density", "distance_to_connected", "distance_to_k_colorable", "error_table", "fit_columns", "graph_distance", "load_matrix",
    "multiplier_quantile", "register", "run_trials", "select_edges", "simulate_trials", "test_clique", "test_clique_given", "test_clique_graph",
    "test_colorable", "test_colorable_given", "test_colorable_graph", "test_connectivity", "test_connectivity_graph", "theory_bounds",
    "witness_connectivity", "witness_max_degree",
]
