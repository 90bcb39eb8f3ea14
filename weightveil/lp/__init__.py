"""Solutions of the systems: constructions that need no solver, and solvers where an objective or bounds are given."""

from .groups import solve_groups
from .objective import Bounds, Objective
from .pdhg import pdhg
from .sample import least_linear, least_reduced, sample_chain, sample_linear, sample_reduced, strided_linear
from .simplex import simplex
from .solve import solve

__all__ = ["Bounds", "Objective", "least_linear", "least_reduced", "pdhg", "sample_chain", "sample_linear", "sample_reduced", "simplex", "solve", "solve_groups", "strided_linear"]
