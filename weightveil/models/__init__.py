"""Systems of inequalities that keep what an algorithm computes."""

from .base import LinearModel, combine
from .knn import knn, knn_path
from .linear import linear
from .mst import accepted, mst
from .reduced import reduced

__all__ = ["LinearModel", "accepted", "combine", "knn", "knn_path", "linear", "mst", "reduced"]
