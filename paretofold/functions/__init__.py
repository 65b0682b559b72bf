"""Dimensions, scaling and dominance as Columns and as NumPy blocks."""

from .relation import array_dominates, block_dominates, block_strictly_dominates, dominates, reach_of, strictly_dominates
from .space import Dim, Scaling, SkylineError, Space, subspaces

__all__ = ["Dim", "Scaling", "SkylineError", "Space", "array_dominates", "block_dominates", "block_strictly_dominates", "dominates", "reach_of", "strictly_dominates", "subspaces"]
