"""Loop rewrites: decomposition, lifting, simplification, partitioning."""
from .pipeline import Rewritten, optimize

__all__ = ["Rewritten", "optimize"]
