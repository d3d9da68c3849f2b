"""Running loops: stores, convergence, the loop driver, incremental drivers."""
from .runner import LoopResult, run_loop, run_sql_loop

__all__ = ["LoopResult", "run_loop", "run_sql_loop"]
