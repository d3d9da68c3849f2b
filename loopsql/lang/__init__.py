"""The loop language: text and fluent forms of iterative queries."""
from .builder import Loop
from .parser import parse_program
from .validate import validate

__all__ = ["Loop", "parse_program", "validate"]
