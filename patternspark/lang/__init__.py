"""The pattern language: text to syntax tree, and its simplification."""

from patternspark.lang.parser import PatternError, parse
from patternspark.lang.simplify import simplify

__all__ = ["PatternError", "parse", "simplify"]
