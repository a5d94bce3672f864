"""Scalar and aggregate functions of the pattern language as Spark columns."""

from patternspark.functions.expressions import AGGREGATES, Scope, compile_expr

__all__ = ["AGGREGATES", "Scope", "compile_expr"]
