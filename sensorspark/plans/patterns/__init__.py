"""Nested sequence patterns: syntax tree, parser, analysis, plan, and the compiler to DataFrames."""

from .analyzer import PatternError, analyze, delayed, to_plan
from .ast import And, Not, Or, Pattern, Prim, Seq
from .compiler import constraint_window, match
from .parser import parse_pattern

__all__ = ["And", "Not", "Or", "Pattern", "PatternError", "Prim", "Seq", "analyze", "constraint_window", "delayed", "match", "parse_pattern", "to_plan"]
