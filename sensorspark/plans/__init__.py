"""Declarative queries and the compilers that turn them into DataFrame plans."""
