"""Column functions that stay inside code generation."""
