"""Geometry as Column expressions and as SQL functions; both are inlined by Catalyst and stay in generated code."""
