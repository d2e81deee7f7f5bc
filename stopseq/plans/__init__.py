"""Compilation of expressions and the mining engines."""
