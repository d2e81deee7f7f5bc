"""Constraint-based sequential pattern mining on Spark."""
