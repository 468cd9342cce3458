"""Iterative logical plans built from DataFrame operators."""
