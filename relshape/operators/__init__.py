"""Distributed operators: profiles, dependencies, value matches, loading."""
