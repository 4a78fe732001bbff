"""Registries derived from source tables, storage adapters and semi-structured intake."""
