"""Registered queries with their SQL."""

from . import catalogue, surroundings  # noqa: F401
