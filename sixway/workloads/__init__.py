"""Registered queries: importing this package fills the registry."""

from . import answers, codes, loading, streams, surface  # noqa: F401
