"""Registered queries: methods, workloads and the operator surface."""

from . import methods, surface, workloads  # noqa: F401  each registers its queries
