"""Registered queries and their SQL equivalents."""

from graphsum.plans import registry  # noqa: F401  (its modules import each other, in its order)
