"""Importing this package fills the registry."""

from gridweave.queries import auto, costs, joins, ranking, shares, surround  # noqa: F401
