"""Importing this module registers all queries of the library."""

from .operators import relational  # noqa: F401
from .streaming import monitor  # noqa: F401
from .workloads import cells, correction, discovery, experiments, models, rules, temporal_graph  # noqa: F401
