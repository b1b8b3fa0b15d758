"""All queries of the engine, by area. Importing the package fills the registry."""

from . import baselines, folding, normalise, relational, skeletons, timings, workloads  # noqa: F401
from .registry import ORACLES, QUERIES, query  # noqa: F401
