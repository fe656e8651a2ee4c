"""All registered queries of the archive engine."""

from leanarchive.plans import costs, fidelity, indices, interactions, pages, pipeline, storage, surface  # noqa: F401
from leanarchive.plans.registry import FLAGSHIP, ORACLES, QUERIES  # noqa: F401
