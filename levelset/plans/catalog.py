"""All registered queries and their SQL."""

import levelset.plans.surface  # noqa: F401  (registers)
import levelset.plans.workloads  # noqa: F401  (registers)
from levelset.plans.queries import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
