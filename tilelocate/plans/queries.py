"""All queries of the methods, baselines, measures, workloads and operators by name."""

from . import image_plan, moment_plan, relational_plan, strip_plan, vector_plan  # noqa: F401
from .registry import QUERIES  # noqa: F401
