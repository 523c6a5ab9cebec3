"""The same queries as SQL text, where SQL can express them."""

from . import queries  # noqa: F401
from .registry import ORACLES  # noqa: F401
