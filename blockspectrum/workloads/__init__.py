"""Every method, variant, baseline, measure and experiment as a query over the given tables."""

from . import codecs, relational, streams, timing, training  # noqa: F401
from .registry import ORACLE, QUERIES  # noqa: F401
