"""Queries of the engine with their SQL."""

from . import baselines, core, experiments, rates, relational, streams
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "baselines", "core", "experiments", "relational", "streams"]
