"""Registered queries of the mining engine: every callable takes (spark, sf_dir); most have an exact SQL twin."""

from __future__ import annotations

from evenmine.workloads import balance, mining, relational, runs, schemes, streams
from evenmine.workloads.mining import flagship
from evenmine.workloads.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "balance", "flagship", "mining", "relational", "runs", "schemes", "streams"]
