"""All queries: importing this module fills the registry."""

from __future__ import annotations

from mdlseq.plans import core_queries, experiment_queries, more_queries, operator_queries, stream_queries  # noqa: F401
from mdlseq.plans.registry import ORACLES, QUERIES  # noqa: F401
