"""Every query of the engine with the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from roadstate.plans import basics, experiments, modelq, surface
from roadstate.streaming import online

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {**basics.Q, **modelq.Q, **surface.Q, **experiments.Q, **online.Q}
ORACLES: dict[str, str] = {**basics.O, **modelq.O, **surface.O, **experiments.O, **online.O}
flagship = experiments.flagship
