"""The corpus pipeline; its stages are in `sessionsim.llm.pipeline`."""

from sessionsim.llm.pipeline import ORACLE_SQL, STAGES, run

__all__ = ["ORACLE_SQL", "STAGES", "run"]
