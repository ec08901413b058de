"""The training-data pipeline as a script's interface: its stages are in mklayout.llm.pipeline."""

from mklayout.llm.pipeline import ORACLE_SQL, STAGES, run

__all__ = ["ORACLE_SQL", "STAGES", "run"]
