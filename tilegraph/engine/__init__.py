"""Supersteps over tiles or edges."""

from tilegraph.engine.program import EdgeProgram
from tilegraph.engine.run import RunResult, run

__all__ = ["EdgeProgram", "RunResult", "run"]
