"""Datalog front end: text to rules, checks, and rules to DataFrame dataflows."""

from netrecur.plans.datalog.engine import Engine
from netrecur.plans.datalog.parser import DatalogError, parse

__all__ = ["DatalogError", "Engine", "parse"]
