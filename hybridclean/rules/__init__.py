"""Hybrid rules: a conjunction of logic, model, temporal and graph predicates implies one predicate."""

from .ast import *  # noqa: F401,F403
