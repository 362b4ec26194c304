"""Distributed steps: scoring, candidates, elimination, signatures, rule execution, baselines, table operators."""
