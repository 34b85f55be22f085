"""Joins between tables of different sites: strategies, ledgers, a cost model and its validation, on Spark."""
