"""Registered queries of the rule engine, each with its SQL where SQL can say it."""
