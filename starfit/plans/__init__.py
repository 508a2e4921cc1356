"""Schemas, costs, planning and optimisation."""
