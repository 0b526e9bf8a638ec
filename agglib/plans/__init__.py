"""Queries, costs, planning, batches, the engine and its SQL surface."""
