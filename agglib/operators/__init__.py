"""Distributed operators: positions, chunks, trees, maintenance, memory, learning, baselines, joins."""
