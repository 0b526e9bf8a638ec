"""Transforms, combiners, recipes and their laws."""
