"""Operators of the provenance models: flow, firings, nesting, lineage, versions and trees."""
