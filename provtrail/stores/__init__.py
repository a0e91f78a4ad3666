"""Stores of lineage: immediate pairs, and transitive pairs in shared-pointer form."""
