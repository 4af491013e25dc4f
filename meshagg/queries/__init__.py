"""Queries of the engine by family; importing a module registers its queries."""
