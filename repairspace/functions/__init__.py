"""Column functions: formulas of lineage and support, distances."""
