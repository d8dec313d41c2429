"""Dominance analytics on Spark: cubes of dominance counts, their compression, index and queries."""
