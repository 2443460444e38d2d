"""Multiplicity filters on Spark: counting Bloom-style synopses of multisets."""
