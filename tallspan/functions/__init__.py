"""Scalar functions: seeded numbers, small vectors, comparison rounding, SQL registration."""
